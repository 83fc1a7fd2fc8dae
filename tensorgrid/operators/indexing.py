"""Mode dictionaries, encoding, permutation, histograms, support filters, relabelling."""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import SparseTensor
from ..session import at_once, materialise


#: Labels up to which a dictionary is sent to all tasks (about 100 bytes each), so that the nonzeros are not shuffled for it.
BROADCAST_LABELS = 1 << 19


def rank_by(rows: DataFrame, order: str, name: str) -> DataFrame:
    """Adds ``name`` = 0-based place in the order of a unique column, without a global window.

    Rows are range-partitioned and sorted once and written; the number of rows
    before a partition comes from one small count a partition.
    """
    return _ranked(rows, order, name)[0]


def _ranked(rows: DataFrame, order: str, name: str) -> tuple[DataFrame, int]:
    """:func:`rank_by` and the number of rows; what is read back is a plain scan of the written rows."""
    placed = materialise(rows.repartitionByRange(order).sortWithinPartitions(order).withColumn("_at", F.monotonically_increasing_id()), "ranked")
    part, inner = F.shiftright("_at", 33).cast("int"), F.col("_at").bitwiseAND((1 << 33) - 1)
    sizes = {r._part: r._n for r in placed.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_n")).collect()}  # a row a partition
    before = [0, *itertools.accumulate(sizes.get(k, 0) for k in range(max(sizes, default=0) + 1))]
    offset = F.element_at(F.expr(f"array({', '.join(f'{n}L' for n in before)})"), part + 1)
    return placed.withColumn(name, offset + inner).drop("_at"), before[-1]


def mode_dictionary(coo: DataFrame, key: str) -> DataFrame:
    """(key, idx) of a mode: labels numbered in their order."""
    return _numbered(coo, key)[0]


def _numbered(coo: DataFrame, key: str) -> tuple[DataFrame, int]:
    return _ranked(coo.select(F.col(key).alias("key")).dropna().distinct(), "key", "idx")


def encode_modes(coo: DataFrame, combine: str | None = None) -> SparseTensor:
    """Number the labels k0 .. of every mode; optionally merge equal coordinates by a rule."""
    keys = [c for c in coo.columns if c != "val"]
    coo = materialise(coo.dropna(subset=keys), "coo")
    rows, numbered = coo, at_once([lambda key=key: _numbered(coo, key) for key in keys])
    for n, (key, (words, many)) in enumerate(zip(keys, numbered, strict=True)):
        named = words.withColumnsRenamed({"key": key, "idx": f"i{n}"})
        rows = rows.join(F.broadcast(named) if many <= BROADCAST_LABELS else named, key)
    out = SparseTensor(rows.select(*[f"i{n}" for n in range(len(keys))], "val"), tuple(d for _, d in numbered), [words for words, _ in numbered])
    return out.merged(combine) if combine else out


def slice_counts(tensor: SparseTensor, mode: int) -> DataFrame:
    return tensor.df.groupBy(F.col(f"i{mode}").alias("idx")).agg(F.count(F.lit(1)).alias("cnt"))


def fibers(tensor: SparseTensor, mode: int) -> DataFrame:
    """Number of nonzeros of each fibre along a mode (all other indices fixed)."""
    return tensor.df.groupBy(*[c for c in tensor.names if c != f"i{mode}"]).agg(F.count(F.lit(1)).alias("length"))


def slice_at(tensor: SparseTensor, mode: int, index: int) -> DataFrame:
    return tensor.df.filter(F.col(f"i{mode}") == index).drop(f"i{mode}")


def unfold(tensor: SparseTensor, mode: int) -> DataFrame:
    """(row, col, val): the other modes in order, the first one fastest; wide column numbers are decimals."""
    col, step = F.lit(0).cast("decimal(38,0)"), 1
    for n, d in enumerate(tensor.dims):
        if n != mode:
            col = (col + F.col(f"i{n}").cast("decimal(20,0)") * F.lit(step).cast("decimal(20,0)")).cast("decimal(38,0)")
            step *= d
    if step < 1 << 62:
        col = col.cast("long")
    return tensor.df.select(F.col(f"i{mode}").alias("row"), col.alias("col"), "val")


def refold(matrix: DataFrame, mode: int, dims: tuple[int, ...]) -> SparseTensor:
    left, found = F.col("col"), {mode: F.col("row")}
    for n, d in enumerate(dims):
        if n != mode:
            found[n] = (left % d).cast("long")
            left = F.floor(left / d)
    return SparseTensor(matrix.select(*[found[n].alias(f"i{n}") for n in range(len(dims))], "val"), dims)


def min_count_filter(coo: DataFrame, keys: list[str], least: int = 5, fixpoint: bool = False, most_rounds: int = 100) -> DataFrame:
    """Keep labels that occur in at least ``least`` nonzeros of each named mode, once or until nothing changes."""
    size = None
    for _ in range(most_rounds if fixpoint else 1):
        kept = coo
        for k in keys:
            often = coo.groupBy(k).agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") >= least).select(k)
            kept = kept.join(often, k, "left_semi")
        coo = kept.select(*coo.columns)
        if fixpoint:
            coo = materialise(coo, "support")
            now = coo.count()
            if now == size:
                break
            size = now
    return coo


def compact(tensor: SparseTensor) -> SparseTensor:
    """Drop empty slices: indices are numbered anew in order."""
    coo = tensor.df.select(*[F.col(c).alias(f"k{n}") for n, c in enumerate(tensor.names)], "val")
    return encode_modes(coo)


def order_key(mode: int, idx: Column, seed: int | None) -> Column:
    """The string by which a mode's slices are ordered: a hash, or the index itself without a seed."""
    if seed is None:
        return F.lpad(idx.cast("string"), 20, "0")
    return F.md5(F.concat_ws(":", F.lit(seed), F.lit(mode), idx.cast("string")))


def permute(tensor: SparseTensor, mode: int, seed: int | None = 7) -> DataFrame:
    """(idx, pos, okey) of all slices of a mode in the permuted order, empty ones too."""
    spark = tensor.df.sparkSession
    rows = spark.range(tensor.dims[mode]).select(F.col("id").alias("idx"), order_key(mode, F.col("id"), seed).alias("okey"))
    return rank_by(rows, "okey", "pos")


def relabel(owners: DataFrame) -> DataFrame:
    """(mode, idx, owner, new_idx): an owner's rows become neighbours."""
    sizes = owners.groupBy("mode", "owner").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("mode").orderBy("owner").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    inner = F.row_number().over(Window.partitionBy("mode", "owner").orderBy("idx")) - 1
    return owners.withColumn("inner", inner).join(sizes.select("mode", "owner", before.alias("before")), ["mode", "owner"]).select("mode", "idx", "owner", (F.col("before") + F.col("inner")).alias("new_idx"))
