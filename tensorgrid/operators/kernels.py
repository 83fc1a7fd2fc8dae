"""Kernels for the product of an unfolded tensor with all other factors, and the exchanges around them."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SparseTensor, factor_names
from .algebra import khatri_rao, rank_of
from .indexing import unfold
from .placement import Placed

#: A factor below this size may be broadcast; beyond it the join shuffles.
BROADCAST_BYTES = 64 << 20


def _tagged(factor: DataFrame, mode: int) -> DataFrame:
    return factor.select(*[c for c in ("cell",) if c in factor.columns], F.col("idx").alias(f"i{mode}"), *[F.col(c).alias(f"_{mode}{c}") for c in factor_names(rank_of(factor))])


def _product(modes: list[int], k: int) -> Column:
    return reduce(lambda a, n: a * F.col(f"_{n}f{k}"), modes, F.col("val"))


def small_enough(length: int, rank: int) -> bool:
    return length * (rank + 1) * 8 <= BROADCAST_BYTES


def mttkrp_join(tensor: SparseTensor, factors: list[DataFrame], mode: int, broadcast: bool | None = None, hint: str | None = None) -> DataFrame:
    """Join each other factor on its index, multiply the columns, sum by slice.

    ``broadcast`` None broadcasts the factors whose size is proven small by their
    mode's length; True insists on it, and a factor beyond the bound is refused.
    """
    rank = rank_of(factors[mode])
    others = [n for n in range(tensor.modes) if n != mode]
    rows = tensor.df
    for n in others:
        side = _tagged(factors[n], n)
        fits = small_enough(tensor.dims[n], rank)
        if broadcast and not fits:
            raise ValueError(f"factor {n} is too large to broadcast")
        if hint:
            side = side.hint(hint)
        elif broadcast or (broadcast is None and fits):
            side = F.broadcast(side)
        rows = rows.join(side, f"i{n}")
    return rows.groupBy(F.col(f"i{mode}").alias("idx")).agg(*[F.sum(_product(others, k)).alias(f"f{k}") for k in range(rank)])


def fold_rows(partials: DataFrame, rank: int, p: int) -> DataFrame:
    """Send the cells' partial rows (owner, idx, f0 ..) to their owners and add them there."""
    return partials.repartitionById(p, F.col("owner")).groupBy("owner", "idx").agg(*[F.sum(c).alias(c) for c in factor_names(rank)])


def _sides(placed: Placed, factors: list[DataFrame], mode: int) -> dict[int, DataFrame]:
    """The other factors' rows at the cells, from whole factors or rows expanded before."""
    return {n: a if "cell" in a.columns else placed.expand(a, n) for n, a in enumerate(factors) if n != mode}


def mttkrp_cell(placed: Placed, factors: list[DataFrame], mode: int) -> DataFrame:
    """Joins inside cells, then the fold: (owner, idx, f0 ..).

    Nonzeros are read where they lie; the rows sent to a cell are hashed there, so
    neither an exchange nor a sort touches a nonzero.
    """
    rank, rows = rank_of(factors[mode]), placed.cells(mode)
    sides = _sides(placed, factors, mode)
    for n, side in sides.items():
        sent = _tagged(side, n).repartitionById(placed.p, F.col("cell"))
        rows = rows.join(sent.hint("shuffle_hash"), ["cell", f"i{n}"])
    sums = [F.sum(_product(list(sides), k)).alias(f"f{k}") for k in range(rank)]
    if not placed.folds:
        return rows.groupBy(F.col("cell").alias("owner"), F.col(f"i{mode}").alias("idx")).agg(*sums)
    partial = rows.groupBy("cell", F.col(f"i{mode}").alias("idx")).agg(*sums).join(placed.register(mode).hint("shuffle_hash"), ["cell", "idx"])
    return fold_rows(partial.select("owner", "idx", *factor_names(rank)), rank, placed.p)


def mttkrp_fiber(placed: Placed, factors: list[DataFrame], mode: int) -> DataFrame:
    """Per cell over blocks of nonzeros in index order, then the fold: (owner, idx, f0 ..).

    Along the last mode a fibre is summed first, so that the other factors are
    multiplied once a fibre; for the last mode itself a fibre's product of the other
    factors is formed once.  A task holds its cell's blocks, the rows sent to it and
    one block's products.
    """
    rank, modes, folds = rank_of(factors[mode]), placed.modes, placed.folds
    names = factor_names(rank)
    parts = [side.select("cell", F.lit(n).alias("mode"), "idx", F.lit(0).alias("owner"), *names) for n, side in _sides(placed, factors, mode).items()]
    if folds:  # the register stands where the cell is; it travels with the rows for want of a third side
        parts.append(placed.register(mode).select("cell", F.lit(mode).alias("mode"), "idx", F.col("owner").cast("int").alias("owner"), *[F.lit(0.0).alias(c) for c in names]))
    stream = reduce(DataFrame.unionByName, parts)
    last = modes - 1

    def one(blocks: pa.Table, rows: pa.Table) -> pa.Table:
        of, idx = rows.column("mode").to_numpy(), rows.column("idx").to_numpy()
        values = np.column_stack([rows.column(c).to_numpy() for c in names]) if len(rows) else np.zeros((0, rank))
        if not len(blocks):
            return pa.table({"owner": pa.array([], pa.int32()), "idx": pa.array([], pa.int64()), **{c: pa.array([], pa.float64()) for c in names}})
        known = {}
        if not folds:  # the slices of a slab's cell are its own
            mine = np.unique(np.concatenate([b.values.to_numpy() for b in blocks.column(f"c{mode}")]))
            known[mode] = mine, np.full(len(mine), blocks.column("cell")[0].as_py())
        for n in range(modes):
            if n in known:
                continue
            own = np.flatnonzero(of == n)
            order = own[np.argsort(idx[own], kind="stable")]
            known[n] = idx[order], values[order] if n != mode else rows.column("owner").to_numpy()[order]
        total = np.zeros((len(known[mode][0]), rank))
        for k in range(len(blocks)):
            at = [np.searchsorted(known[n][0], blocks.column(f"c{n}")[k].values.to_numpy()) for n in range(modes)]
            val = blocks.column("val")[k].values.to_numpy()
            fresh = np.ones(len(val), dtype=bool)
            fresh[1:] = np.any([a[1:] != a[:-1] for a in at[:last]], axis=0)
            runs = np.flatnonzero(fresh)
            others = [known[n][1][at[n][runs]] for n in range(last) if n != mode]
            if mode == last:
                part = reduce(np.multiply, others)[np.cumsum(fresh) - 1] * val[:, None]
                target = at[last]
            else:
                part = reduce(np.multiply, others, np.add.reduceat(val[:, None] * known[last][1][at[last]], runs, axis=0))
                target = at[mode][runs]
            order = np.argsort(target, kind="stable")
            goal = target[order]
            begin = np.flatnonzero(np.concatenate(([True], goal[1:] != goal[:-1])))
            total[goal[begin]] += np.add.reduceat(part[order], begin, axis=0)
        return pa.table({"owner": pa.array(known[mode][1], pa.int32()), "idx": known[mode][0], **{c: np.ascontiguousarray(total[:, j]) for j, c in enumerate(names)}})

    schema = ", ".join(["owner int, idx long", *(f"{c} double" for c in names)])
    sent = stream.withColumnRenamed("cell", "to_cell").repartitionById(placed.p, F.col("to_cell"))
    partial = placed.packed(mode).groupBy("cell").cogroup(sent.groupBy("to_cell")).applyInArrow(one, schema)
    return fold_rows(partial, rank, placed.p) if folds else partial


def mttkrp_explicit(tensor: SparseTensor, factors: list[DataFrame], mode: int) -> DataFrame:
    """Unfolded tensor times the materialised product of the factors; small tensors only."""
    rank = rank_of(factors[mode])
    others = [n for n in range(tensor.modes) if n != mode]
    product, rows = factors[others[-1]], tensor.dims[others[-1]]
    for n in reversed(others[:-1]):  # the first mode varies fastest, so it stands innermost
        product = khatri_rao(product, factors[n], tensor.dims[n])
    side = product.select(F.col("idx").alias("col"), *factor_names(rank))
    return unfold(tensor, mode).join(side, "col").groupBy(F.col("row").alias("idx")).agg(*[F.sum(F.col("val") * F.col(c)).alias(c) for c in factor_names(rank)])


def mttkrp_componentwise(tensor: SparseTensor, long_factors: DataFrame, mode: int) -> DataFrame:
    """One join a mode on long factors: (idx, comp, val)."""
    rows = tensor.df.withColumn("part", F.col("val"))
    for j, n in enumerate(k for k in range(tensor.modes) if k != mode):
        side = long_factors.filter(F.col("mode") == n).select(F.col("idx").alias(f"i{n}"), "comp", F.col("val").alias(f"v{n}"))
        rows = rows.join(side, [f"i{n}"] if j == 0 else [f"i{n}", "comp"]).withColumn("part", F.col("part") * F.col(f"v{n}"))
    return rows.groupBy(F.col(f"i{mode}").alias("idx"), "comp").agg(F.sum("part").alias("val"))
