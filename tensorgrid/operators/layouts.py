"""Grid, slab and scatter layouts.

A layout tags every nonzero with its cell by an expression over the coordinates
alone (chunk borders are order keys), so tagging needs no join; the one exchange
of the tensor is the final placement by cell.
"""

from __future__ import annotations

import itertools
import math
import threading
from dataclasses import dataclass, field
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SparseTensor
from ..session import at_once, materialise
from . import balance, ownership, shape as shapes
from .indexing import order_key, permute, rank_by, slice_counts  # noqa: F401  (permute is used from here)


@dataclass
class ModeSplit:
    """A mode's slices in order (idx, pos, okey, cnt), chunk edges by position, and the order key that begins each chunk."""

    positions: DataFrame
    edges: list[int]
    borders: list[str | None]
    loads: list[tuple[int, int, int, int]]

    def chunk_of(self, key: Column) -> Column:
        """Number of borders at or below an order key."""
        return _at_or_below(["~" if b is None else b for b in self.borders[1:]], key)

    def chunk_at(self, pos: Column) -> Column:
        return _at_or_below([int(e) for e in self.edges[1:-1]], pos)


def _at_or_below(borders: list, key: Column) -> Column:
    """How many of the borders, which ascend, are at or below a key, by halving."""

    def within(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key >= F.lit(borders[mid]), within(mid + 1, hi)).otherwise(within(lo, mid))

    return within(0, len(borders))


def _histogram(tensor: SparseTensor, mode: int, seed: int | None) -> tuple[DataFrame, balance.Prefix]:
    """A mode's permuted histogram and its prefix sums: written once for a tensor, whatever the layouts and chunk counts made of it."""
    with _guard:  # of threads that ask for one histogram the first makes it
        lock = tensor.locks.setdefault((mode, seed), threading.Lock())
    with lock:
        return _made_histogram(tensor, mode, seed)


_guard = threading.Lock()


def _made_histogram(tensor: SparseTensor, mode: int, seed: int | None) -> tuple[DataFrame, balance.Prefix]:
    if (mode, seed) not in tensor.histograms:
        every = tensor.df.sparkSession.range(tensor.dims[mode]).select(F.col("id").alias("idx")).join(slice_counts(tensor, mode), "idx", "left")
        hist = rank_by(every.select("idx", order_key(mode, F.col("idx"), seed).alias("okey"), F.coalesce("cnt", F.lit(0)).alias("cnt")), "okey", "pos").select("idx", "pos", "okey", "cnt")
        tensor.histograms[mode, seed] = hist, balance.Prefix(hist, tensor.dims[mode])
    return tensor.histograms[mode, seed]


def split_mode(tensor: SparseTensor, mode: int, chunks: int, seed: int | None = 7, method: str = "greedy") -> ModeSplit:
    hist, prefix = _histogram(tensor, mode, seed)
    edges = balance.METHODS[method](prefix, chunks)
    at = {r.pos: r.okey for r in hist.filter(F.col("pos").isin([int(e) for e in set(edges[:-1])])).select("pos", "okey").collect()}  # a row a chunk
    return ModeSplit(hist, edges, [at.get(e) for e in edges[:-1]], balance.chunk_loads(prefix, edges))


def split_modes(tensor: SparseTensor, chunks: tuple[int, ...], seed: int | None = 7, method: str = "greedy") -> list[ModeSplit]:
    return at_once([lambda n=n, q=q: split_mode(tensor, n, q, seed, method) for n, q in enumerate(chunks)])


def slab_loads(tensor: SparseTensor, p: int, seed: int | None = 7, edges: str = "greedy") -> list[list[int]]:
    """Nonzeros of each slab, a list a mode, from the prefix sums."""

    def loads(mode: int) -> list[int]:
        prefix = _histogram(tensor, mode, seed)[1]
        return [n for *_, n in balance.chunk_loads(prefix, balance.METHODS[edges](prefix, p))]

    return at_once([lambda n=n: loads(n) for n in range(tensor.modes)])


@dataclass
class Layout:
    """Nonzeros with their cell, the cells that need each row, and each row's owner."""

    kind: str
    p: int
    tensor: SparseTensor
    cells: DataFrame
    owners: DataFrame | None = None
    shape: tuple[int, ...] = ()
    splits: list[ModeSplit] = field(default_factory=list)
    views: dict[int, DataFrame] = field(default_factory=dict)
    storage: str = "needed"
    needs: DataFrame | None = None
    chunks: DataFrame | None = None

    def row_needs(self) -> DataFrame:
        """Distinct (mode, idx, cell): which cells touch which rows; read back where it has been written."""
        if self.needs is not None:
            return self.needs
        names = self.tensor.names
        if self.kind == "slab":
            pairs = [F.struct(F.lit(k).alias("mode"), F.col(c).alias("idx"), F.col(f"_c{n}").alias("cell")) for k, c in enumerate(names) for n in range(len(names)) if n != k]
            return self.chunks.select(F.explode(F.array(*pairs)).alias("x")).select("x.mode", "x.idx", "x.cell").distinct()
        return self.touched(list(range(len(names))))

    def touched(self, modes: list[int]) -> DataFrame:
        """Distinct (mode, idx, cell) of the nonzeros of a grid or scatter."""
        pairs = F.explode(F.array(*[F.struct(F.lit(n).alias("mode"), F.col(self.tensor.names[n]).alias("idx")) for n in modes])).alias("x")
        return self.cells.select("cell", pairs).select("x.mode", "x.idx", "cell").distinct()

    def per_view_needs(self) -> DataFrame:
        """Slab only: (view, mode, idx, cell), a row counted in each view that needs it."""
        parts = [v.select(F.lit(n).alias("view"), F.lit(k).alias("mode"), F.col(f"i{k}").alias("idx"), "cell").distinct() for n, v in self.views.items() for k in range(self.tensor.modes) if k != n]
        out = parts[0]
        for part in parts[1:]:
            out = out.unionByName(part)
        return out


def row_connectivity(needs: DataFrame) -> DataFrame:
    return needs.groupBy("mode", "idx").agg(F.count(F.lit(1)).alias("connectivity"))


def _chunked(tensor: SparseTensor, splits: list[ModeSplit], seed: int | None) -> DataFrame:
    """The nonzeros with the chunk of each mode, _c0 ..; an order key is computed once a nonzero."""
    cut = [n for n, s in enumerate(splits) if len(s.borders) > 1]
    rows = tensor.df.withColumns({f"_k{n}": order_key(n, F.col(f"i{n}"), seed) for n in cut}) if cut else tensor.df
    return rows.withColumns({f"_c{n}": s.chunk_of(F.col(f"_k{n}")).cast("int") for n, s in enumerate(splits)}).drop(*[f"_k{n}" for n in cut])


def _cell(shape: tuple[int, ...]) -> Column:
    cell = F.lit(0)
    for n, q in enumerate(shape):
        cell = cell * q + F.col(f"_c{n}")
    return cell.cast("int")


def _layer_column(shape: tuple[int, ...], mode: int) -> Column:
    lists = F.array(*[F.array(*[F.lit(c) for c in shapes.layer(shape, mode, x)]) for x in range(shape[mode])])
    return F.element_at(lists, F.col("chunk") + 1)


def grid_layout(tensor: SparseTensor, p: int, seed: int | None = 7, fixed: tuple[int, ...] | None = None, edges: str = "greedy", owners: str | None = "greedy", salt: int = 1) -> Layout:
    """Shape, chunk edges, cells, needs, owners; without an ownership rule the layout has none and can only be counted."""
    shape = shapes.grid_shape(tensor.dims, p, fixed)
    splits = split_modes(tensor, shape, seed, edges)
    out = Layout("grid", p, tensor, _chunked(tensor, splits, seed).select(*tensor.names, "val", _cell(shape).alias("cell")), None, shape, splits)
    if owners is None:
        return out
    known = [s.positions.select(F.lit(n).alias("mode"), "idx", "pos", s.chunk_at(F.col("pos")).cast("int").alias("chunk")) for n, s in enumerate(splits)]
    # a chunk of a mode that is cut once a cell is one cell's: its rows' needs and owners follow from the histogram
    alone = [n for n, q in enumerate(shape) if q == p]
    homes = {n: splits[n].positions.select(F.lit(n).alias("mode"), "idx", "cnt", splits[n].chunk_at(F.col("pos")).cast("int").alias("chunk")).withColumn("owner", F.element_at(_layer_column(shape, n), 1).cast("int")) for n in alone}
    needed = [h.filter("cnt > 0").select("mode", "idx", F.col("owner").alias("cell")) for h in homes.values()]
    shared = [n for n in range(tensor.modes) if n not in alone]
    out.needs = needs = materialise(reduce(DataFrame.unionByName, [*needed, *([out.touched(shared)] if shared else [])]), "needs")
    if owners == "greedy":
        layers = {(n, x): shapes.layer(shape, n, x) for n, q in enumerate(shape) for x in range(q)}
        found = [h.select("mode", "idx", "chunk", "owner") for h in homes.values()]
        if shared:
            rows = reduce(DataFrame.unionByName, [known[n] for n in shared]).join(needs.filter(F.col("mode").isin(shared)), ["mode", "idx"], "left")
            found.append(ownership.assign_rows_greedy(rows, layers, salt))
        out.owners = materialise(reduce(DataFrame.unionByName, found), "owners")
        return out
    layered = known[0].withColumn("layer", _layer_column(shape, 0))
    for n, k in enumerate(known[1:], 1):
        layered = layered.unionByName(k.withColumn("layer", _layer_column(shape, n)))
    rows = layered.join(needs, ["mode", "idx"], "left").withColumn("cell", F.coalesce("cell", F.lit(-1)))
    if owners == "block":
        found = ownership.assign_rows_block(layered)
    else:  # rows that no cell touches belong to the first cell of their layer
        rows = rows.withColumn("cell", F.when(F.col("cell") < 0, F.element_at("layer", 1)).otherwise(F.col("cell")))
        found = ownership.assign_rows_min(rows) if owners == "min" else ownership.assign_rows_hash(rows)
    out.owners = materialise(found, "owners")
    return out


def slab_layout(tensor: SparseTensor, p: int, seed: int | None = 7, storage: str = "needed", edges: str = "greedy") -> Layout:
    """One copy of the tensor a mode, split by that mode alone; factor rows are split the same way."""
    splits = split_modes(tensor, (p,) * tensor.modes, seed, edges)
    chunks = _chunked(tensor, splits, seed)
    views = {n: chunks.select(*tensor.names, "val", F.col(f"_c{n}").alias("cell")) for n in range(tensor.modes)}
    owners = [s.positions.select(F.lit(n).alias("mode"), "idx", s.chunk_at(F.col("pos")).cast("int").alias("chunk")).withColumn("owner", F.col("chunk")) for n, s in enumerate(splits)]
    found = owners[0]
    for o in owners[1:]:
        found = found.unionByName(o)
    return Layout("slab", p, tensor, views[0], found, (), splits, views, storage, chunks=chunks)


def _greedy_places(names: list[str], p: int, room: float):
    """Streams nonzeros in order to the open cell that holds most of their rows, ties to the lightest and then the lowest cell.

    A cell is open while it holds less than ``room``; if no open cell holds a row, the lightest takes the
    nonzero.  What is kept is one word a row seen so far (the cells that hold it, as bits), not the nonzeros.
    """

    def place(batches):
        load, seen = [0] * p, [{} for _ in names]
        opened = sum(1 << c for c in range(p) if 1 <= room)
        for batch in batches:
            out = []
            for keys in zip(*[batch.column(c).to_pylist() for c in names], strict=True):
                held = [0] * len(names)  # the cells that hold more than k of the nonzero's rows
                for rows, key in zip(seen, keys, strict=True):
                    mask = rows.get(key, 0)
                    for k in range(len(held) - 1, 0, -1):
                        held[k] |= held[k - 1] & mask
                    held[0] |= mask
                best = next((m for h in reversed(held) if (m := h & opened)), 0)
                if best & (best - 1):
                    bits, cell = best, -1
                    while bits:
                        c = (bits & -bits).bit_length() - 1
                        if cell < 0 or load[c] < load[cell]:
                            cell = c
                        bits &= bits - 1
                else:
                    cell = best.bit_length() - 1 if best else load.index(min(load))
                load[cell] += 1
                bit = 1 << cell
                if load[cell] + 1 > room:
                    opened &= ~bit
                for rows, key in zip(seen, keys, strict=True):
                    rows[key] = rows.get(key, 0) | bit
                out.append(cell)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in (*names, "val")), pa.array(out, pa.int32())], names=[*names, "val", "cell"])

    return place


def scatter_layout(tensor: SparseTensor, p: int, method: str = "random", cap: float = 1.10, most: int | None = None, owners: str | None = "min") -> Layout:
    """Every nonzero placed by itself: at random, or greedily where most of its rows are already.

    Greedy placement is one pass in index order, each choice resting on all before it, so one task takes
    it; ``most`` refuses (``part``) above a number of nonzeros.
    """
    if method == "random":
        mixed = sum((F.col(c) % 1048576 * F.lit(m).cast("long") for c, m in zip(tensor.names, (7919, 104729, 1299709, 15485863, 32452843), strict=False)), F.lit(12345).cast("long"))
        cells = tensor.df.withColumn("cell", (F.floor(mixed / 64) % p).cast("int"))
    else:
        many = tensor.df.count()
        if most is not None and many > most:
            raise ValueError(f"part: greedy placement takes at most {most} nonzeros")
        names = tensor.names
        schema = ", ".join([*(f"{c} long" for c in names), "val double", "cell int"])
        ordered = tensor.df.select(*names, "val").repartition(1).sortWithinPartitions(*names)
        cells = materialise(ordered.mapInArrow(_greedy_places(names, p, cap * many / p), schema), "scatter")
    out = Layout("scatter", p, tensor, cells)
    if owners is None:
        return out
    out.needs = materialise(out.row_needs(), "needs")
    needs = out.needs.withColumn("chunk", F.lit(0))
    out.owners = ownership.assign_rows_min(needs) if owners == "min" else ownership.assign_rows_hash(needs)
    return out


def all_cells(shape: tuple[int, ...]) -> list[tuple[int, tuple[int, ...]]]:
    return [(shapes.cell_number(c, shape), c) for c in itertools.product(*[range(q) for q in shape])]


def cells_of(shape: tuple[int, ...]) -> int:
    return math.prod(shape)
