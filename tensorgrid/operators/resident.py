"""A fit whose nonzeros are sent to their cells and numbered there once: an iteration is six short jobs of one stage, without any shuffle.

A cell's task numbers the rows that its nonzeros touch and writes the numbered nonzeros, in blocks, to a file of
the shared folder; the cells learn the owners of their rows once.  An update of a mode is two jobs with a task a cell: every cell
multiplies and writes its partial rows for their owners (*fold*); every owner adds what it is sent, writes the unsolved rows for the
cells that need them (*expand*), and returns their Gram, F x F numbers, which the driver adds.  Cells solve the rows as they read them.
A slab's slice lies in one cell: no fold, one job.  With ``storage`` ``all`` every row goes to every cell.

A task reads its cell's blocks (about 20 bytes a nonzero of three modes), the rows that it touches and one block's products.
Tasks keep nothing, and write whole files under names of their own iteration, so that each can be repeated by itself.
"""

from __future__ import annotations

import math
import pickle
import time
import uuid
from collections.abc import Callable, Iterator
from functools import partial, reduce

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import lattice
from ..model import KruskalModel, factor_names
from ..session import fresh_folder, materialise
from . import algebra
from .layouts import Layout

#: Nonzeros of a block, whose places fit 16 bits and whose rows of products stay in a core's cache.
BLOCK = 1 << 12
#: Rows that are made or put out at once.
ROWS = 1 << 16


class Store:
    """Files of one shared folder: whole objects, and lists of arrays of which a reader takes one."""

    def __init__(self, folder: str):
        self.files, self.at = pafs.FileSystem.from_uri(folder) if folder.startswith(("file:", "hdfs:", "viewfs:", "s3:")) else (pafs.LocalFileSystem(), folder)

    def _write(self, name: str, parts: list) -> None:
        hidden = f"{self.at}/_{name}-{uuid.uuid4().hex}"
        with self.files.open_output_stream(hidden) as out:
            for p in parts:
                out.write(p)
        self.files.move(hidden, f"{self.at}/{name}")

    def save(self, name: str, value) -> None:
        kept: list[pickle.PickleBuffer] = []
        body = pickle.dumps(value, protocol=5, buffer_callback=kept.append)
        raw = [k.raw() for k in kept]
        self._write(name, [np.array([len(body), len(raw), *[len(r) for r in raw]], dtype=np.int64).tobytes(), body, *[pa.py_buffer(r) for r in raw]])

    def load(self, name: str):
        with self.files.open_input_file(f"{self.at}/{name}") as found:
            whole = found.read_buffer()
        n, many = np.frombuffer(whole, dtype=np.int64, count=2)
        sizes, at = np.frombuffer(whole, dtype=np.int64, count=int(many), offset=16), 16 + 8 * int(many)
        ends = np.cumsum(np.concatenate(([at + n], sizes)))
        return pickle.loads(whole[at : at + int(n)], buffers=[whole[int(lo) : int(hi)] for lo, hi in zip(ends[:-1], ends[1:], strict=True)])

    def send(self, name: str, cell: int, parts: list[np.ndarray]) -> None:
        """Part t is for cell t; an array that is the part of several cells is written once."""
        once = {id(p): p for p in parts}
        ends = np.cumsum([0] + [p.nbytes for p in once.values()]) + 16 * len(parts)
        place = {k: (lo, hi) for k, lo, hi in zip(once, ends[:-1], ends[1:], strict=True)}
        bounds = np.array([place[id(p)] for p in parts], dtype=np.int64)
        self._write(f"{name}-{cell}", [bounds.tobytes(), *[pa.py_buffer(np.ascontiguousarray(p)) for p in once.values() if p.size]])

    def receive(self, name: str, cell: int, p: int, kind=np.float64) -> Iterator[np.ndarray]:
        """What each cell has sent to this one, flat."""
        for t in range(p):
            with self.files.open_input_file(f"{self.at}/{name}-{t}") as found:
                lo, hi = np.frombuffer(found.read_at(16, 16 * cell), dtype=np.int64)
                yield np.frombuffer(found.read_at(int(hi - lo), int(lo)), dtype=kind)

    def forget(self, name: str) -> None:
        try:
            self.files.delete_file(f"{self.at}/{name}")
        except FileNotFoundError:
            pass


class Products:
    """A cell's nonzeros of one view in blocks in index order, with the fibres of the last mode and the order of each target."""

    def __init__(self, last: int, blocks: list):
        self.last, self.blocks = last, blocks

    @classmethod
    def of(cls, at: list[np.ndarray], val: np.ndarray, wanted: list[int]) -> "Products":
        self = cls(len(at) - 1, [])
        order = _order(at)
        for lo in range(0, len(val), BLOCK):
            part = order[lo : lo + BLOCK]
            here = [a[part] for a in at]
            fresh = np.ones(len(part), dtype=bool)
            fresh[1:] = np.any([a[1:] != a[:-1] for a in here[: self.last]], axis=0)
            runs = np.flatnonzero(fresh)
            goals = {}
            for n in wanted:
                target = here[n] if n == self.last else here[n][runs]
                by = np.argsort(target, kind="stable")
                begin = np.flatnonzero(np.concatenate(([True], np.diff(target[by]) != 0)))
                goals[n] = by.astype(np.uint16), begin.astype(np.uint16), target[by][begin]
            fibre = (np.cumsum(fresh) - 1).astype(np.uint16) if self.last in wanted else None
            self.blocks.append((val[part], here[self.last], runs.astype(np.uint16), [h[runs] for h in here[: self.last]], fibre, goals))
        return self

    def product(self, rows: list[np.ndarray], mode: int, length: int) -> np.ndarray:
        """Sums by target row of the nonzeros times the other modes' rows."""
        total = np.zeros((length, next(r for r in rows if r is not None).shape[1]))
        for val, tail, runs, heads, fibre, goals in self.blocks:
            by, begin, goal = goals[mode]
            others = [rows[n].take(heads[n], axis=0) for n in range(self.last) if n != mode]
            if mode == self.last:
                part = reduce(np.multiply, others).take(fibre.take(by), axis=0)
                part *= val.take(by)[:, None]
            else:
                part = rows[self.last].take(tail, axis=0)
                part *= val[:, None]
                if len(runs) < len(val):
                    part = np.add.reduceat(part, runs, axis=0)
                for o in others:
                    part *= o
                part = part.take(by, axis=0)
            total[goal] += np.add.reduceat(part, begin, axis=0) if len(begin) < len(part) else part
        return total


def _order(at: list[np.ndarray]) -> np.ndarray:
    """The order of coordinates; those that fit are sorted as one number."""
    sizes = [int(a.max(initial=0)) + 1 for a in at]
    if math.prod(sizes) >= 1 << 62:
        return np.lexsort(at[::-1])
    key = at[0].astype(np.int64)
    for a, d in zip(at[1:], sizes[1:], strict=True):
        key *= d
        key += a
    return np.argsort(key)


def _dense(idx: np.ndarray, length: int) -> bool:
    """Whether a table over a mode of this length is small beside the indices."""
    return length <= 4 * len(idx)


def _distinct(idx: np.ndarray, length: int) -> np.ndarray:
    """The distinct ones of a mode's indices in order, as long integers."""
    if not _dense(idx, length):
        return np.unique(idx).astype(np.int64)
    seen = np.zeros(length, dtype=bool)
    seen[idx] = True
    return np.flatnonzero(seen)


def _places(known: np.ndarray, idx: np.ndarray, length: int = 1 << 62) -> np.ndarray:
    """Where indices stand among the known ones, which hold them all."""
    kind = np.int32 if len(known) < 1 << 31 else np.int64
    if not _dense(idx, length):
        return np.searchsorted(known, idx).astype(kind)
    at = np.zeros(length, dtype=kind)
    at[known] = np.arange(len(known), dtype=kind)
    return at.take(idx)


def _start(mode: int, idx: np.ndarray, rank: int) -> np.ndarray:
    return np.column_stack([lattice.entry_np(mode, idx, k) for k in range(rank)]) if len(idx) else np.zeros((0, rank))


def _read(batches: Iterator[pa.RecordBatch], modes: int, narrow: list[bool]) -> tuple[int | None, dict[int, list[np.ndarray]], dict[int, tuple[np.ndarray, np.ndarray]]]:
    """A cell, its nonzeros of each view (indices, values), and of each mode the owners that it is asked for (index, owner)."""
    cell, found = None, {}
    for batch in batches:
        view = batch.column(0).to_numpy()
        cell = batch.column(1)[0].as_py() if len(view) else cell
        for v in np.unique(view):
            rows = np.flatnonzero(view == v)
            columns = [batch.column(2 + n).to_numpy()[rows].astype(np.int32 if narrow[n] and v >= 0 else np.int64) for n in range(modes)] + [batch.column(2 + modes).to_numpy()[rows]]
            found.setdefault(int(v), []).append(columns if v >= 0 else columns[:2])
    joined = {v: [np.concatenate(c) for c in zip(*parts, strict=True)] for v, parts in found.items()}
    homes = {}
    for n in range(modes):
        idx, owner = joined.pop(-1 - n, (np.zeros(0, np.int64),) * 2)
        order = np.argsort(idx)
        homes[n] = idx[order], owner[order]
    return cell, joined, homes


class Fit:
    """What the tasks of one fit share; its methods are the phases, each run once a cell."""

    def __init__(self, folder: str, p: int, dims: tuple[int, ...], rank: int, folds: bool, everywhere: bool):
        self.folder, self.p, self.dims, self.rank, self.folds, self.everywhere = folder, p, dims, rank, folds, everywhere
        self.modes = len(dims)
        self.single = folds or p == 1  # a slab of one cell holds its nonzeros once, too

    @property
    def store(self) -> Store:
        return Store(self.folder)

    def view(self, mode: int) -> int:
        return 0 if self.single else mode

    def settle(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Numbers and writes a cell's nonzeros, and asks for the owners of its rows."""
        store, modes = self.store, self.modes
        cell, views, homes = _read(batches, modes, [d < 1 << 31 for d in self.dims])
        blank = [np.zeros(0, np.int64)] * modes + [np.zeros(0)]
        touched = lambda v, n: _distinct(views.get(v, blank)[n], self.dims[n])
        need, made = [], []  # the rows of a mode that the cell reads, and those that its products have
        for n in range(modes):
            others = sorted({self.view(k) for k in range(modes) if self.folds or k != n})
            need.append(np.arange(self.dims[n], dtype=np.int64) if self.everywhere else reduce(np.union1d, [touched(v, n) for v in others]))
            made.append(need[n] if self.single else touched(n, n))
        values = views.get(0, blank)[-1]
        squares = float(values @ values)
        for v in sorted({self.view(n) for n in range(modes)}):
            rows = views.pop(v, blank)
            at = [_places(made[n] if n == v and not self.single else need[n], rows[n], self.dims[n]) for n in range(modes)]
            store.save(f"blocks-{v}-{cell}", Products.of(at, rows[-1], [n for n in range(modes) if self.view(n) == v]).blocks)
        for n in range(modes):
            store.send(f"ask-{n}", cell, [need[n][need[n] % self.p == t] for t in range(self.p)])
            store.save(f"homes-{n}-{cell}", homes[n])
        store.save(f"rows-{cell}", (need, made))
        yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int64()), pa.array([np.array([squares]).tobytes()])], names=["cell", "out"])

    def answer(self, cell: int) -> None:
        store = self.store
        for n in range(self.modes):
            idx, owner = store.load(f"homes-{n}-{cell}")
            store.send(f"told-{n}", cell, [owner[np.searchsorted(idx, a)] for a in store.receive(f"ask-{n}", cell, self.p, np.int64)])

    def request(self, cell: int) -> None:
        store = self.store
        need, made = store.load(f"rows-{cell}")
        fetch = []
        for n in range(self.modes):
            owner = np.zeros(len(need[n]), dtype=np.int64)
            for t, o in enumerate(store.receive(f"told-{n}", cell, self.p, np.int64)):
                owner[need[n] % self.p == t] = o
            fetch.append([np.flatnonzero(owner == t) for t in range(self.p)])
            store.send(f"want-{n}", cell, [need[n][f] for f in fetch[n]])
            store.save(f"reads-{n}-{cell}", (need[n], fetch[n], len(made[n])))

    def grant(self, cell: int) -> np.ndarray:
        """The rows that a cell keeps and where others' rows stand among them; returns its share of the start factors' Grams."""
        store, grams = self.store, []
        made = store.load(f"rows-{cell}")[1]
        for n in range(self.modes):
            wanted = list(store.receive(f"want-{n}", cell, self.p, np.int64))
            keep = reduce(np.union1d, wanted if self.folds else [*wanted, made[n]])
            give = [_places(keep, w) for w in wanted]
            store.save(f"keeps-{n}-{cell}", (keep, give, give if self.folds else [_places(keep, made[n])]))
            mine, g = range(cell, self.dims[n], self.p), np.zeros((self.rank, self.rank))
            for lo in range(0, len(mine), ROWS):
                x = _start(n, np.asarray(mine[lo : lo + ROWS], dtype=np.int64), self.rank)
                g += x.T @ x
            grams.append(g)
        return np.stack(grams)

    def rows(self, cell: int, mode: int, made: int, w: np.ndarray | None) -> np.ndarray:
        """The rows of a mode that the cell reads, solved by ``w`` as they come."""
        need, fetch, _ = self.store.load(f"reads-{mode}-{cell}")
        if not made:
            return _start(mode, need, self.rank)
        out = np.empty((len(need), self.rank))
        for places, rows in zip(fetch, self.store.receive(f"expand-{mode}-{made}", cell, self.p), strict=True):
            out[places] = rows.reshape(-1, self.rank) @ w
        return out

    def multiply(self, cell: int, mode: int, made: list[int], maps: list) -> np.ndarray:
        store = self.store
        length = store.load(f"reads-{mode}-{cell}")[2]
        factors = [self.rows(cell, n, made[n], maps[n]) if n != mode else None for n in range(self.modes)]
        return Products(self.modes - 1, store.load(f"blocks-{self.view(mode)}-{cell}")).product(factors, mode, length)

    def fold(self, cell: int, mode: int, it: int, made: list[int], maps: list) -> None:
        part = self.multiply(cell, mode, made, maps)
        self.store.send(f"fold-{mode}-{it}", cell, [part[f] for f in self.store.load(f"reads-{mode}-{cell}")[1]])

    def add(self, cell: int, mode: int, it: int, made: list[int], maps: list, low: np.ndarray | None, whole: bool = False, kept: bool = True) -> np.ndarray:
        """An owner's rows: unsolved, sent and their Gram returned, or solved with ``low`` (a Cholesky factor, or a ``whole`` inverse) and the sums and largest of their squares returned; unsolved ones that are not ``kept`` are only sent."""
        store = self.store
        keep, give, take = store.load(f"keeps-{mode}-{cell}")
        hat = np.zeros((len(keep), self.rank))
        for places, rows in zip(take, store.receive(f"fold-{mode}-{it}", cell, self.p) if self.folds else [self.multiply(cell, mode, made, maps)], strict=True):
            hat[places] += rows.reshape(-1, self.rank)
        store.forget(f"fold-{mode}-{it - 1}-{cell}")
        store.forget(f"hat-{mode}-{it - 1}-{cell}")
        if low is None:
            if kept:
                store.save(f"hat-{mode}-{it}-{cell}", hat)
            self.expand(store, cell, mode, it, hat, give)
            return hat.T @ hat
        solved = hat @ low if whole else algebra.substitute(low, hat)
        store.save(f"hat-{mode}-{it}-{cell}", solved)
        store.save(f"right-{mode}-{cell}", hat)
        return np.vstack([(solved * solved).sum(axis=0), (solved * solved).max(axis=0, initial=0)])

    def scale(self, cell: int, mode: int, it: int, over: np.ndarray) -> np.ndarray:
        """Scales solved rows and sends them; returns their Gram and their products with the right sides."""
        store = self.store
        hat, fresh = store.load(f"right-{mode}-{cell}"), store.load(f"hat-{mode}-{it}-{cell}") * over[None, :]
        self.expand(store, cell, mode, it, fresh, store.load(f"keeps-{mode}-{cell}")[1])
        return np.vstack([fresh.T @ fresh, (hat * fresh).sum(axis=0)[None, :]])

    def expand(self, store: Store, cell: int, mode: int, it: int, rows: np.ndarray, give: list[np.ndarray]) -> None:
        store.send(f"expand-{mode}-{it}", cell, [rows[give[0]]] * self.p if self.everywhere else [rows[g] for g in give])
        store.forget(f"expand-{mode}-{it - 1}-{cell}")

    def emit(self, made: list[int], ends: list[np.ndarray]) -> Callable:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names = factor_names(self.rank)
            for cell in (c for b in batches for c in b.column(0).to_pylist()):
                for n in range(self.modes):
                    keep = self.store.load(f"keeps-{n}-{cell}")[0]
                    x = self.store.load(f"hat-{n}-{made[n]}-{cell}") @ ends[n] if made[n] else _start(n, keep, self.rank)
                    for lo in range(0, len(keep), ROWS):
                        part = x[lo : lo + ROWS]
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), n), pa.int32()), pa.array(keep[lo : lo + ROWS]), *(pa.array(np.ascontiguousarray(part[:, k])) for k in range(self.rank))], names=["mode", "idx", *names])

        return run


def _each(spark: SparkSession, p: int, phase: Callable) -> list[np.ndarray]:
    """A phase for every cell, the cells dealt to at most a task a core; what the cells return (F x F numbers each), in their order."""
    context = spark.sparkContext
    return context.parallelize(range(p), max(1, min(p, context.defaultParallelism))).map(phase).collect()


def _total(found: list[np.ndarray], *shape: int) -> np.ndarray:
    return reduce(np.add, [f.reshape(shape) for f in found])


def fit_resident(layout: Layout, rank: int, iterations: int, tol: float = 0.0, update: str = "stable", on_singular: str = "ridge", norm: str = "l2", factors: bool = True) -> KruskalModel:
    """The fit of :func:`als.fit_als` from the lattice start; without ``factors`` the model has its weights and trace only."""
    t, folds, p = layout.tensor, layout.kind != "slab", layout.p
    spark, names, modes, began = t.df.sparkSession, t.names, t.modes, time.time()
    views = {0: layout.cells} if folds or p == 1 else layout.views
    long = lambda c: F.col(c).cast("long")
    cell = lambda c: F.col(c).cast("int").alias("cell")
    parts = [v.select(F.lit(k).alias("view"), cell("cell"), *[long(c).alias(c) for c in names], F.col("val").cast("double").alias("val")) for k, v in views.items()]
    fill = [F.lit(0).cast("long").alias(c) for c in names[2:]]
    # who owns a row is asked from the cell that the row's index names; a cell without rows has itself as a row of no view
    parts.append(layout.owners.select((F.lit(-1) - F.col("mode")).cast("int").alias("view"), (F.col("idx") % p).cast("int").alias("cell"), long("idx").alias(names[0]), long("owner").alias(names[1]), *fill, F.lit(0.0).alias("val")))
    parts.append(spark.range(p).select(F.lit(-1 - modes).alias("view"), cell("id"), *[F.lit(0).cast("long").alias(c) for c in names], F.lit(0.0).alias("val")))
    fed = reduce(DataFrame.unionByName, parts).repartitionById(p, F.col("cell"))
    folder = fresh_folder(spark, "fit")
    place = spark._jvm.org.apache.hadoop.fs.Path(folder)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(place)
    fit = Fit(folder, p, t.dims, rank, folds, layout.storage == "all" and not folds)
    norm_x = float(sum(np.frombuffer(bytes(r.out))[0] for r in sorted(fed.mapInArrow(fit.settle, "cell long, out binary").collect())))
    _each(spark, p, fit.answer)
    _each(spark, p, fit.request)
    grams = list(_total(_each(spark, p, fit.grant), modes, rank, rank))
    made, maps, ends = [0] * modes, [None] * modes, [None] * modes  # the iteration that a mode's rows are of, and what solves them
    weights, trace, before, ready = np.ones(rank), [], None, time.time()
    for it in range(1, iterations + 1):
        started = time.time()
        for n in range(modes):
            m = algebra.normal_matrix(grams, n)
            if folds:
                _each(spark, p, partial(fit.fold, mode=n, it=it, made=made, maps=maps))
            if update == "onepass" and norm == "l2" and np.linalg.cond(m) < 1e8:
                inv = algebra.inverse(m, on_singular)
                g = _total(_each(spark, p, partial(fit.add, mode=n, it=it, made=made, maps=maps, low=None, kept=factors and (tol > 0 or it == iterations))), rank, rank)
                weights = np.sqrt(np.maximum(np.diag(inv @ g @ inv), 0))
                maps[n] = ends[n] = inv * algebra.reciprocals(weights)[None, :]
                grams[n], inner = maps[n].T @ g @ maps[n], float(weights @ np.diag(g @ maps[n]))
            else:
                low = algebra.cholesky(m, on_singular)
                whole = low is None
                low = np.linalg.pinv(m, hermitian=True) if whole else low
                sizes = [f.reshape(2, rank) for f in _each(spark, p, partial(fit.add, mode=n, it=it, made=made, maps=maps, low=low, whole=whole))]
                weights = np.sqrt(sum(s[0] for s in sizes) if norm == "l2" else reduce(np.maximum, [s[1] for s in sizes]))
                over = algebra.reciprocals(weights)
                both = _total(_each(spark, p, partial(fit.scale, mode=n, it=it, over=over)), rank + 1, rank)
                maps[n], ends[n], grams[n], inner = np.eye(rank), np.diag(over), both[:rank], float(both[rank] @ weights)
            made[n] = it
        norm_z = algebra.model_norm_sq(weights, grams)
        res = algebra.residual(norm_x, norm_z, inner)
        done = 1 - res / np.sqrt(norm_x) if norm_x else 1.0
        trace.append({"iter": it, "norm_x_sq": norm_x, "norm_z_sq": norm_z, "inner_xz": inner, "residual": res, "fit": float(done), "seconds": time.time() - started})
        if before is not None and abs(done - before) < tol:
            break
        before = done
    schema = ", ".join(["mode int, idx long", *(f"{c} double" for c in factor_names(rank))])
    rows = factors and materialise(spark.range(0, p, 1, p).mapInArrow(fit.emit(made, ends), schema), "model")
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    found = [rows.filter(F.col("mode") == n).select("idx", *factor_names(rank)) for n in range(modes)] if factors else []
    return KruskalModel(weights, found, trace, ready - began)
