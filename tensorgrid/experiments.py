"""The experiments: one row per layout, number of cells and tensor."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .model import SparseTensor
from .operators import algebra, als, kernels, layouts, shape
from .operators.placement import place
from .plans import measures
from .session import at_once, materialise

#: The six workloads, numbers of cells for balance, for volume and for scaling, and iterations of a whole fit.
WORKLOADS = ("longmode", "trigram", "tag", "review", "ucube", "ulong")
BALANCE_P, VOLUME_P, SCALING_P, WHOLE_FIT = (8, 16, 64), (8, 16, 64, 128), (1, 2, 4, 8, 16), 50

#: Tensors that are made side by side.
TOGETHER = 3

Encoded = Callable[[SparkSession, str, str], SparseTensor]


def imbalance(t: SparseTensor, p: int, kinds: tuple[str, ...] = ("slab", "grid", "scatter"), seed: int | None = 7, edges: str = "greedy") -> list[tuple[str, float]]:
    counted = lambda lay: max(r.imbalance for r in measures.load_imbalance(lay).collect())
    of = {"slab": lambda: max(max(x) * p / sum(x) for x in layouts.slab_loads(t, p, seed, edges)), "grid": lambda: counted(layouts.grid_layout(t, p, seed, owners=None, edges=edges)), "scatter": lambda: counted(layouts.scatter_layout(t, p, owners=None))}
    return list(zip(kinds, at_once([of[k] for k in kinds]), strict=True))


def volume(t: SparseTensor, p: int, owners: str = "greedy") -> list[tuple[str, float, float]]:
    def of(kind: str, make: Callable) -> tuple[str, float, float]:
        r = measures.comm_summary(make()).first()
        return kind, float(r.max_rows), float(r.mean_rows)

    made = {"slab": lambda: layouts.slab_layout(t, p), "grid": lambda: layouts.grid_layout(t, p, owners=owners), "scatter": lambda: layouts.scatter_layout(t, p, owners="hash")}
    out = at_once([lambda kind=kind, make=make: of(kind, make) for kind, make in made.items()])
    return [*out, ("bound", measures.comm_bound(t.dims, p), measures.comm_bound(t.dims, p))]


def scaling(t: SparseTensor, ps: tuple[int, ...], rank: int = 16, iterations: int = 2, kinds: tuple[str, ...] = ("replica", "slab", "grid", "scatter"), kernel: str = "resident") -> list[tuple[str, int, float, float]]:
    """(layout, cells, seconds of preparation and placement, mean seconds of the iterations after the first)."""
    make = {"replica": lambda p: layouts.slab_layout(t, p, storage="all"), "slab": lambda p: layouts.slab_layout(t, p), "grid": lambda p: layouts.grid_layout(t, p), "scatter": lambda p: layouts.scatter_layout(t, p)}
    out = []
    for kind in kinds:
        for p in ps:
            held: list = []
            ready = (lambda lay: lay) if kernel == "resident" else place
            prepared = measures.timed(lambda: held.append(ready(make[kind](p))))
            model = als.fit_als(t, rank, iterations + 1, layout=held[0], kernel=kernel, update="onepass", trace_only=True)
            if kernel == "resident":
                prepared += model.prepared
            else:
                held[0].release()
            out.append((kind, p, prepared, float(np.mean([r["seconds"] for r in model.trace[1:]]))))
    return out


def each(names: tuple[str, ...], make: Callable, settings: tuple, run: Callable) -> list:
    """(name, setting, result) in order; tensors are made and settings run side by side, since most of their jobs are short."""

    def of(name: str) -> list:
        t = make(name)
        return at_once([lambda s=s: run(t, s) for s in settings])

    return [(name, s, r) for name, found in zip(names, at_once([lambda name=name: of(name) for name in names], TOGETHER), strict=True) for s, r in zip(settings, found, strict=True)]


def queries(encoded: Encoded) -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """The experiments on the given tables, with the settings of SURVEY 2.6."""

    def x1_load_imbalance(spark, sf_dir):
        rows = [(name, p, k, v) for name, p, found in each(WORKLOADS, lambda name: encoded(spark, sf_dir, name), BALANCE_P, imbalance) for k, v in found]
        return spark.createDataFrame(rows, "tensor string, p int, layout string, imbalance double")

    def x2_comm_volume(spark, sf_dir):
        rows = [(name, p, *v) for name, p, found in each(("purchase", *WORKLOADS), lambda name: encoded(spark, sf_dir, name), VOLUME_P, volume) for v in found]
        return spark.createDataFrame(rows, "tensor string, p int, layout string, max_rows double, mean_rows double")

    def x3_scaling(spark, sf_dir):
        rows = scaling(encoded(spark, sf_dir, "longmode"), SCALING_P)
        return spark.createDataFrame(rows, "layout string, p int, prepare_s double, iteration_s double")

    def x4_speedup(spark, sf_dir):
        rows = scaling(encoded(spark, sf_dir, "longmode"), SCALING_P, kinds=("grid",))
        return spark.createDataFrame([(p, s, float(p)) for p, s in measures.speedup({p: t for _, p, _, t in rows}).items()], "p int, speedup double, ideal double")

    def x5_memory_outcomes(spark, sf_dir):
        """A cell may hold half of what a replica of all factors and its share of the nonzeros take."""

        def fits(t: SparseTensor, kind: str) -> tuple[int, int, str]:
            budget = (sum(t.dims) * 16 * 8 + measures.coo_bytes(t.df.count(), t.modes) // 8) // 2
            lay = layouts.grid_layout(t, 8) if kind == "grid" else layouts.slab_layout(t, 8, storage="all" if kind == "replica" else "needed")
            top = max((r.bytes + r.tensor_bytes, r.outcome) for r in measures.factor_bytes(lay, 16, budget).collect())
            return int(top[0]), budget, top[1]

        rows = [(name, kind, *found) for name, kind, found in each(WORKLOADS, lambda name: encoded(spark, sf_dir, name), ("replica", "slab", "grid"), fits)]
        return spark.createDataFrame(rows, "tensor string, layout string, bytes long, budget long, outcome string")

    def x6_shape_pair(spark, sf_dir):
        rows = [(name, *v) for name, _, found in each(("ucube", "ulong"), lambda name: encoded(spark, sf_dir, name), (16,), volume) for v in found]
        return spark.createDataFrame(rows, "tensor string, layout string, max_rows double, mean_rows double")

    def x7_edges(spark, sf_dir):
        rows = each(WORKLOADS, lambda name: encoded(spark, sf_dir, name), ("greedy", "optimal", "uniform"), lambda t, m: imbalance(t, 16, ("grid",), edges=m)[0][1])
        return spark.createDataFrame(rows, "tensor string, edges string, imbalance double")

    def x8_permutation(spark, sf_dir):
        rows = [(name, s is not None, v) for name, s, v in each(WORKLOADS, lambda name: encoded(spark, sf_dir, name), (7, None), lambda t, s: imbalance(t, 16, ("grid",), seed=s)[0][1])]
        return spark.createDataFrame(rows, "tensor string, permuted boolean, imbalance double")

    def x9_ownership(spark, sf_dir):
        t, rows = encoded(spark, sf_dir, "purchase"), []
        for o in ("greedy", "block", "min", "hash"):
            r = measures.comm_summary(layouts.grid_layout(t, 8, owners=o)).first()
            rows.append((o, float(r.max_rows), float(r.mean_rows)))
        return spark.createDataFrame(rows, "owners string, max_rows double, mean_rows double")

    def x10_shapes(spark, sf_dir):
        t, rows = encoded(spark, sf_dir, "longmode"), []
        for name, fixed in (("primes", None), ("cube", (2, 2, 2)), ("search", shape.grid_shape_search(t.dims, t.df.count(), 8))):
            lay = layouts.grid_layout(t, 8, fixed=fixed)
            rows.append((name, "x".join(map(str, lay.shape)), float(measures.comm_summary(lay).first().mean_rows)))
        return spark.createDataFrame(rows, "rule string, shape string, mean_rows double")

    def x11_residual(spark, sf_dir):
        t = encoded(spark, sf_dir, "purchase")
        model = als.fit_als(t, 4, 1)
        last = t.modes - 1
        product = materialise(kernels.mttkrp_join(t, model.factors, last), "product")  # there already in a fit
        direct = algebra.inner_direct(t, model.factors, model.weights)
        reused = algebra.inner_reuse(product, model.factors[last], model.weights)
        seconds = [measures.timed(f, 3) for f in (lambda: algebra.inner_reuse(product, model.factors[last], model.weights), lambda: algebra.inner_direct(t, model.factors, model.weights))]
        return spark.createDataFrame([(model.trace[-1]["inner_xz"], direct, abs(reused / direct - 1) < 1e-9 and abs(model.trace[-1]["inner_xz"] / direct - 1) < 1e-9, *seconds)], "reused double, direct double, equal boolean, reused_s double, direct_s double")

    def x12_kernels(spark, sf_dir):
        """Warm: each kernel once unmeasured for its exchanges, then the mean of three runs; rows are sent as in a fit, placement is not counted."""
        t, rows = encoded(spark, sf_dir, "purchase"), []
        factors = [materialise(a, "factor") for a in als.init_factors(t, 16)]
        grid = place(layouts.grid_layout(t, 8))
        sides = [materialise(grid.expand(a, n), "rows") for n, a in enumerate(factors)]
        for name, run in {"join": lambda: kernels.mttkrp_join(t, factors, 0, hint="merge"), "broadcast": lambda: kernels.mttkrp_join(t, factors, 0, broadcast=True), "cell": lambda: kernels.mttkrp_cell(grid, sides, 0), "fiber": lambda: kernels.mttkrp_fiber(grid, sides, 0)}.items():
            go = lambda run=run: run().write.format("noop").mode("overwrite").save()
            moved = measures.counters(spark, go)
            rows.append((name, measures.timed(go, 3), moved["shuffle_rows"], moved["shuffle_bytes"], moved["spilled_bytes"]))
        grid.release()
        return spark.createDataFrame(rows, "kernel string, seconds double, shuffle_rows long, shuffle_bytes long, spilled_bytes long")

    def x13_preparation(spark, sf_dir):
        t = encoded(spark, sf_dir, "activity")
        rows = [("grid", measures.timed(lambda: layouts.grid_layout(t, 8))), ("scatter-greedy", measures.timed(lambda: layouts.scatter_layout(t, 8, "greedy")))]
        return spark.createDataFrame(rows, "layout string, seconds double")

    def x14_whole_fit(spark, sf_dir):
        t = encoded(spark, sf_dir, "review")
        return als.trace_rows(spark, als.fit_als(t, 16, WHOLE_FIT, layout=layouts.grid_layout(t, 8), kernel="resident", update="onepass"))

    return {f.__name__: f for f in (x1_load_imbalance, x2_comm_volume, x3_scaling, x4_speedup, x5_memory_outcomes, x6_shape_pair, x7_edges, x8_permutation, x9_ownership, x10_shapes, x11_residual, x12_kernels, x13_preparation, x14_whole_fit)}
