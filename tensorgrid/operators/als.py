"""Alternating least squares over any layout, with the residual from the last cached product."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice
from ..model import KruskalModel, SparseTensor
from ..session import discard, materialise
from . import algebra, kernels, resident
from .layouts import Layout
from .placement import Placed, place


def init_factors(tensor: SparseTensor, rank: int, kind: str = "lattice", seed: int = 7, bits: int = 10) -> list[DataFrame]:
    """Start factors: ``lattice`` (exact dyadic), ``gauss``, or ``slices`` (per-slice sums of the values, split over the components)."""
    spark = tensor.df.sparkSession
    if kind == "lattice":
        return [lattice.factor(spark, n, d, rank, bits) for n, d in enumerate(tensor.dims)]
    if kind == "gauss":
        return [lattice.gauss_factor(spark, d, rank, seed + n) for n, d in enumerate(tensor.dims)]
    if kind == "slices":
        return [_slice_factor(tensor, n, rank, seed) for n in range(tensor.modes)]
    raise ValueError(f"unknown start {kind}")


def _slice_factor(tensor: SparseTensor, mode: int, rank: int, seed: int) -> DataFrame:
    """Each nonzero of a slice goes to the component that a hash of its other indices names."""
    others = [c for n, c in enumerate(tensor.names) if n != mode]
    comp = F.pmod(F.xxhash64(F.lit(seed), *others), F.lit(rank))
    sums = [F.sum(F.when(comp == k, F.col("val")).otherwise(0.0)).alias(f"f{k}") for k in range(rank)]
    return _padded(tensor.df.groupBy(F.col(f"i{mode}").alias("idx")).agg(*sums), tensor.dims[mode], rank)


def _padded(rows: DataFrame, length: int, rank: int) -> DataFrame:
    """All rows of the mode; those without a nonzero are zero."""
    names = [f"f{k}" for k in range(rank)]
    return rows.sparkSession.range(length).withColumnRenamed("id", "idx").join(rows, "idx", "left").select("idx", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names])


def fit_als(
    tensor: SparseTensor,
    rank: int,
    iterations: int = 5,
    tol: float = 0.0,
    layout: Layout | Placed | None = None,
    kernel: str = "join",
    start: str | list[DataFrame] = "lattice",
    seed: int = 7,
    update: str = "stable",
    on_singular: str = "ridge",
    norm: str = "l2",
    on_iteration=None,
    trace_only: bool = False,
) -> KruskalModel:
    """Fit a weighted sum of ``rank`` rank-one tensors.

    ``kernel``: join, broadcast, cell, fiber or resident (the fiber kernel over numbered
    nonzeros that stay in files of their cells: see :mod:`resident`); cell and fiber work in the cells of
    ``layout``, which is put in place first unless it already is.  There an update is
    one fold (partial rows to their owners) and one expansion (solved rows to the
    cells that need them); nonzeros do not move.  ``update`` ``stable`` solves by
    substitution and takes separate passes for norms and Gram; ``onepass`` derives
    all from one Gram of the unsolved rows, unless the system is badly conditioned.
    ``norm`` ``max`` scales columns by their largest entry.  Stops when the fit
    changes by less than ``tol``.  ``trace_only`` lets a resident fit, whose trace alone is
    read, end without writing its factors.

    A mode's product is kept in the executors' memory and disk until it is replaced;
    what is made of it for the next products (the factor, or the rows sent to the
    cells) is written, which cuts the lineage, and deleted once replaced.  Rows
    without nonzeros join nothing and get their zeros last.
    """
    if kernel == "resident":
        if not isinstance(layout, Layout) or start != "lattice" or on_iteration is not None:
            raise ValueError("a resident fit needs a layout that is not in place yet, the lattice start, and no callback")
        model = resident.fit_resident(layout, rank, iterations, tol, update, on_singular, norm, factors=not trace_only)
        if trace_only:
            return model
        model.factors = [materialise(_padded(a, d, rank), "factor") for a, d in zip(model.factors, tensor.dims, strict=True)]
        return model
    placed = None
    if layout is not None and kernel in ("cell", "fiber"):
        placed = layout if isinstance(layout, Placed) else place(layout)
    first = list(start) if isinstance(start, list) else init_factors(tensor, rank, start, seed)
    factors = [materialise(a, "factor") for a in first]
    sides = [materialise(placed.expand(a, n), "rows") for n, a in enumerate(factors)] if placed else factors
    hats: list[DataFrame | None] = [None] * tensor.modes
    grams = [algebra.gram(a) for a in factors]
    norm_x = algebra.norm_sq(tensor)
    weights, trace, before = np.ones(rank), [], None
    for it in range(1, iterations + 1):
        began = time.time()
        for n in range(tensor.modes):
            hat = _mttkrp(tensor, sides, n, placed, kernel).persist()
            m = algebra.normal_matrix(grams, n)
            if update == "onepass" and norm == "l2" and np.linalg.cond(m) < 1e8:
                inv = algebra.inverse(m, on_singular)
                g = algebra.gram(hat)
                raw = inv @ g @ inv
                weights = np.sqrt(np.maximum(np.diag(raw), 0))
                w = inv * algebra.reciprocals(weights)[None, :]
                fresh, grams[n] = algebra.apply_map(hat, w), w.T @ g @ w
                inner = float(weights @ np.diag(g @ w))
                if placed:  # unsolved rows are sent where they lie and solved on the way
                    sent = materialise(algebra.apply_map(placed.expand(hat, n), w), "rows")
                else:
                    fresh = sent = materialise(fresh, "factor")
            else:
                solved = materialise(algebra.solve_rows(hat, m, on_singular), "solved")
                weights = algebra.column_norms(solved, norm)
                fresh = materialise(algebra.apply_map(solved, np.diag(algebra.reciprocals(weights))), "factor")
                discard(solved)
                grams[n] = algebra.gram(fresh)
                inner = algebra.inner_reuse(hat, fresh, weights) if n == tensor.modes - 1 else 0.0
                sent = materialise(placed.expand(fresh, n), "rows") if placed else fresh
            gone = (factors[n], sides[n], hats[n])
            factors[n], sides[n], hats[n] = fresh, sent, hat
            for old in gone[:2]:
                discard(old)
            if gone[2] is not None:
                gone[2].unpersist()
            if not placed:
                hat.unpersist()
        norm_z = algebra.model_norm_sq(weights, grams)
        res = algebra.residual(norm_x, norm_z, inner)
        fit = 1 - res / np.sqrt(norm_x) if norm_x else 1.0
        trace.append({"iter": it, "norm_x_sq": norm_x, "norm_z_sq": norm_z, "inner_xz": inner, "residual": res, "fit": float(fit), "seconds": time.time() - began})
        if on_iteration is not None:
            on_iteration(trace[-1])
        if before is not None and abs(fit - before) < tol:
            break
        before = fit
    done = [materialise(_padded(a, d, rank), "factor") for a, d in zip(factors, tensor.dims, strict=True)]
    for old in (*factors, *sides):
        discard(old)
    for hat in hats:
        if hat is not None:
            hat.unpersist()
    if placed is not None and placed is not layout:
        placed.release()
    return KruskalModel(weights, done, trace)


def _mttkrp(tensor: SparseTensor, sides: list[DataFrame], mode: int, placed: Placed | None, kernel: str) -> DataFrame:
    if placed is None:
        return kernels.mttkrp_join(tensor, sides, mode, broadcast=True if kernel == "broadcast" else None)
    return (kernels.mttkrp_cell if kernel == "cell" else kernels.mttkrp_fiber)(placed, sides, mode)


def trace_rows(spark, model: KruskalModel) -> DataFrame:
    schema = "iter int, norm_x_sq double, norm_z_sq double, inner_xz double, residual double, fit double, seconds double"
    return spark.createDataFrame([tuple(t.values()) for t in model.trace], schema)
