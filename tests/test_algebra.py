"""Products, solves and fits against NumPy."""

from __future__ import annotations

import numpy as np
import pytest

from tensorgrid.functions import lattice
from tensorgrid.model import SparseTensor
from tensorgrid.operators import algebra, als, indexing, kernels, layouts
from tensorgrid.operators.placement import place
from tensorgrid.sources.tensors import planted


def tensor(spark, x: np.ndarray) -> SparseTensor:
    at = np.argwhere(x)
    rows = [(*map(int, i), float(x[tuple(i)])) for i in at]
    return SparseTensor(spark.createDataFrame(rows, ", ".join([*(f"i{n} long" for n in range(x.ndim)), "val double"])), x.shape)


def wide(spark, a: np.ndarray):
    return spark.createDataFrame([(k, *map(float, r)) for k, r in enumerate(a)], ", ".join(["idx long", *(f"f{k} double" for k in range(a.shape[1]))]))


def dense(df, rows: int, rank: int) -> np.ndarray:
    out = np.zeros((rows, rank))
    for r in df.collect():
        out[r.idx] = [r[f"f{k}"] for k in range(rank)]
    return out


@pytest.fixture(scope="module")
def small(spark):
    rng = np.random.default_rng(5)
    x = np.where(rng.random((12, 9, 7)) < 0.3, rng.integers(1, 9, (12, 9, 7)), 0).astype(float)
    return x, tensor(spark, x)


def test_golden_product(spark):
    x = np.zeros((2, 2, 2))
    x[0, 0, 0], x[0, 1, 1], x[1, 0, 1], x[1, 1, 0] = 1, 2, 3, 4
    b, c = np.array([[1, 2], [3, 4.0]]), np.array([[5, 6], [7, 8.0]])
    hat = kernels.mttkrp_join(tensor(spark, x), [wide(spark, b)] * 2 + [wide(spark, c)], 0)
    assert dense(hat, 2, 2).tolist() == [[47, 76], [81, 144]]


def test_all_kernels_agree(spark, small):
    x, t = small
    rng = np.random.default_rng(1)
    f = [rng.random((d, 3)) for d in x.shape]
    w = [wide(spark, a) for a in f]
    grid, slab, replica, spread = (place(lay) for lay in (layouts.grid_layout(t, 4), layouts.slab_layout(t, 3), layouts.slab_layout(t, 3, storage="all"), layouts.scatter_layout(t, 5)))
    runs = [(kernels.mttkrp_fiber, grid), (kernels.mttkrp_cell, grid), (kernels.mttkrp_fiber, slab), (kernels.mttkrp_cell, slab), (kernels.mttkrp_fiber, replica), (kernels.mttkrp_fiber, spread)]
    for mode, rule in enumerate(("ijk,jr,kr->ir", "ijk,ir,kr->jr", "ijk,ir,jr->kr")):
        want = np.einsum(rule, x, *(f[n] for n in range(3) if n != mode))
        found = [
            kernels.mttkrp_join(t, w, mode), kernels.mttkrp_join(t, w, mode, broadcast=True), kernels.mttkrp_join(t, w, mode, hint="shuffle_hash"),
            kernels.mttkrp_explicit(t, w, mode), *(k(held, w, mode) for k, held in runs),
        ]
        for df in found:
            assert np.allclose(dense(df, x.shape[mode], 3), want, rtol=1e-10)


def test_four_modes(spark):
    rng = np.random.default_rng(2)
    x = np.where(rng.random((5, 4, 3, 6)) < 0.3, 1.0 + rng.random((5, 4, 3, 6)), 0)
    f = [rng.random((d, 2)) for d in x.shape]
    hat = kernels.mttkrp_join(tensor(spark, x), [wide(spark, a) for a in f], 2)
    assert np.allclose(dense(hat, 3, 2), np.einsum("ijkl,ir,jr,lr->kr", x, f[0], f[1], f[3]))


def als_numpy(x, f, iterations):
    f, trace = [a.copy() for a in f], []
    for _ in range(iterations):
        for n in range(3):
            o = [m for m in range(3) if m != n]
            hat = np.einsum(("ijk,jr,kr->ir", "ijk,ir,kr->jr", "ijk,ir,jr->kr")[n], x, f[o[0]], f[o[1]])
            a = hat @ np.linalg.inv((f[o[0]].T @ f[o[0]]) * (f[o[1]].T @ f[o[1]]))
            weights = np.linalg.norm(a, axis=0)
            f[n] = a / weights
        z = np.einsum("r,ir,jr,kr->ijk", weights, *f)
        trace.append(1 - np.linalg.norm(x - z) / np.linalg.norm(x))
    return trace


@pytest.mark.parametrize("update", ["stable", "onepass"])
def test_fit_matches_numpy(spark, small, update):
    x, t = small
    start = [np.stack([lattice.entry_np(n, np.arange(d), k) for k in range(2)], axis=1) for n, d in enumerate(x.shape)]
    model = als.fit_als(t, 2, 3, update=update)
    want = als_numpy(x, start, 3)
    assert np.allclose([r["fit"] for r in model.trace], want, atol=1e-8)
    assert all(b >= a - 1e-9 for a, b in zip(want, want[1:]))


def test_layouts_give_the_same_fit(spark, small):
    _, t = small
    base = als.fit_als(t, 2, 1).trace[-1]["fit"]
    grid, slab = layouts.grid_layout(t, 4), layouts.slab_layout(t, 3)
    for lay, kernel in ((grid, "cell"), (grid, "fiber"), (slab, "fiber"), (layouts.slab_layout(t, 3, storage="all"), "cell"), (layouts.scatter_layout(t, 4), "fiber")):
        assert abs(als.fit_als(t, 2, 1, layout=lay, kernel=kernel).trace[-1]["fit"] - base) < 1e-9


def test_residual_reuse_and_identity(spark, small):
    _, t = small
    model = als.fit_als(t, 2, 2)
    last = model.trace[-1]
    assert np.isclose(algebra.inner_direct(t, model.factors, model.weights), last["inner_xz"])
    assert np.isclose(last["inner_xz"], last["norm_z_sq"])  # normal equations of the last mode
    grams = [algebra.gram(a) for a in model.factors]
    assert all(np.allclose(np.diag(g), 1) and np.linalg.eigvalsh(g).min() > -1e-9 for g in grams)


def test_planted_rank_is_found(spark):
    t = indexing.encode_modes(planted(spark, (8, 7, 6), 1))
    assert als.fit_als(t, 1, 1).trace[-1]["fit"] > 1 - 1e-6


def test_singular_systems(spark):
    m = np.ones((2, 2))
    with pytest.raises(np.linalg.LinAlgError):
        algebra.inverse(m, "error")
    assert np.allclose(algebra.inverse(m, "pinv"), np.linalg.pinv(m))
    assert np.isfinite(algebra.inverse(m, "ridge")).all()


def test_gram_forms_agree(spark):
    a = lattice.factor(spark, 0, 300, 14)
    x = np.stack([lattice.entry_np(0, np.arange(300), k) for k in range(14)], axis=1)
    assert np.allclose(algebra.gram(a), x.T @ x)


def test_zero_column_stays_zero(spark):
    a = wide(spark, np.array([[1.0, 0.0], [2.0, 0.0]]))
    scaled, lengths = algebra.normalize(a)
    assert lengths.tolist() == [np.sqrt(5), 0] and dense(scaled, 2, 2)[:, 1].tolist() == [0, 0]


def test_refold_is_the_inverse(spark, small):
    _, t = small
    for n in range(3):
        back = indexing.refold(indexing.unfold(t, n), n, t.dims).df
        assert sorted(map(tuple, back.collect())) == sorted(map(tuple, t.df.collect()))


def test_merge_drops_zeros_nulls_and_refuses_nan(spark):
    rows = [(0, 0, 1.0), (0, 0, 2.0), (1, 0, 0.0), (None, 0, 5.0), (1, 1, -1.0), (1, 1, 1.0)]
    t = SparseTensor(spark.createDataFrame(rows, "i0 long, i1 long, val double"), (2, 2))
    assert [tuple(r) for r in t.merged().df.collect()] == [(0, 0, 3.0)]
    bad = SparseTensor(spark.createDataFrame([(0, 0, float("nan"))], "i0 long, i1 long, val double"), (1, 1))
    with pytest.raises(ValueError):
        bad.merged()


def test_empty_tensor(spark):
    t = SparseTensor(spark.createDataFrame([], "i0 long, i1 long, i2 long, val double"), (2, 2, 2))
    assert als.fit_als(t, 1, 1).trace[-1]["residual"] == 0


def test_substitution_solves():
    rng = np.random.default_rng(2)
    a = rng.random((6, 4))
    m, right = a.T @ a, rng.random((9, 4))
    assert np.allclose(algebra.substitute(algebra.cholesky(m), right), right @ np.linalg.inv(m))
    with pytest.raises(np.linalg.LinAlgError):
        algebra.cholesky(np.ones((3, 3)), "error")
    assert algebra.cholesky(np.ones((3, 3)), "pinv") is None and np.isfinite(algebra.inverse(np.ones((3, 3)))).all()


def test_slice_start_and_largest_entry_norm(spark):
    t = indexing.encode_modes(planted(spark, (12, 10, 8), 2))
    assert als.fit_als(t, 2, 5, start="slices", norm="max").trace[-1]["fit"] > 0.9
    assert als.init_factors(t, 2, "slices")[0].count() == t.dims[0]
