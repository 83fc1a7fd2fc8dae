"""Shapes, edges, owners and measures: golden cases, published figures, invariants."""

from __future__ import annotations

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from tensorgrid.model import SparseTensor
from tensorgrid.operators import als, balance, kernels, layouts, ownership, shape
from tensorgrid.operators.placement import place
from tensorgrid.plans import measures
from tensorgrid.session import hold


@pytest.fixture(scope="module")
def tensor(spark):
    rng = np.random.default_rng(3)
    at = {tuple(int(v) for v in (rng.zipf(1.6) % 40, rng.integers(30), rng.integers(8))) for _ in range(900)}
    df = spark.createDataFrame([(*c, 1.0) for c in sorted(at)], "i0 long, i1 long, i2 long, val double")
    return SparseTensor(df, (40, 30, 8))


def test_shapes():
    assert shape.grid_shape((100, 100, 100), 12) == (3, 2, 2)
    assert shape.grid_shape((480_000, 18_000, 2_000), 128) == (64, 2, 1)
    assert shape.grid_shape((532_000, 17_000_000, 3_000_000), 128) == (1, 32, 4)
    assert shape.grid_shape((3_000_000, 2_000_000, 25_000_000), 128) == (2, 2, 32)
    assert shape.grid_shape((20_000_000,) * 3, 16) == (4, 2, 2)
    assert sorted(shape.grid_shape((5, 9, 4), 7)) == [1, 1, 7] and shape.grid_shape((5, 9, 4), 1) == (1, 1, 1)
    with pytest.raises(ValueError):
        shape.grid_shape((4, 4, 4), 8, (2, 2, 3))


def test_greedy_edges_golden():
    p = balance.Prefix(None, 5, np.array([5, 1, 9, 2, 3]))
    assert balance.greedy(p, 2) == [0, 2, 5]
    loads = [n for *_, n in balance.chunk_loads(p, balance.optimal(p, 2))]
    assert max(loads) == 14


def test_optimal_edges_brute():
    rng = np.random.default_rng(0)
    for _ in range(60):
        w, q = rng.integers(0, 9, rng.integers(1, 10)), int(rng.integers(1, 5))
        p = balance.Prefix(None, len(w), w)
        best = min(max(sum(w[a:b]) for a, b in zip((0, *cuts), (*cuts, len(w)))) for cuts in itertools.combinations_with_replacement(range(len(w) + 1), q - 1))
        edges = balance.optimal(p, q)
        assert max(n for *_, n in balance.chunk_loads(p, edges)) == best
        for rule in ("fixed", "remaining", "cumulative"):
            e = balance.greedy(p, q, rule)
            assert e[0] == 0 and e[-1] == len(w) and e == sorted(e) and len(e) == q + 1
            assert len(w) < q or all(b > a for a, b in zip(e, e[1:]))


def test_blocked_prefix_equals_plain(spark, tensor):
    hist = layouts.permute(tensor, 0, 7).join(layouts.slice_counts(tensor, 0), "idx", "left").fillna(0)
    plain, blocked = balance.Prefix(hist, 40), balance.Prefix(hist, 40, blocks=6)
    assert [plain.upto(k) for k in range(41)] == [blocked.upto(k) for k in range(41)]
    assert all(balance.METHODS[m](plain, 5) == balance.METHODS[m](blocked, 5) for m in balance.METHODS)


def test_greedy_owners_golden():
    rows = {1: [0], 2: [0, 1], 3: [1, 2, 3], 4: [2, 3], 5: [0, 1], 6: [0, 1, 2, 3]}
    assert ownership.greedy_owners(rows, [0, 1, 2, 3]) == {1: 0, 2: 0, 5: 0, 3: 1, 4: 2, 6: 3}


@pytest.mark.parametrize("owners", ["greedy", "block", "min", "hash"])
def test_grid_invariants(spark, tensor, owners):
    g = layouts.grid_layout(tensor, 8, owners=owners)
    assert g.cells.count() == tensor.df.count() and g.cells.select(*tensor.names).distinct().count() == tensor.df.count()
    own = g.owners.collect()
    assert len(own) == sum(tensor.dims) == len({(r.mode, r.idx) for r in own}) or owners in ("min", "hash")
    chunk_of = {(r.mode, r.idx): r.chunk for r in own}
    assert all(r.owner in shape.layer(g.shape, r.mode, r.chunk) for r in own)
    needs = {(r.mode, r.idx, r.cell) for r in g.row_needs().collect()}
    if owners != "block":
        alone = {}
        for m, i, c in needs:
            alone.setdefault((m, i), set()).add(c)
        for r in own:
            if len(alone.get((r.mode, r.idx), ())) == 1:
                assert r.owner in alone[r.mode, r.idx]
    assert all(c in shape.layer(g.shape, m, chunk_of[m, i]) for m, i, c in needs)
    moved = measures.comm_rows(g).collect()
    assert sum(r.n_out for r in moved) == sum(r.n_in for r in moved)
    assert all(r.imbalance >= 1 for r in measures.load_imbalance(g).collect())


def test_salted_ownership_covers_all_rows(spark, tensor):
    assert layouts.grid_layout(tensor, 8, salt=3).owners.count() == sum(tensor.dims)


def test_one_cell_moves_nothing(spark, tensor):
    g = layouts.grid_layout(tensor, 1)
    assert measures.comm_summary(g).first().max_rows == 0 and measures.load_imbalance(g).first().imbalance == 1


def test_slab_volume_and_bound(spark, tensor):
    slab = layouts.slab_layout(tensor, 8)
    union, view = (measures.comm_summary(slab, r).first() for r in ("union", "per_view"))
    assert union.mean_rows <= view.mean_rows and union.max_rows <= measures.comm_bound(tensor.dims, 8)


def test_scatter_respects_its_cap(spark, tensor):
    lay = layouts.scatter_layout(tensor, 4, "greedy")
    assert measures.load_imbalance(lay).first().imbalance <= 1.11
    with pytest.raises(ValueError):
        layouts.scatter_layout(tensor, 4, "greedy", most=10)


def _placed_plainly(rows: list[tuple], p: int, cap: float) -> list[int]:
    """Greedy placement word for word."""
    room, load, seen, out = cap * len(rows) / p, [0] * p, {}, []
    for row in rows:
        votes: dict[int, int] = {}
        for key in enumerate(row):
            for c in seen.get(key, ()):
                votes[c] = votes.get(c, 0) + 1
        free = [c for c in votes if load[c] + 1 <= room]
        cell = max(free, key=lambda c: (votes[c], -load[c], -c)) if free else min(range(p), key=lambda c: (load[c], c))
        load[cell] += 1
        for key in enumerate(row):
            seen.setdefault(key, set()).add(cell)
        out.append(cell)
    return out


@pytest.mark.parametrize("p,cap", [(1, 1.1), (4, 1.1), (7, 1.0), (64, 1.5), (1200, 1.1)])
def test_greedy_placement_equals_plain_votes(spark, tensor, p, cap):
    got = sorted(tuple(r) for r in layouts.scatter_layout(tensor, p, "greedy", cap).cells.drop("val").collect())
    assert [r[-1] for r in got] == _placed_plainly([r[:-1] for r in got], p, cap)


def test_greedy_placement_takes_any_number_of_nonzeros(spark):
    rows = spark.range(300_001).selectExpr("id AS i0", "id % 1000 AS i1", "id % 7 AS i2", "1.0D AS val")
    lay = layouts.scatter_layout(SparseTensor(rows, (300_001, 1000, 7)), 8, "greedy")
    assert lay.cells.count() == 300_001 and measures.load_imbalance(lay).first().imbalance <= 1.11


def test_chunks_hash_a_nonzero_once_a_mode(spark, tensor):
    """Not once a border, as inside a function over the borders."""
    for lay, modes in ((layouts.grid_layout(tensor, 30, owners=None, fixed=(5, 6, 1)), 2), (layouts.slab_layout(tensor, 4), 3)):
        rows = lay.chunks if lay.kind == "slab" else lay.cells
        text = rows._jdf.queryExecution().optimizedPlan().toString()
        assert text.count("md5(") == modes and "lambdafunction" not in text


def test_halved_borders_count_as_listed_ones(spark):
    for borders in ([], [3], [1, 1, 4], [0, 2, 2, 2, 9], list(range(0, 40, 3))):
        got = spark.range(45).select("id", layouts._at_or_below(borders, F.col("id")).alias("n")).collect()
        assert all(r.n == sum(b <= r.id for b in borders) for r in got)


def test_rows_touched_by_one_cell_or_none_take_no_turn(spark):
    needs = spark.createDataFrame([(0, 0, None, 0), (0, 1, 2, 0), (0, 5, None, 0), (0, 7, 0, 0), (0, 7, 2, 0), (0, 8, 0, 0), (0, 8, 2, 0), (1, 4, 1, 0)], "mode int, idx long, cell int, chunk int")
    found = {(r.mode, r.idx): r.owner for r in ownership.assign_rows_greedy(needs, {(0, 0): [0, 2], (1, 0): [0, 1, 2]}).collect()}
    shared = ownership.greedy_owners({7: [0, 2], 8: [0, 2]}, [0, 2])
    assert found == {(0, 0): 0, (0, 1): 2, (0, 5): 2, (0, 7): shared[7], (0, 8): shared[8], (1, 4): 1}


def test_slab_imbalance_from_chunk_loads_equals_the_counted_one(spark, tensor):
    for p in (3, 50):
        slab = layouts.slab_layout(tensor, p)
        assert measures.chunk_imbalance(slab) == max(r.imbalance for r in measures.load_imbalance(slab).collect())


def test_closed_forms():
    assert measures.comm_model_grid(1000, 1, 8, 3) == pytest.approx(375) and measures.comm_model_slab(1000, 1, 8) == 875
    assert measures.coo_bytes(100_000_000, 3) / 2**30 == pytest.approx(2.98, abs=0.01)
    assert measures.comm_bound((20_000_000,) * 3, 128) == pytest.approx(119.5e6, rel=1e-3)
    for dims, want in (((20_000_000,) * 3, 39.30e6), ((50_000_000, 5_000_000, 5_000_000), 23.45e6)):
        rows = shape.expected_rows(dims, 1_000_000_000, shape.grid_shape(dims, 128))
        assert 4 * sum(r - d / 128 for r, d in zip(rows, dims)) == pytest.approx(want, rel=2e-3)
    assert measures.volume_reduction(56.8, 616.9) == pytest.approx(90.8, abs=0.05)
    assert measures.speedup({1: 8.0, 4: 2.0}) == {1: 1.0, 4: 4.0}


def _above_nonzeros(df, marks) -> list[str]:
    """Exchanges in the physical plan that have a scan of held nonzeros below them before the kernel has used them."""
    found, stack = [], []
    for line in df._jdf.queryExecution().executedPlan().toString().splitlines():
        depth = len(line) - len(line.lstrip(" :+-"))
        while stack and stack[-1][0] >= depth:
            stack.pop()
        stack.append((depth, line.strip(" :+-")))
        if "InMemoryTableScan" in line and any(m in line for m in marks):
            names = [t for _, t in stack]
            used = max(k for k, t in enumerate(names) if "FlatMapCoGroups" in t or "ShuffledHashJoin" in t)
            found += [t for t in names[used:] if "Exchange" in t]
    return found


@pytest.mark.parametrize("adaptive", ["true", "false"])
def test_nonzeros_stay_where_they_are(spark, tensor, adaptive):
    """No product, under any layout, has an exchange between the held nonzeros and the kernel; slabs have no fold."""
    keep = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", adaptive)
    try:
        factors = als.init_factors(tensor, 2)
        for lay in (layouts.grid_layout(tensor, 6), layouts.slab_layout(tensor, 3), layouts.scatter_layout(tensor, 5)):
            held = place(lay)
            sides = [layouts.materialise(held.expand(a, n), "rows") for n, a in enumerate(factors)]
            for kernel in (kernels.mttkrp_cell, kernels.mttkrp_fiber):
                df = kernel(held, sides, 1)
                assert not _above_nonzeros(df, ("val#",))
                text = df._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
                folds = [x for x in text.splitlines() if "Exchange" in x and "(owner#" in x]
                assert len(folds) == (0 if lay.kind == "slab" else 1)
            held.release()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", keep)


def test_owners_expand_without_moving_first(spark, tensor):
    """Rows folded at their owners meet the routes there; the one exchange is the sending."""
    held = place(layouts.grid_layout(tensor, 4))
    hat = hold(kernels.mttkrp_fiber(held, als.init_factors(tensor, 2), 0))
    text = held.expand(hat, 0)._jdf.queryExecution().executedPlan().toString().split("InMemoryTableScan")[0]
    assert "Exchange" not in text
    pattern = {(r.mode, r.owner, r.cell): r.rows for r in measures.message_pattern(layouts.grid_layout(tensor, 4)).collect()}
    moved = measures.comm_volume(layouts.grid_layout(tensor, 4)).collect()
    assert 4 * sum(pattern.values()) == sum(r.rows for r in moved)


def test_slabs_count_each_view(spark, tensor):
    slab = layouts.slab_layout(tensor, 3)
    assert sum(r.tensor_bytes for r in measures.factor_bytes(slab, 4).collect()) == 3 * 32 * tensor.df.count()


@pytest.mark.parametrize("kind", ["grid", "slab", "replica", "scatter"])
def test_resident_fit(spark, tensor, kind):
    """All layouts and both updates fit as the plain join does, and no iteration shuffles anything."""
    made = {"grid": lambda: layouts.grid_layout(tensor, 4), "slab": lambda: layouts.slab_layout(tensor, 3), "replica": lambda: layouts.slab_layout(tensor, 3, storage="all"), "scatter": lambda: layouts.scatter_layout(tensor, 4)}[kind]()
    plain = als.fit_als(tensor, 3, 2)
    for update in ("onepass", "stable"):
        fit = als.fit_als(tensor, 3, 2, layout=made, kernel="resident", update=update)
        assert np.allclose([r["fit"] for r in fit.trace], [r["fit"] for r in plain.trace], rtol=0, atol=1e-9)
        assert np.allclose(fit.weights, plain.weights, rtol=1e-9)
        for a, b in zip(fit.factors, plain.factors, strict=True):
            assert np.allclose(np.array(a.orderBy("idx").collect(), dtype=float), np.array(b.orderBy("idx").collect(), dtype=float), rtol=1e-8, atol=1e-10)
    if kind != "grid":
        return
    moved = [measures.counters(spark, lambda n=n: als.fit_als(tensor, 3, n, layout=made, kernel="resident", update="onepass"))["shuffle_rows"] for n in (1, 3)]
    assert moved[0] == moved[1] > 0
