"""The resident fit and the layouts of strong scaling."""

from __future__ import annotations

import numpy as np
import pytest

from tensorgrid.model import SparseTensor
from tensorgrid.operators import als, layouts, resident


@pytest.fixture(scope="module")
def tensor(spark):
    rng = np.random.default_rng(3)
    at = {tuple(int(v) for v in (rng.zipf(1.6) % 40, rng.integers(30), rng.integers(8))) for _ in range(900)}
    df = spark.createDataFrame([(*c, 1.0) for c in sorted(at)], "i0 long, i1 long, i2 long, val double")
    return SparseTensor(df, (40, 30, 8))


def test_a_mode_cut_once_a_cell_takes_no_turns(spark, tensor, monkeypatch):
    """Its rows' cells follow from the histogram: no nonzero is read for them and no owner is searched."""
    asked, turns = [], layouts.ownership.assign_rows_greedy
    monkeypatch.setattr(layouts.ownership, "assign_rows_greedy", lambda rows, *a: asked.append({r["mode"] for r in rows.select("mode").distinct().collect()}) or turns(rows, *a))
    lay = layouts.grid_layout(tensor, 3, fixed=(3, 1, 1))
    assert asked == [{1, 2}]
    touched = {tuple(r) for r in lay.touched([0, 1, 2]).collect()}
    assert {tuple(r) for r in lay.needs.collect()} == touched and lay.needs.count() == len(touched)
    owners = {(r["mode"], r.idx): r.owner for r in lay.owners.collect()}
    assert len(owners) == sum(tensor.dims) and all(owners[0, i] == c for n, i, c in touched if n == 0)
    assert {r.owner for r in layouts.grid_layout(tensor, 1).owners.collect()} == {0} and len(asked) == 1


@pytest.mark.parametrize("storage", ["needed", "all"])
def test_a_slab_of_one_cell_keeps_its_nonzeros_once(spark, tensor, monkeypatch, storage):
    """The fit is the same, and a fit that is read for its trace writes no factors."""
    kept = []
    monkeypatch.setattr(resident, "fresh_folder", lambda s, tag, f=resident.fresh_folder: kept.append(f(s, tag)) or kept[-1])
    monkeypatch.setattr(resident, "materialise", lambda *_: pytest.fail("the factors were written"))
    fit = als.fit_als(tensor, 3, 2, layout=layouts.slab_layout(tensor, 1, storage=storage), kernel="resident", update="onepass", trace_only=True)
    assert resident.Fit(kept[0], 1, tensor.dims, 3, False, storage == "all").view(2) == 0 and fit.factors == []
    assert np.allclose([r["fit"] for r in fit.trace], [r["fit"] for r in als.fit_als(tensor, 3, 2).trace], rtol=0, atol=1e-9)


def test_a_part_of_all_cells_is_written_once(tmp_path):
    store, rows = resident.Store(str(tmp_path)), np.arange(4000.0)
    store.send("expand", 0, [rows] * 8)
    assert (tmp_path / "expand-0").stat().st_size < 2 * rows.nbytes
    assert all((next(store.receive("expand", c, 1)) == rows).all() for c in range(8))
    store.send("fold", 0, [rows[:3], rows[:0], rows[5:7]])
    assert [next(store.receive("fold", c, 1)).tolist() for c in range(3)] == [[0, 1, 2], [], [5, 6]]


def test_places_in_order_by_either_way():
    r = np.random.default_rng(3)
    for length in (50, 1 << 40):
        idx = [r.integers(0, length, 400) for _ in range(2)]
        known = resident._distinct(idx[0], length)
        assert (known == np.unique(idx[0])).all() and (known[resident._places(known, idx[0], length)] == idx[0]).all()
        order = resident._order(idx)
        assert sorted(zip(*[i.tolist() for i in idx], strict=True)) == list(zip(*[i[order].tolist() for i in idx], strict=True))
