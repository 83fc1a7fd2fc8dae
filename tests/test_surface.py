"""Sources, sinks, streams, user functions, and the entry module without the optional folders."""

from __future__ import annotations

import subprocess
import sys

import numpy as np
import pytest

from tensorgrid.functions.stem import stem
from tensorgrid.model import SparseTensor
from tensorgrid.operators import als, indexing, usage
from tensorgrid.sources import files
from tensorgrid.sources.tensors import TENSORS, planted
from tensorgrid.streaming import events

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("word,want", [("caresses", "caress"), ("ponies", "poni"), ("cats", "cat"), ("feed", "feed"), ("agreed", "agre"), ("plastered", "plaster"), ("motoring", "motor"), ("hopping", "hop"), ("falling", "fall"), ("filing", "file"), ("happy", "happi"), ("relational", "relat"), ("conditional", "condit"), ("rational", "ration"), ("triplicate", "triplic"), ("hopefulness", "hope"), ("adjustment", "adjust"), ("adoption", "adopt"), ("probate", "probat"), ("rate", "rate"), ("controll", "control"), ("sky", "sky"), ("a", "a")])
def test_stems(word, want):
    assert stem(word) == want


@pytest.mark.parametrize("name", sorted(TENSORS))
def test_tensors_have_unique_coordinates(spark, name):
    coo = TENSORS[name](spark, SF)
    keys = [c for c in coo.columns if c != "val"]
    assert coo.count() == coo.select(*keys).distinct().count() > 0


@pytest.mark.parametrize("name", ["ucube", "ulong"])
def test_uniform_tensors_equal_their_sql_beyond_a_million_rows(spark, tmp_path, name):
    import duckdb

    from tensorgrid import oracles

    spark.range((1 << 20) + 300_000).write.parquet(str(tmp_path / "lineitem.parquet"))
    TENSORS[name](spark, str(tmp_path)).write.parquet(str(tmp_path / "got"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    con.execute(f"CREATE TABLE want AS {oracles.ORACLES[f'coo_{name}']}")
    con.execute(f"CREATE TABLE got AS SELECT * FROM '{tmp_path}/got/*.parquet'")
    assert con.execute("SELECT count(*) FROM (FROM got EXCEPT ALL FROM want)").fetchall() == con.execute("SELECT count(*) FROM (FROM want EXCEPT ALL FROM got)").fetchall() == [(0,)]


def test_coordinate_text_round_trip(spark, tmp_path):
    t = indexing.encode_modes(planted(spark, (4, 3, 2), 1))
    files.write_coordinates(t, str(tmp_path / "x"))
    back = files.read_coordinates(spark, str(tmp_path / "x"), 3)
    assert back.dims == (4, 3, 2) and sorted(map(tuple, back.df.collect())) == sorted(map(tuple, t.df.collect()))


def test_model_round_trip(spark, tmp_path):
    t = indexing.encode_modes(planted(spark, (4, 3, 2), 1))
    model = als.fit_als(t, 2, 1)
    files.write_model(model, str(tmp_path / "m"))
    back = files.read_model(spark, str(tmp_path / "m"))
    assert np.allclose(back.weights, model.weights) and len(back.factors) == 3
    assert np.allclose(sorted(map(tuple, back.factors[0].collect())), sorted(map(tuple, model.factors[0].select("idx", "f0", "f1").collect())))


def test_warm_start_and_components(spark):
    t = indexing.encode_modes(planted(spark, (5, 4, 3), 2))
    model = als.fit_als(t, 2, 2)
    again = events.refresh(t, model)
    assert again.trace[-1]["fit"] >= model.trace[-1]["fit"] - 1e-9
    rows = usage.components(spark, model).collect()
    assert [r["lambda"] for r in rows] == sorted((r["lambda"] for r in rows), reverse=True)


def test_dictionary_grows(spark):
    known = spark.createDataFrame([("a", 0), ("b", 1)], "key string, idx long")
    out = events.extend_dictionary(known, spark.createDataFrame([("b",), ("d",), ("c",), (None,)], "key string"))
    assert {r.key: r.idx for r in out.collect()} == {"a": 0, "b": 1, "c": 2, "d": 3}


def test_fixpoint_support(spark):
    rows = [(u, i, 1.0) for u in range(4) for i in range(4)] + [(9, 0, 1.0), (9, 8, 1.0)]
    out = indexing.min_count_filter(spark.createDataFrame(rows, "k0 int, k1 int, val double"), ["k0", "k1"], 2, fixpoint=True)
    assert out.count() == 16


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    for k, stamp in enumerate(("2024-01-05 00:00:00", "2024-01-05 00:10:00", "2024-01-01 00:00:00")):
        spark.createDataFrame([(k, stamp, 1, "x", 1.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").selectExpr("event_id", "timestamp(ts) ts", "user_id", "event_type", "value", "props").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(tmp_path / "in")).withWatermark("ts", "1 hour")
    out = events.run_to_table(events.deduplicated(rows))
    assert {r.event_id for r in out.collect()} == {0, 1}


def test_entry_works_without_the_optional_folders(tmp_path):
    """The entry module imports and lists the engine's queries where the training-data folders are absent."""
    import shutil
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "tensorgrid", tmp_path / "tensorgrid", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), sorted(set(e.oracle_sql()) - set(e.queries())))"], cwd=tmp_path, capture_output=True, text=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
    assert said.returncode == 0, said.stderr
    assert int(said.stdout.split()[0]) > 100 and said.stdout.strip().endswith("[]")


def test_uses_of_a_model_cover_all_rows(spark):
    """Every nonzero, user and 50th row, against numpy."""
    from tensorgrid import queries

    run = lambda name: queries.QUERIES[name](spark, SF)
    t = queries.encoded(spark, SF)
    dense = [np.array([r[1:] for r in sorted(map(tuple, a.select("idx", "f0", "f1", "f2", "f3").collect()))]) for a in queries._lattice(spark, t, 4)]
    got = {(r.i0, r.i1, r.i2): r.est for r in run("reconstruct_entries").collect()}
    assert got.keys() == {(r.i0, r.i1, r.i2) for r in t.df.collect()} and max(k[0] for k in got) >= 50
    assert all(e == pytest.approx((dense[0][i] * dense[1][j] * dense[2][k]).sum(), abs=1e-9) for (i, j, k), e in got.items())

    def parts(tensor):
        out = [np.zeros((d, 3)) for d in tensor.dims]
        for r in queries._long(spark, tensor, 3).collect():
            out[r.mode][r.idx, r.comp] = r.val
        return out

    t = queries.encoded(spark, SF, "activity")
    u = parts(t)[0]
    u = u / np.linalg.norm(u, axis=1, keepdims=True)
    near = {(r.q, r.idx): r.cosine for r in run("nearest_rows").collect()}
    asked = range(0, t.dims[0], 50)
    assert near.keys() == {(q, k) for q in asked for k in range(t.dims[0]) if k != q} and {q for q, _ in near} == set(asked)
    assert all(c == pytest.approx(u[q] @ u[k], abs=2e-6) for (q, k), c in near.items())

    t = queries.encoded(spark, SF, "brand")
    a, b = parts(t)[:2]
    seen = {(r.i0, r.i1) for r in t.df.collect()}
    best = {}
    for r in run("recommend_topk").collect():
        best.setdefault(r.user, {})[r.place] = (r.item, r.score)
    for user in range(t.dims[0]):
        open_items = [k for k in range(t.dims[1]) if (user, k) not in seen]
        want = sorted((-(a[user] @ b[k]) for k in open_items))[:3]
        assert [-best.get(user, {})[p][1] for p in range(1, len(want) + 1)] == pytest.approx(want, abs=1e-9)
        assert not {(user, item) for item, _ in best.get(user, {}).values()} & seen
    assert max(best) >= 40


def test_nearest_rows_without_a_limit(spark):
    rows = spark.createDataFrame([(k, 0, 1.0 + k) for k in range(30)], "idx long, comp int, val double")
    assert usage.nearest_rows(rows, None, spark.range(1).toDF("idx")).count() == 29


def test_stream_dedup_of_files_out_of_time_order(spark, tmp_path):
    from datetime import datetime

    from tensorgrid import queries

    schema = spark.read.parquet(f"{SF}/events.parquet").schema
    at = lambda day, hour=0: datetime(2024, 1, day, hour)
    make = lambda k, ts: {"event_id": k, "user_id": k % 3, "ts": ts}
    files_of = [[make(1, at(20)), make(2, at(21))], [make(3, at(2)), make(1, at(20))], [make(2, at(21)), make(4, at(9))], [make(5, at(1)), make(3, at(2))], [make(1, at(20)), make(6, at(28))]]
    for rows in files_of:
        spark.createDataFrame([tuple(r.get(f.name) for f in schema.fields) for r in rows], schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
    got = sorted(map(tuple, queries.QUERIES["stream_dedup"](spark, str(tmp_path)).collect()))
    assert got == [(k, k % 3) for k in range(1, 7)]


def test_experiments_run_the_settings_of_the_survey(spark, monkeypatch):
    from tensorgrid import experiments, queries

    six, seen = {"longmode", "trigram", "tag", "review", "ucube", "ulong"}, []
    monkeypatch.setattr(experiments, "imbalance", lambda t, p, kinds=("slab", "grid", "scatter"), seed=7, edges="greedy": seen.append(("imbalance", t, p, edges, seed)) or [("grid", 1.0)])
    monkeypatch.setattr(experiments, "volume", lambda t, p: seen.append(("volume", t, p)) or [("grid", 1.0, 1.0)])
    monkeypatch.setattr(experiments, "scaling", lambda t, ps, rank=16, iterations=2, kinds=("grid",): seen.append(("scaling", t, ps, rank, iterations)) or [("grid", p, 1.0, 1.0) for p in ps])
    monkeypatch.setattr(experiments.als, "fit_als", lambda t, rank, n, **_: seen.append(("fit", t, rank, n)))
    monkeypatch.setattr(experiments.als, "trace_rows", lambda *_: None)
    monkeypatch.setattr(experiments.layouts, "grid_layout", lambda *_, **__: None)
    run = experiments.queries(lambda spark, sf_dir, name: name)

    def of(name):
        seen.clear()
        run[name](spark, SF)
        return set(seen)

    assert {x[1:3] for x in of("x1_load_imbalance")} == {(t, p) for t in six for p in (8, 16, 64)}
    assert {x[1:] for x in of("x2_comm_volume")} >= {(t, p) for t in six for p in (8, 16, 64, 128)}
    assert of("x3_scaling") == of("x4_speedup") == {("scaling", "longmode", (1, 2, 4, 8, 16), 16, 2)}
    assert {(x[1], x[3]) for x in of("x7_edges")} == {(t, e) for t in six for e in ("greedy", "optimal", "uniform")}
    assert {(x[1], x[4]) for x in of("x8_permutation")} == {(t, s) for t in six for s in (7, None)}
    assert of("x14_whole_fit") == {("fit", "review", 16, 50)}
    assert set(queries.QUERIES) >= set(run)


def test_written_layouts_come_back(spark, tmp_path):
    from tensorgrid.operators import als, kernels, layouts
    from tensorgrid.operators.placement import place
    from tensorgrid.sources import files

    t = SparseTensor(spark.range(60).selectExpr("id % 7 AS i0", "id % 5 AS i1", "id % 12 AS i2", "CAST(id AS DOUBLE) AS val"), (7, 5, 12)).merged()
    factors = als.init_factors(t, 2)
    want = {r.idx: (r.f0, r.f1) for r in kernels.mttkrp_join(t, factors, 1).collect()}
    for k, lay in enumerate((layouts.grid_layout(t, 4), layouts.slab_layout(t, 3))):
        files.write_layout(lay, f"{tmp_path}/{k}")
        back = files.read_layout(spark, f"{tmp_path}/{k}")
        assert (back.kind, back.p, back.shape, back.tensor.dims) == (lay.kind, lay.p, lay.shape, lay.tensor.dims)
        got = {r.idx: (r.f0, r.f1) for r in kernels.mttkrp_fiber(place(back), factors, 1).collect()}
        assert got.keys() == want.keys() and all(np.allclose(got[i], want[i]) for i in want)


def _event_files(spark, folder, rows):
    """Files of two events each, in the given order."""
    from datetime import datetime

    schema = spark.read.parquet(f"{SF}/events.parquet").schema
    for k in range(0, len(rows), 2):
        make = [{"event_id": k + n, "user_id": u, "event_type": e, "ts": datetime(2024, 1, 1)} for n, (u, e) in enumerate(rows[k : k + 2])]
        spark.createDataFrame([tuple(r.get(f.name) for f in schema.fields) for r in make], schema).coalesce(1).write.mode("append").parquet(f"{folder}/events.parquet")


def test_running_stream_numbers_keys_over_many_files(spark, tmp_path):
    from tensorgrid.streaming import events

    _event_files(spark, tmp_path, [(9, "a"), (3, "b"), (3, "a"), (None, "c"), (5, None), (9, "a"), (1, "a"), (7, "b")])
    got = {r.key: r.idx for r in events.number_stream(events.event_stream(spark, str(tmp_path), delay=None).selectExpr("user_id AS key")).collect()}
    assert sorted(got) == [1, 3, 5, 7, 9] and sorted(got.values()) == [0, 1, 2, 3, 4]


def test_running_stream_keeps_a_tensor_and_its_model(spark, tmp_path):
    from tensorgrid import queries
    from tensorgrid.streaming import events

    rows = [(9, "a"), (3, "b"), (3, "a"), (None, "c"), (5, None), (9, "a"), (1, "a"), (7, "b")]
    _event_files(spark, tmp_path, rows)
    stream = events.event_stream(spark, str(tmp_path), delay=None).selectExpr("user_id AS k0", "event_type AS k1", "1.0D AS val")
    t, model = events.follow(stream, 2)
    words = [{r.idx: r.key for r in d.collect()} for d in t.dictionaries]
    got = {(words[0][r.i0], words[1][r.i1]): r.val for r in t.df.collect()}
    want = {}
    for u, e in rows:
        if u is not None and e is not None:
            want[u, e] = want.get((u, e), 0) + 1.0
    assert got == want and t.dims == (len({u for u, _ in want}), len({e for _, e in want}))
    assert [a.count() for a in model.factors] == list(t.dims) and 0 < model.trace[-1]["fit"] <= 1
    r = queries.QUERIES["stream_refresh"](spark, str(tmp_path)).first()
    assert (r.nnz, r.users, r.types, r.norm_sq) == (len(want), *t.dims, sum(v * v for v in want.values()))


def test_stream_without_rows_has_no_model(spark, tmp_path):
    from tensorgrid.streaming import events

    spark.read.parquet(f"{SF}/events.parquet").limit(0).write.parquet(f"{tmp_path}/events.parquet")
    stream = events.event_stream(spark, str(tmp_path), delay=None).selectExpr("user_id AS k0", "event_type AS k1", "1.0D AS val")
    t, model = events.follow(stream, 2)
    assert model is None and t.dims == (0, 0) and t.df.count() == 0
    assert events.number_stream(stream.selectExpr("k0 AS key")).count() == 0


def test_counters_show_that_placed_nonzeros_stay(spark):
    from tensorgrid.operators import als, kernels, layouts
    from tensorgrid.operators.placement import place
    from tensorgrid.plans import measures
    from tensorgrid.session import materialise

    t = SparseTensor(spark.range(6000).selectExpr("id % 70 AS i0", "id % 13 AS i1", "id % 11 AS i2", "1.0D AS val"), (70, 13, 11)).merged()
    factors = als.init_factors(t, 2)
    grid = place(layouts.grid_layout(t, 4))
    sides = [materialise(grid.expand(a, n), "rows") for n, a in enumerate(factors)]
    run = lambda df: lambda: df.write.format("noop").mode("overwrite").save()
    stay = measures.counters(spark, run(kernels.mttkrp_cell(grid, sides, 0)))
    move = measures.counters(spark, run(kernels.mttkrp_join(t, factors, 0, hint="merge")))
    grid.release()
    assert stay["shuffle_rows"] < t.df.count() < move["shuffle_rows"] and stay["spilled_bytes"] == 0


def test_histograms_are_made_once_for_all_layouts(spark):
    from tensorgrid.operators import layouts
    from tensorgrid.plans import measures

    t = SparseTensor(spark.range(600).selectExpr("id % 70 AS i0", "id % 13 AS i1", "id % 11 AS i2", "1.0D AS val"), (70, 13, 11)).merged()
    first = layouts.grid_layout(t, 4, owners=None)
    made = dict(t.histograms)
    again = layouts.grid_layout(t, 8, owners=None)
    layouts.slab_layout(t, 3)
    assert all(t.histograms[k] is made[k] for k in made) and first.owners is None
    assert set(t.histograms) == {(n, 7) for n in range(3)}
    assert measures.load_imbalance(again).first().mean_nnz * 8 == t.df.count()
    layouts.grid_layout(t, 4, seed=None, owners=None)
    assert set(t.histograms) == {(n, s) for n in range(3) for s in (7, None)}


def test_tensors_made_side_by_side_count_as_one_by_one(spark):
    """Ranks, histograms and imbalances of concurrent settings are those of single ones; a histogram is made once."""
    from tensorgrid import experiments
    from tensorgrid.operators import layouts
    from tensorgrid.plans import measures
    from tensorgrid.session import at_once

    make = lambda name: indexing.encode_modes(TENSORS[name](spark, SF))
    got = experiments.each(("activity", "purchase"), make, (4, 8), experiments.imbalance)
    assert [(name, p) for name, p, _ in got] == [(name, p) for name in ("activity", "purchase") for p in (4, 8)]
    for name, p, found in got:
        t = make(name)
        most = lambda lay: max(r.imbalance for r in measures.load_imbalance(lay).collect())
        assert found == [("slab", most(layouts.slab_layout(t, p))), ("grid", most(layouts.grid_layout(t, p, owners=None))), ("scatter", most(layouts.scatter_layout(t, p, owners=None)))]
        assert [d.agg({"idx": "max"}).first()[0] + 1 for d in t.dictionaries] == list(t.dims)
    both = at_once([lambda: layouts._histogram(t, 0, 3)] * 4)
    assert all(x is both[0] for x in both)
    with pytest.raises(ZeroDivisionError):
        at_once([lambda: 1, lambda: 1 // 0])


@pytest.mark.parametrize("name", ["x1_load_imbalance", "x5_memory_outcomes", "x7_edges", "x8_permutation", "x2_comm_volume"])
def test_experiments_make_tensors_side_by_side(spark, monkeypatch, name):
    import threading
    from types import SimpleNamespace

    from tensorgrid import experiments

    first, met = threading.Semaphore(experiments.TOGETHER), threading.Barrier(experiments.TOGETHER, timeout=20)
    tensor = SimpleNamespace(dims=(1,), modes=1, df=SimpleNamespace(count=lambda: 1))
    monkeypatch.setattr(experiments, "imbalance", lambda *_, **__: [("grid", 1.0)])
    monkeypatch.setattr(experiments, "volume", lambda *_: [("grid", 1.0, 1.0)])
    monkeypatch.setattr(experiments.layouts, "grid_layout", lambda *_, **__: None)
    monkeypatch.setattr(experiments.layouts, "slab_layout", lambda *_, **__: None)
    monkeypatch.setattr(experiments.measures, "factor_bytes", lambda *_: SimpleNamespace(collect=lambda: [SimpleNamespace(bytes=1, tensor_bytes=1, outcome="ok")]))

    def make(spark, sf_dir, name):
        if first.acquire(blocking=False):
            met.wait()  # broken when tensors are made one after the other
        return tensor

    assert experiments.queries(make)[name](spark, SF).count() > 0
