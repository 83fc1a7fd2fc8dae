"""Audio fingerprints, mixing and the pipeline."""

from __future__ import annotations

import io
import random
import wave

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tensorgrid.llm import chroma, mixing, queries

SF = "/root/testdata/sf0.001"


def wav(x: np.ndarray, rate: int = chroma.RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(2)
        f.setframerate(rate)
        f.writeframes((np.clip(x, -1, 1) * 32767).astype("<i2").tobytes())
    return out.getvalue()


def tune(seed: int, notes: int = 90) -> np.ndarray:
    return chroma.play_notes(np.random.default_rng(seed).normal(0, 0.2, notes), 1024)


def test_fingerprints_align_noisy_and_shifted_copies(spark):
    rows, rng = [], np.random.default_rng(0)
    for k in range(60):
        rows.append((k, wav(tune(k))))
    for k in range(0, 60, 6):
        x = tune(k)
        rows.append((100 + k, wav(x[6 * chroma.HOP :] + rng.normal(0, 0.02, len(x) - 6 * chroma.HOP))))
    rows += [(500, wav(tune(3))), (501, None), (502, b""), (503, wav(np.zeros(9000))), (None, wav(tune(4)))]
    prints = chroma.fingerprint(spark.createDataFrame([(*r, "x", "y") for r in rows], "rec long, audio binary, id string, prints string"), "rec", "audio")
    got = {r.id: r for r in chroma.search(prints, F.col("id") % 6 == 0).collect()}
    found = [k for k in range(0, 60, 6) if 100 + k in got[k].match_ids]
    assert len(found) >= 9
    assert all(got[k].shifts[got[k].match_ids.index(100 + k)] == -6 for k in found)
    wrong = sum(len([m for m in got[k].match_ids if m != 100 + k]) for k in range(0, 60, 6))
    assert wrong <= 2
    assert got[500].class_id == 3 and got[3].class_size == 2 and got[501].n_prints == 0 and got[501].class_id == 501
    # recall against comparing each query with everything at every shift
    by = {r.id: np.array(r.prints) for r in prints.filter("id is not null").collect()}
    truth = hits = 0
    for q in range(0, 60, 6):
        for m, p in by.items():
            if m == q or not len(p):
                continue
            errors = [np.bitwise_count(by[q][max(0, -s) : len(p) - s][: len(p) - max(0, s)] ^ p[max(0, s) : max(0, s) + len(by[q][max(0, -s) : len(p) - s][: len(p) - max(0, s)])]).mean() / 32 for s in range(-12, 13)]
            if min(errors) <= 0.15:
                truth += 1
                hits += m in got[q].match_ids
    assert truth and hits >= 0.9 * truth
    assert chroma.search(prints.limit(0), F.col("id") % 2 == 0).count() == 0


def test_search_of_embeddings_equals_brute_force(spark):
    """The registered query at its own error of 0.2: every class at every shift of two places or more."""
    got = {r.vec_id: r for r in queries.op2_chroma_fingerprints(spark, SF).filter("is_query").collect()}
    prints = chroma.fingerprint(spark.read.parquet(f"{SF}/embeddings.parquet"), "vec_id", "embedding", chroma.play_notes)
    by = {r.id: np.array(r.prints) for r in prints.collect()}
    assert got and len(by) == len({p.tobytes() for p in by.values()})
    truth = {}
    for q in got:
        for m, p in by.items():
            for s in range(2 - len(by[q]), len(p) - 1) if m != q else ():
                x, y = by[q][max(0, -s) :], p[max(0, s) :]
                n = min(len(x), len(y))
                error = np.bitwise_count(x[:n] ^ y[:n]).sum() / (n * 32.0)
                if error <= 0.2:
                    truth.setdefault((q, m), {})[s] = error
    found = {(q, m): (s, e) for q, r in got.items() for m, s, e in zip(r.match_ids, r.shifts, r.bit_errors, strict=True)}
    assert len(truth) > 5 and found.keys() == truth.keys()
    assert all(truth[k][s] == pytest.approx(e, abs=1e-12) for k, (s, e) in found.items())
    assert all(list(r.bit_errors) == sorted(r.bit_errors) for r in got.values())


def test_alignment_at_the_border_and_of_unequal_lengths():
    rng = np.random.default_rng(5)
    a = rng.integers(0, 1 << 32, 20, dtype=np.uint32)
    b = np.concatenate([rng.integers(0, 1 << 32, 7, dtype=np.uint32), a, rng.integers(0, 1 << 32, 4, dtype=np.uint32)])
    for k in range(128):  # 128 of 640 bits differ, six or seven in every place
        b[7 + k % 20] ^= np.uint32(1 << (k // 20 * 4 + k % 4))
    col, shift, error = chroma.align(a, b[:, None], 0.2, 2)
    assert col.tolist() == [0] and shift.tolist() == [7] and error.tolist() == [0.2]
    b[7] ^= np.uint32(1 << 31)
    assert all(s != 7 for s in chroma.align(a, b[:, None], 0.2, 2)[1])


def test_resampling_and_refusal():
    x = np.sin(np.arange(11025 * 3) * 2 * np.pi * 440 / 11025)
    y = chroma.read_wav(wav(x, 11025))
    assert abs(len(y) - 3 * chroma.RATE) <= 1
    assert chroma.pitch_frames(y).mean(axis=0).argmax() == 0  # the A
    bad = io.BytesIO()
    with wave.open(bad, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(1)
        f.setframerate(8000)
        f.writeframes(b"\0" * 100)
    with pytest.raises(ValueError):
        chroma.read_wav(bad.getvalue())


def labelled(spark, n=400):
    rng = random.Random(0)
    plain, ugly = [f"word{chr(97 + k)}" for k in range(26)], ["vile", "nasty", "awful"]
    docs, labels = [], []
    for k in range(n):
        words = [rng.choice(plain) for _ in range(rng.randint(20, 60))]
        kind = rng.choice(["good", "good", "low", "toxic"])
        if kind == "toxic":
            words += ugly
        if kind == "low":
            words = [w + "###" for w in words]
        docs.append((k, " ".join(words), 1, 1))
        labels.append((k, int(kind != "low"), int(kind == "toxic")))
    docs += [(n, None, 1, 1), (n + 1, "", 1, 1), (None, "worda wordb", 1, 1)]
    labels += [(99_999, 1, 0), (None, 1, 0), (5_000, None, None)]
    return spark.createDataFrame(docs, "doc_id long, text string, tokens int, score int"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_mixing_meets_its_targets(spark):
    docs, labels = labelled(spark)
    shares = {"good": 1.5, "low": 1.0, "toxic": 0.0}
    rows = mixing.mix(docs, mixing.domain_of(labels), shares).collect()
    assert len(rows) == 403 and all(r.rate >= 0 for r in rows)
    for d in mixing.DOMAINS:
        natural = sum(r.tokens * r[f"p_{d}"] for r in rows)
        now = sum(r.tokens * r[f"p_{d}"] * r.rate for r in rows)
        assert abs(now - shares[d] * natural) <= 0.03 * sum(r.tokens for r in rows)
    assert [r.tokens for r in rows if r.doc_id in (400, 401)] == [0, 0]
    assert all(abs(sum(r[f"p_{d}"] for d in mixing.DOMAINS) - 1) < 1e-9 for r in rows)
    plan = mixing.mix(docs, mixing.domain_of(labels), shares)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "InArrow" not in plan


def test_gradient_equals_numpy(spark):
    rng = np.random.default_rng(1)
    p, t = rng.dirichlet([0.3] * 3, 200), rng.integers(1, 500, 200)
    rows = spark.createDataFrame([(int(k), int(n), [float(x) for x in v]) for k, (n, v) in enumerate(zip(t, p))], "doc_id long, tokens long, posterior array<double>")
    goal = (t[:, None] * p).sum(axis=0) * [1.3, 1.0, 0.1]
    history = mixing.solve(rows, goal.tolist(), rounds=25)
    r = np.ones(200)
    for step in history:
        r = np.maximum(0, r - p @ step)
    got = {x.doc_id: x.r for x in rows.select("doc_id", mixing.rate(history, F.col("posterior")).alias("r")).collect()}
    assert np.allclose([got[k] for k in range(200)], r)
    gaps = [np.abs(goal - (t[:, None] * p).sum(axis=0)).max(), np.abs(goal - (t * r) @ p).max()]
    assert gaps[1] < 0.05 * gaps[0]


def test_targets_that_are_missed_are_told(spark):
    rows = spark.createDataFrame([(10, [1.0, 0.0]), (10, [0.5, 0.5])], "tokens long, posterior array<double>")
    with pytest.warns(UserWarning, match="miss their targets"):
        mixing.solve(rows, [0.0, 100.0], rounds=3)


def test_mixing_of_ties_and_repeated_rows(spark):
    """Equal rows get equal posteriors and rates, however often and in whatever order they come."""
    docs = spark.createDataFrame([(k % 4, f"good plain words {k % 4 // 2}") for k in range(24)], "doc_id long, text string")
    labels = spark.createDataFrame([(0, 1, 0), (0, 1, 0), (2, 0, 0)], "doc_id long, quality int, toxic int")
    got = mixing.mix(docs, mixing.domain_of(labels), {"good": 1.5}).collect()
    assert len(got) == 24 and len({(r.doc_id // 2, round(r.rate, 9), round(r.p_good, 9)) for r in got}) == 2


def test_resample_keeps_clean_rows_and_columns(spark):
    docs, labels = labelled(spark)
    out = mixing.resample(docs, mixing.domain_of(labels), {"good": 1.25, "low": 1.25, "toxic": 0.0})
    assert out.columns == docs.columns
    kept = {r.doc_id for r in out.select("doc_id").collect()}
    kinds = {r.doc_id: r.domain for r in mixing.domain_of(labels).collect()}
    assert all(k in kept for k in range(400) if kinds[k] != "toxic")
    assert sum(k in kept for k in range(400) if kinds[k] == "toxic") <= 4


def test_mixing_without_labels_or_rows(spark):
    docs, labels = labelled(spark, 20)
    none = mixing.domain_of(labels.limit(0))
    assert mixing.mix(docs, none, {}).count() == 23
    assert mixing.mix(docs.limit(0), mixing.domain_of(labels), {}).count() == 0


def test_pipeline_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.materialise(stage(spark, docs, SF), "t")
        assert docs.columns == columns, name
        seen.append(docs.count())
    assert seen[0] >= seen[1] >= seen[2] >= seen[3] > 0.5 * seen[0]
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert packed.agg(F.count_distinct("doc_id")).first()[0] == docs.select("doc_id").distinct().count()
    assert len(corpus_pipeline.STAGES) == 5


def test_pipeline_drops_planted_cases(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    clean = docs.filter("n_chars > 900").orderBy("doc_id").limit(1).first()
    planted = spark.createDataFrame([(900_001, clean.text, clean.lang, "s", 1), (900_002, clean.text + " end", clean.lang, "s", 1), (900_003, "12345 ???", clean.lang, "s", 1)], docs.schema)
    rows = docs.unionByName(planted)
    for name, stage in corpus_pipeline.STAGES[:3]:
        rows = corpus_pipeline.materialise(stage(spark, rows, SF), "t")
    left = {r.doc_id for r in rows.select("doc_id").collect()}
    assert clean.doc_id in left and not left & {900_001, 900_002, 900_003}


def test_contract_queries_list_all_ten():
    assert sorted(int(k[2:].split("_")[0]) for k in queries.QUERIES) == list(range(1, 11))
