"""Every text operator against brute force, and on nulls, empty tables, ties, repeats and clashing columns."""

from __future__ import annotations

import bisect
import hashlib
import itertools
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tensorgrid.llm import exact_dedup, graph, jaccard_join, language, licenses, packing, pii, secrets, substring_dedup
from tensorgrid.llm.textvec import Words, rolling

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h long, doc long, pos int, key string, node long, size int, comp long, words string, hits int, score double, row string"


def frame(spark, texts, ids=None, lang=None):
    """Documents with further columns whose names clash with those that operators use inside."""
    ids = range(len(texts)) if ids is None else ids
    rows = [(i, t, lang[k] if lang else None, None, None, 7, 7, 7, "k", 7, 7, 7, "w", 7, 0.5, "r") for k, (i, t) in enumerate(zip(ids, texts))]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def corpus(seed=0, n=60):
    rng = random.Random(seed)
    vocab = [f"w{k}" for k in range(400)] + ["É", "naïve", "x y"]
    passage = [rng.choice(vocab) for _ in range(70)]
    out = []
    for k in range(n):
        words = [rng.choice(vocab) for _ in range(rng.randint(0, 140))]
        if k % 4 == 0:
            at = rng.randint(0, len(words))
            words[at:at] = passage[rng.randint(0, 12) :]
        if k % 7 == 3 and out:
            words = (out[rng.randrange(len(out))] or "").split()
            if words and rng.random() < 0.7:
                words[rng.randrange(len(words))] = "changed"
        out.append(rng.choice([" ", "\n", "  "]).join(words))
    return [*out, None, "", " \t ", "one", "One two", "one  two\n", "one", "long " * 3000]


def test_difference_cover():
    for p in (1, 2, 7, 13, 21, 31, 36):
        c = substring_dedup.difference_cover(p)
        assert {(a - b) % p for a in c for b in c} == set(range(p))
    assert len(substring_dedup.difference_cover(31)) == 6


def test_words_and_rolling():
    texts = ["a  bb\tc", None, "", "É x y", "z" * 600_000 + " q"]
    w = Words(pa.array(texts))
    got = [bytes(w.body[a:b]).decode() for a, b in zip(w.starts, w.ends)]
    assert got == [x for t in texts for x in WORD.findall(t or "")]
    assert len(set(w.hashes.tolist())) == len(set(got))
    h = np.arange(1, 90, dtype=np.uint64)
    for width in (1, 2, 3, 20, 50):
        want = [sum(int(v) * pow(31, width - 1 - j, 1 << 64) for j, v in enumerate(h[i : i + width])) % (1 << 64) for i in range(len(h) - width + 1)]
        assert rolling(h, width, 31).tolist() == want


def brute_repeats(rows, window):
    first = {}
    split = {i: WORD.findall(t or "") for i, t in rows}
    for i in sorted(split):
        for k in range(len(split[i]) - window + 1):
            first.setdefault(tuple(split[i][k : k + window]), i)
    out = {}
    for i, w in split.items():
        gone = {k + j for k in range(len(w) - window + 1) if first[tuple(w[k : k + window])] < i for j in range(window)}
        kept = [x for k, x in enumerate(w) if k not in gone]
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("window,period", [(50, 31), (12, 7), (5, 1)])
def test_substring_dedup(spark, window, period):
    texts = corpus(1)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.remove_repeats(frame(spark, texts), window, period).collect()}
    assert got == brute_repeats(list(enumerate(texts)), window)


def test_substring_dedup_null_and_repeated_ids(spark):
    body = " ".join(f"q{k}" for k in range(60))
    got = substring_dedup.remove_repeats(frame(spark, [body, body, body, body], [None, 5, 5, None])).collect()
    assert sorted((r.doc_id or -1, r.n_removed) for r in got) == [(-1, 60), (-1, 60), (5, 0), (5, 0)]
    assert substring_dedup.remove_repeats(frame(spark, [])).count() == 0


def shingles(text, width):
    w = WORD.findall((text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
    if not w:
        return set()
    return {tuple(w)} if len(w) < width else {tuple(w[k : k + width]) for k in range(len(w) - width + 1)}


def brute_groups(texts, width, num, den):
    sets = [shingles(t, width) for t in texts]
    comp = list(range(len(texts)))

    def root(k):
        while comp[k] != k:
            k = comp[k]
        return k

    for a, b in itertools.combinations(range(len(texts)), 2):
        if sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            comp[y] = x
    return {k: (len(sets[k]), root(k)) for k in range(len(texts))}


def near_copies(seed, n=120):
    """Chains and stars of edited copies, short and long, among unrelated texts."""
    rng = random.Random(seed)
    out = []
    while len(out) < n:
        size = rng.choice([3, 5, 9, 14, 22, 40, 80, 200])
        base = [f"b{rng.randrange(9999)}" for _ in range(size)]
        for _ in range(rng.choice([1, 1, 2, 4, 8])):
            out.append(" ".join(base).upper() if rng.random() < 0.2 else " ".join(base))
            for _ in range(rng.choice([0, 1, 1, 2, 3])):
                base = list(base)
                at = rng.randrange(len(base))
                base[at : at + 1] = rng.choice([[], ["new"], [base[at], f"n{rng.randrange(99)}"]]) or []
                base = base or ["x"]
    return [*out[:n], None, "", "one", "ONE", "one two", "a b c", "a b c"]


@pytest.mark.parametrize("width,num,den,seed", [(4, 85, 100, 0), (4, 85, 100, 1), (5, 80, 100, 2), (2, 60, 100, 3)])
def test_jaccard_join(spark, width, num, den, seed):
    texts = near_copies(seed)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.similar_groups(frame(spark, texts), width, num, den).collect()}
    assert got == brute_groups(texts, width, num, den)


def test_one_deletion_neighbourhoods_find_all():
    """Schemes with neighbourhoods, with slack and without: linked sets always share a key."""
    texts = [t for t in near_copies(9, 80) if t]
    sets = jaccard_join.Sets(pa.array(texts), 4)
    brute = [shingles(t, 4) for t in texts]
    bands = {int(b) for b in jaccard_join.band_of(sets.sizes)}
    for near_share, slack_share in ((1.0, 0), (0.5, 0.3), (0, 0.5), (0, 0)):
        schemes = {}
        for b in bands:
            bound = jaccard_join.scheme_bound(jaccard_join.band_end(b), 85, 100)
            near = int(near_share * ((bound + 2) // 2))
            need = max(0, bound + 1 - 2 * near)
            slack = int(slack_share * need)
            if bound:
                schemes[b] = jaccard_join.Scheme(near, need + slack if need else 0, slack if need else 0)
        key, row = jaccard_join._keys_of(sets, schemes, 85, 100)
        of = {}
        for k, r in zip(key.tolist(), row.tolist()):
            of.setdefault(r, set()).add(k)
        for a, b in itertools.combinations(range(len(texts)), 2):
            if brute[a] != brute[b] and 100 * len(brute[a] & brute[b]) >= 85 * len(brute[a] | brute[b]):
                assert of[a] & of[b]


def test_unrelated_small_sets_share_no_key():
    """20,000 unrelated sets a size, under the schemes that a thousand million sets would get: no key is shared by many."""
    from collections import Counter

    rng = random.Random(7)
    for size in (9, 14, 25):
        texts = [" ".join(f"w{rng.randrange(10**9)}" for _ in range(size + 3)) for _ in range(20_000)]
        sets = jaccard_join.Sets(pa.array(texts), 4)
        schemes = {}
        for b in range(int(jaccard_join.band_of(sets.sizes * 100 // 85).max()) + 1):
            bound = jaccard_join.scheme_bound(jaccard_join.band_end(b), 85, 100)
            if bound:
                schemes[b] = jaccard_join.allocate(bound, jaccard_join.band_end(b), 10**9)
        key, row = jaccard_join._keys_of(sets, schemes, 85, 100)
        assert len(set(row.tolist())) == 20_000
        assert max(Counter(key.tolist()).values()) <= 3


def test_large_keys_are_compared_in_pairs_of_blocks(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK_NODES", 2)
    texts = near_copies(5, 80)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.similar_groups(frame(spark, texts), 2, 60, 100).collect()}
    assert got == brute_groups(texts, 2, 60, 100)


def test_allocation_is_valid_and_uses_cost():
    for largest in (7, 20, 60, 600):
        bound = jaccard_join.scheme_bound(largest, 85, 100)
        for sets in (10, 10**4, 10**9, 10**12):
            s = jaccard_join.allocate(bound, largest, sets)
            assert 2 * s.near + s.exact - s.slack >= bound + 1
    assert any(jaccard_join.allocate(1, n, 10**12).near for n in (7, 8, 9, 10, 12))


def test_scheme_bound_covers_every_total():
    for num, den in ((85, 100), (80, 100), (60, 100), (9, 10)):
        for largest in range(1, 300):
            assert jaccard_join.scheme_bound(largest, num, den) >= max(jaccard_join.difference_bound(t, num, den) for t in range(2, 2 * largest + 1))


def test_odd_sketch_never_exceeds_the_difference():
    rng = np.random.default_rng(0)
    for _ in range(50):
        a = rng.integers(0, 1 << 60, 80).astype(np.uint64)
        b = np.concatenate((a[rng.integers(0, 20) :], rng.integers(0, 1 << 60, rng.integers(0, 30)).astype(np.uint64)))
        x, y = (np.frombuffer(jaccard_join._sketch(np.unique(v), bits), np.uint8) for v, bits in ((a, 128), (b, 256)))
        assert np.bitwise_count(jaccard_join._fold(x, 16) ^ jaccard_join._fold(y, 16)).sum() <= len(set(a.tolist()) ^ set(b.tolist()))


def test_jaccard_join_empty_and_null_ids(spark):
    assert jaccard_join.similar_groups(frame(spark, [])).count() == 0
    got = jaccard_join.similar_groups(frame(spark, ["a b c d e", "a b c d e", None], [None, None, 3])).collect()
    assert sorted((r.doc_id is None, r.component_id) for r in got if r.doc_id is not None) == [(False, 3)]
    assert [r.component_id for r in got if r.doc_id is None] == [None, None]
    base = [f"w{k}" for k in range(30)]
    texts = ["p q r s t u v", " ".join(base), "k l m n o p q r", " ".join([*base, "x"])]
    got = jaccard_join.similar_groups(frame(spark, texts, [None, None, None, 4])).collect()
    assert sorted(r.n_shingles for r in got if r.doc_id is None and r.component_id == 4) == [27]


def test_components(spark):
    rng = random.Random(4)
    edges = [(k, k + 1) for k in range(40)] + [(100, 100 + k) for k in range(1, 60)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(70)]
    got = {r.node: r.comp for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    reach = {}
    for a, b in edges:
        if a != b:
            merged = reach.get(a, {a}) | reach.get(b, {b})
            for n in merged:
                reach[n] = merged
    assert set(got) == set(reach)
    assert all((got[a] == got[b]) == (reach[a] is reach[b] or reach[a] == reach[b]) for a in got for b in got)
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_exact_dedup(spark):
    texts = ["a b", "ab", " a  b ", "ab", None, "", "\t", "É", "É ", "x", "x"]
    got = {r.doc_id: (r.keep_id, r.group_size, r.kept, r.text_sha256) for r in exact_dedup.dedup(frame(spark, texts)).collect()}
    groups = {}
    for k, t in enumerate(texts):
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t or ""), []).append(k)
    for bare, ids in groups.items():
        keep = min(ids, key=lambda k: (-len(texts[k] or ""), k))
        for k in ids:
            assert got[k] == (keep, len(ids), k == keep, hashlib.sha256(bare.encode()).hexdigest())
    for split in (F.lit(True), F.lit(False), F.col("doc_id") < 5):
        again = {r.doc_id: r.keep_id for r in exact_dedup.dedup(frame(spark, texts), split).collect()}
        assert again == {k: v[0] for k, v in got.items()}
    assert exact_dedup.dedup(frame(spark, [])).count() == 0


def test_exact_dedup_parts_texts_of_one_digest(spark):
    """A weak digest makes different texts meet: the byte check parts them."""
    texts = ["aa", "a a", "bb", "b  b ", "cc", None, "", "dd", "aa"] * 3
    weak = lambda bare: F.unhex(F.substring(F.sha2(F.substring(bare.cast("string"), 1, 0).cast("binary"), 256), 1, 4))
    for split in (None, F.lit(False), F.lit(True)):
        strong = {r.doc_id: (r.keep_id, r.group_size, r.kept) for r in exact_dedup.dedup(frame(spark, texts), split).collect()}
        loose = {r.doc_id: (r.keep_id, r.group_size, r.kept) for r in exact_dedup.dedup(frame(spark, texts), split, digest=weak).collect()}
        assert loose == strong


def test_large_batch_on_an_empty_snapshot_takes_many_shards(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup, "SHARD_KEYS", 50)
    docs = frame(spark, [f"text {k % 900}" for k in range(1000)])
    rows = exact_dedup.digests(docs)
    shards = exact_dedup.shards_for(rows.select("key").distinct().count())
    assert shards == 18
    buckets = exact_dedup.group_digests(rows.limit(0))
    screened = exact_dedup.screen(exact_dedup.group_digests(rows), exact_dedup.build_filters(buckets, shards), shards)
    assert screened.filter("maybe").count() == 0 and screened.count() == 900
    got = exact_dedup.dedup(docs, F.lit(False)).collect()
    assert sum(r.kept for r in got) == 900 and all(r.group_size == 1 + (r.doc_id % 900 < 100) for r in got)


@pytest.mark.parametrize("n", [0, 1, 2, 3, 10, 1000, 30_000])
def test_fuse_filter(n):
    rng = np.random.default_rng(n)
    keys = rng.integers(0, 1 << 63, n).astype(np.uint64)
    f = exact_dedup.FuseFilter.build(np.concatenate((keys, keys[: n // 2])))
    assert f.holds(keys).all()
    other = rng.integers(0, 1 << 63, 20_000).astype(np.uint64)
    assert f.holds(other).mean() < 0.012 and (n == 0 or len(f.prints) < max(1.6 * n, 64))


def test_packing(spark):
    texts = [*corpus(2, 30), "word " * 5000, "<|endoftext|> x", "Don't! (stop) a.b,c 12345 ÀÉ"]
    capacity = 256
    docs = frame(spark, texts, [k % 40 for k in range(len(texts))])
    rows = packing.pack(docs, capacity).collect()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_vocabulary())
    want = []
    for k, t in enumerate(texts):
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 0]
        want += [(k % 40, j, s, len(ids[s : s + capacity]), zlib.crc32(np.array(ids[s : s + capacity], "<u4").tobytes())) for j, s in enumerate(range(0, len(ids), capacity))]
    assert sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == sorted(want)
    sequences = {}
    for r in rows:
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    total = sum(r.length for r in rows)
    assert len(sequences) <= -(-total // capacity) + 2
    assert packing.pack(frame(spark, []), capacity).count() == 0


def best_fit_decreasing(lengths, capacity):
    """Piece by piece: the number of sequences."""
    gaps = []
    for k in sorted(lengths, reverse=True):
        at = bisect.bisect_left(gaps, k)
        bisect.insort(gaps, (gaps.pop(at) if at < len(gaps) else capacity) - k)
    return len(gaps)


def placed(matches, lengths, capacity):
    """Checks that matches place every piece once and fill sequences gaplessly; the number of sequences."""
    room, ranks = {}, {}
    for size, first, n, per, sequence, offset in matches:
        ranks.setdefault(size, []).append((first, n))
        for k in range(n):
            room.setdefault(sequence + k // per, []).append((offset + k % per * size, size))
    for size in set(lengths):
        at = 0
        for first, n in sorted(ranks[size]):
            assert first == at
            at += n
        assert at == lengths.count(size)
    for parts in room.values():
        at = 0
        for offset, size in sorted(parts):
            assert offset == at
            at += size
        assert at <= capacity
    return len(room)


def test_one_sweep_is_best_fit():
    rng = random.Random(0)
    for _ in range(200):
        lengths = [rng.randint(1, 50) for _ in range(rng.randint(1, 80))]
        rows = [(1, k, 0, lengths.count(k), 0, 0, 0) for k in set(lengths)]
        found = packing.sweep(rows, 50, 0)
        assert all(r[0] != 1 for r in found)
        assert placed([r[1:] for r in found if r[0] == 2], lengths, 50) == best_fit_decreasing(lengths, 50)
        assert all(r[0] == 1 for r in packing.sweep(rows, 50, None))


def test_supersteps_pack_as_best_fit(spark):
    """Supersteps over ranges, and with every size a range of its own, against piece-by-piece best fit."""
    rng = random.Random(4)
    keep = spark.conf.get("spark.sql.adaptive.enabled")
    for adaptive in ("true", "false"):
        spark.conf.set("spark.sql.adaptive.enabled", adaptive)
        try:
            lengths = [min(256, 1 + int(rng.expovariate(1 / 60))) for _ in range(1500)]
            df = spark.createDataFrame([(k, lengths.count(k)) for k in set(lengths)], "length int, n long")
            found = [tuple(r) for r in packing.supersteps(df, 256).collect()]
            assert placed(found, lengths, 256) <= best_fit_decreasing(lengths, 256) + 1
        finally:
            spark.conf.set("spark.sql.adaptive.enabled", keep)
    assert packing.supersteps(df.limit(0), 256).count() == 0


def test_language(spark):
    rng = random.Random(1)
    kinds = {"xa": ["lorem", "dolor", "amet", "sit"], "yb": ["hjk", "zxcv", "qwz", "vbn"], "zc": ["ñandú", "ção", "über", "façade"]}
    texts, langs = [], []
    for _ in range(240):
        lang = rng.choice(sorted(kinds))
        texts.append(" ".join(rng.choice(kinds[lang]) for _ in range(rng.randint(3, 30))))
        langs.append(lang)
    texts += [None, "", "123 !?", "日本語 テキスト", "\U00020000\U00020001"]
    langs += ["xa", None, "yb", None, None]
    docs = frame(spark, texts, lang=langs)
    profiles = language.learn(docs.filter(~language.held_out()))
    assert sorted(profiles) == sorted(kinds)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.predict(docs, profiles).collect()}
    held = [k for k in range(240) if zlib.crc32(str(k).encode()) % 5 == 0]
    assert sum(got[k][0] == langs[k] for k in held) >= 0.97 * len(held)
    assert all(0 <= s <= 1 for _, s in got.values())
    assert [got[k] for k in (240, 241, 242)] == [("und", 0.0)] * 3 and got[243][0] != "und" and got[244][0] != "und"
    marks = {r.doc_id: r.held for r in docs.select("doc_id", language.held_out().alias("held")).collect()}
    assert all(marks[k] == (zlib.crc32(str(k).encode()) % 5 == 0) for k in range(240))
    assert {r[0] for r in language.predict(docs, {}).select("lang_pred").collect()} == {"und"}
    assert language.learn(frame(spark, [])) == {} and language.predict(frame(spark, []), profiles).count() == 0
    kept = language.keep_languages(docs, profiles, 0.05)
    assert kept.columns == docs.columns and kept.filter("text is null").count() == 0




def brute_grams(text):
    """n-grams in order of falling count, then of code points (one letter after two letters after three)."""
    from collections import Counter

    line = "".join(c.lower()[0] if c.isalpha() else "\0" for c in (text or "")) + "\0"
    line = re.sub("\0+", "\0", "\0" + line)
    count = Counter()
    for k, c in enumerate(line):
        if c != "\0":
            count[0x110001, 0, ord(c)] += 1
            count[ord(line[k - 1]), ord(c), ord(line[k + 1])] += 1
        if k and (c != "\0" or line[k - 1] != "\0"):
            count[0x110002, ord(line[k - 1]), ord(c)] += 1
    return count


def test_rank_order_profiles_equal_brute_force(spark):
    """Profiles and out-of-place distances on Latin, Cyrillic, Greek, Chinese and Arabic, no two n-grams sharing a code."""
    from collections import Counter

    rng = random.Random(8)
    scripts = {"la": "abcdeé", "ru": "абвгдеж", "el": "αβγδεζη", "zh": [chr(0x4E00 + k) for k in range(1300)], "ar": "ابتثجح"}
    texts, langs = [], []
    for lang, letters in scripts.items():
        for _ in range(8):
            texts.append(" ".join("".join(rng.choice(letters) for _ in range(rng.randint(1, 6))) for _ in range(60)))
            langs.append(lang)
    size = 150
    profiles = language.learn(frame(spark, texts, lang=langs), size)
    code = lambda g: g[0] << 42 | g[1] << 21 | g[2]
    ranked = lambda count: [code(g) for g, _ in sorted(count.items(), key=lambda x: (-x[1], code(x[0])))][:size]
    want = {lang: ranked(sum((brute_grams(t) for t, x in zip(texts, langs) if x == lang), Counter())) for lang in scripts}
    assert {k: v.tolist() for k, v in profiles.items()} == want
    asked = texts + ["абв", "αβ γδ", "aé", "中", None, "1 2", "абв αβγ abc"]
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.predict(frame(spark, asked), profiles, size).collect()}
    for k, text in enumerate(asked):
        own = ranked(brute_grams(text))
        if not own:
            assert got[k] == ("und", 0.0)
            continue
        far = {lang: sum(abs(place - known.index(g)) if g in known else size for place, g in enumerate(own)) for lang, known in sorted(want.items())}
        best = min(far, key=lambda x: (far[x], x))
        assert got[k][0] == best and abs(got[k][1] - (1 - far[best] / (size * len(own)))) < 1e-9


def base_of_pii(text):
    out = []
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text):
        out.append(("email", *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(x) <= 255 for x in m.group().split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub(r"[^0-9]", "", m.group())
        if 14 <= len(d) <= 19 and pii.luhn(d):
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 10 <= len(re.sub(r"[^0-9]", "", m.group())) <= 15:
            out.append(("phone", *m.span()))
    return sorted(out, key=lambda s: (s[1], pii.KINDS[s[0]]))


def test_pii_base_spans_equal_the_patterns():
    rng = random.Random(2)
    alphabet = "a.@-+1 2(4)9%Z_é@.@"
    for _ in range(4000):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40)))
        assert [(k, a, b) for a, b, k in pii.base_spans(text)] == base_of_pii(text), text
    for text in ("a@b.c.d@e.f", "x@y@z.com", "1.2.3.4.5.6.7.8.9", "256.1.1.1.1.1", "4111 1111 1111 1111", "+1 (212) 555-0100 and", "000255.0.0.1"):
        assert [(k, a, b) for a, b, k in pii.base_spans(text)] == base_of_pii(text)
    assert pii.luhn("4111111111111111") and not pii.luhn("4111111111111112")


def test_pii_classifier(spark):
    good = ["please call (212) 555-0147 today", "phone: 415-555-0199 thanks", "ssn 123-45-6789 on file", "account DE89370400440532013000 for transfer", "Dear Mr Thomas Muller we"]
    bad = ["order 000-00-0000 x", "code AB12ABCDEFGHIJKLMNOP ok", "Blue Sky over town"]
    texts = [f"{t} {k}é" for k in range(30) for t in good + bad] + [None, ""]
    found = pii.find(frame(spark, texts)).collect()
    by = {r.doc_id: r for r in found}
    hit = [bool(by[k].spans) for k in range(len(texts))]
    assert sum(hit[k] for k in range(240) if k % 8 < 5) >= 0.9 * 150
    assert sum(hit[k] for k in range(240) if k % 8 >= 5) <= 0.1 * 90
    assert by[240].n_email == 0 and by[240].base_sha256 == hashlib.sha256(b"").hexdigest() and by[241].spans == ""
    assert pii.find(frame(spark, [])).count() == 0


def test_pii_names_after_a_capitalised_word(spark):
    for text, name in (("Contact Alice Brown now", "Alice Brown"), ("Mr John Smith", "John Smith"), ("Dear Maria Lopez,", "Maria Lopez")):
        assert name in [text[a:b] for a, b, kind, _ in pii.candidates(text, []) if kind == "name"]
    good = ["please Contact Alice Brown now", "see Mr John Smith about", "Dear Maria Lopez we", "Contact Thomas Muller or Peter Jones"]
    bad = ["Blue Sky over town", "the Red River Valley is long", "New York City and", "Old Town Road by"]
    texts = [f"{t} {k}" for k in range(30) for t in good + bad]
    by = {r.doc_id: r.spans for r in pii.find(frame(spark, texts)).collect()}
    names = [[texts[d][int(a) : int(b)] for k, a, b in (s.split(":") for s in by[d].split(",") if s) if k == "name"] for d in range(len(texts))]
    want = [["Alice Brown"], ["John Smith"], ["Maria Lopez"], ["Thomas Muller", "Peter Jones"]]
    assert sum(names[d] == want[d % 8] for d in range(240) if d % 8 < 4) >= 0.9 * 120
    assert sum(bool(names[d]) for d in range(240) if d % 8 >= 4) <= 0.1 * 120
    assert pii.apart([(1.0, 0, 5, 9), (1.0, 5, 10, 16)]) == [(0, 9, "name")]
    assert pii.apart([(1.0, 0, 5, 9), (2.0, 5, 10, 16)]) == [(5, 16, "name")]


def test_pii_candidates_avoid_base_spans_brute():
    rng = random.Random(12)
    pieces = ["Alice Brown", " ", "a.b@Carl.Jones", "415-555-0199", "4111 1111 1111 1111", "+1 415-555-0199", "123-45-6789", "1.2.3.4", ",", "Mr Paul Weber "]
    for _ in range(400):
        text = "".join(rng.choice(pieces) for _ in range(rng.randint(1, 12)))
        base = pii.base_spans(text)
        all_found = pii.candidates(text, [])
        want = [c for c in all_found if not any(a < c[1] and c[0] < b for a, b, _ in base)]
        assert pii.candidates(text, base) == want


def test_pii_spans_equal_the_classifier_by_brute_force(spark):
    """Final spans are those that the fitted weights accept, names that share a word settled by score."""
    texts = ["Dear Alice Brown Smith, call (212) 555-0147", "Blue Sky", "ssn 123-45-6789, mail a@b.cd", None] * 6
    weights = pii.fit(pii.scan(frame(spark, texts)))
    got = {r.doc_id: r.spans for r in pii.find(frame(spark, texts), weights).collect()}
    for k, text in enumerate(texts):
        base = pii.base_spans(text or "")
        scored = [(float(pii.features(kind, v, pii.shape(text, a, b)) @ weights), a, b, kind) for a, b, kind, v in pii.candidates(text or "", base)]
        kept = [(a, b, kind) for s, a, b, kind in scored if s >= 0 and kind != "name"]
        free = sorted((-s, a, b) for s, a, b, kind in scored if s >= 0 and kind == "name")
        while free:
            _, a, b = free.pop(0)
            kept.append((a, b, "name"))
            free = [f for f in free if f[2] <= a or b <= f[1]]
        assert got[k] == ",".join(f"{kind}:{a}:{b}" for a, b, kind in sorted(base + kept, key=lambda s: (s[0], pii.KINDS[s[2]])))


def test_pii_worse_than_chance_labelers_are_silenced():
    share, tables, post = pii.estimate({(1, 1, 1, 1, -1, 0): 40.0, (-1, -1, -1, -1, 1, 0): 60.0})
    assert np.allclose(tables[4, 0], tables[4, 1]) and post[(1, 1, 1, 1, -1, 0)] > 0.9 > 0.1 > post[(-1, -1, -1, -1, 1, 0)]


def test_long_texts_take_linear_time(spark):
    """One text with 50,000 matches: four times the matches take far less than sixteen times the time."""
    def seconds(run):
        began = time.perf_counter()
        out = run()
        return out, time.perf_counter() - began

    piece = "deadbeefdeadbeef AbCdEfGhIjKlMnOpQrSt0123 "
    took = []
    for n in (12_500, 50_000):
        rows, s = seconds(lambda n=n: secrets.scan(frame(spark, [piece * (n // 2)]), [1.0] * 16384).collect())
        assert rows[0].n_hex == n // 2 and rows[0].spans.count("random") == n // 2
        took.append(s)
    assert took[1] < 10 * took[0] + 5
    took = []
    for n in (12_500, 50_000):
        text = "a@b.cd Alice Brown, " * (n // 2)
        found, s = seconds(lambda text=text: pii.candidates(text, pii.base_spans(text)))
        assert len(found) == n // 2
        took.append(s)
    assert took[1] < 10 * took[0] + 5
    _, s = seconds(lambda: pii.base_spans("1" * 300_000 + " " + "1." * 100_000))
    assert s < 20


def test_estimation_finds_the_reliable_labeler():
    rng = random.Random(3)
    patterns = {}
    for _ in range(4000):
        y = rng.random() < 0.4
        vote = tuple((1 if (y if rng.random() < acc else not y) else -1) for acc in (0.95, 0.9, 0.9, 0.8, 0.6, 0.55))
        patterns[vote] = patterns.get(vote, 0) + 1
    share, tables, post = pii.estimate(patterns)
    assert abs(share - 0.4) < 0.05 and tables[0, 1, 2] > tables[4, 1, 2] > 0.5
    assert post[(1,) * 6] > 0.95 and post[(-1,) * 6] < 0.05


def base_of_secrets(text):
    out = []
    rules = (("assign", r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), ("access", r"AKIA[A-Z0-9]+"), ("hex", r"[0-9a-f]+"))
    for k, (kind, rule) in enumerate(rules):
        for m in re.finditer(rule, text):
            if len(m.group(2) if k == 0 else m.group()) >= (12, 18, 16)[k]:
                out.append((m.start(), k, m.end(), kind))
    return ",".join(f"{kind}:{a}:{b}" for a, _, b, kind in sorted(out))


def test_secret_base_spans(spark):
    rng = random.Random(5)
    pieces = ["token", "TOKEN", "api_key", "ApiKey", "secret", " ", "=", ": ", '"', "'", "é", "AKIA", "ABCDEFGH12345678", "deadbeef", "0123456789abcdef", "xyz-12.", "\n", "passwd", "password", "A" * 13]
    texts = ["".join(rng.choice(pieces) for _ in range(rng.randint(0, 14))) for _ in range(800)]
    texts += ["token: secret = abcdefghijklmnop", "AKIAAKIA" + "Z" * 14, None, "", "éé token=abcdefghijkl"]
    got = {r.doc_id: r for r in secrets.scan(frame(spark, texts), [0.0] * 16384, least=9.9).collect()}
    for k, t in enumerate(texts):
        want = base_of_secrets(t or "")
        assert got[k].spans == want and got[k].base_sha256 == hashlib.sha256(want.encode()).hexdigest(), t
        assert got[k].n_hex == want.count("hex:")


def test_secret_models_tell_random_from_names(spark):
    rng = random.Random(6)
    words = ["customer", "order", "value", "parser", "index", "update", "session", "handler", "buffer", "stream"]
    prose = [" ".join(rng.choice(words) for _ in range(60)) for _ in range(60)]
    table = secrets.train(secrets.default_samples(frame(spark, prose), 500))
    chars = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    blobs = ["".join(rng.choice(chars) for _ in range(40)) for _ in range(40)]
    names = ["_".join(rng.choice(words) for _ in range(4)) for _ in range(40)]
    got = {r.doc_id: r.spans for r in secrets.scan(frame(spark, blobs + names), table).collect()}
    assert sum(got[k] == "random:0:40" for k in range(40)) >= 38
    assert sum("random" in got[40 + k] for k in range(40)) <= 1
    assert secrets.scan(frame(spark, []), table).count() == 0
    plan = secrets.scan(frame(spark, blobs), table)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan.replace("ArrowConverters", "")


def brute_license(text, least=0.8):
    def grams(t):
        w = re.findall(r"[a-z0-9\x80-\U0010ffff]+", t.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
        return list(zip(w, w[1:]))

    from collections import Counter

    own, best = grams(text), (0.0, None)
    for name in sorted(licenses.TEMPLATES):
        rule = Counter(grams(licenses.TEMPLATES[name]))
        size = sum(rule.values())
        w = min(len(own), size)
        for k in range(max(0, len(own) - w) + 1) if own else ():
            bag = Counter(own[k : k + w])
            d = 2 * sum(min(n, rule[g]) for g, n in bag.items()) / (sum(bag.values()) + size)
            if d >= least and d > best[0]:
                best = (d, name)
    return best


def test_license_scan(spark):
    rng = random.Random(7)
    noise = lambda n: " ".join(f"n{rng.randrange(500)}" for _ in range(n))
    texts = [None, "", "word", noise(50)]
    for name, body in sorted(licenses.TEMPLATES.items()):
        texts += [body, f"{noise(9)} {body.upper()} {noise(9)}", body.replace(" the ", " a "), body[: len(body) // 2]]
    got = {r.doc_id: r for r in licenses.scan(frame(spark, texts)).collect()}
    for k, t in enumerate(texts):
        d, name = brute_license(t or "")
        assert got[k].license == name and abs(got[k].dice - d) < 1e-12, t
    assert got[4].spans.startswith("Apache-2.0-header:0:")
    assert licenses.scan(frame(spark, [])).count() == 0


def test_packing_task_memory(monkeypatch):
    """A task that is sent 16 MB of text at once encodes it a slice at a time."""
    from types import SimpleNamespace
    import tracemalloc

    monkeypatch.setattr(packing, "TaskContext", SimpleNamespace(get=lambda: SimpleNamespace(partitionId=lambda: 0)))
    texts = pa.array(["some words that come again and again " * 55] * 8000)
    batch = pa.RecordBatch.from_arrays([pa.array(range(8000), pa.int64()), texts], names=["doc_id", "text"])
    run = packing._pieces(2048, packing.default_vocabulary())
    tracemalloc.start()
    try:
        rows = sum(len(b) for b in run([batch]))
        assert rows == 8000 and tracemalloc.get_traced_memory()[1] < 32 << 20
    finally:
        tracemalloc.stop()
    assert np.array_equal(packing.WordIds(packing.default_vocabulary())(pa.array(["Ab, <x> c9"]))[0][:-1], packing.WordIds(packing.default_vocabulary()).whole.encode("Ab, <x> c9", add_special_tokens=False).ids)


def test_language_task_memory():
    """A task that is sent 16 MB of text at once takes it a slice at a time."""
    import tracemalloc

    texts = pa.array(["some words that come again and again " * 55] * 8000)
    batch = pa.RecordBatch.from_arrays([pa.array(range(8000), pa.int64()), texts], names=["doc_id", "text"])
    profile = np.unique(language._counts(*reversed(language._letters(texts.slice(0, 1))))[1])
    run = language._keep_rows(["doc_id", "text"], "text", {"xa": profile}, 0.0, language.PROFILE)
    learned = pa.RecordBatch.from_arrays([pa.array(["xa"] * 8000), texts], names=["lang", "text"])
    language._lowered()
    tracemalloc.start()
    try:
        assert sum(len(b) for b in run([batch])) == 8000
        kept = tracemalloc.get_traced_memory()[1]
        tracemalloc.reset_peak()
        assert sum(sum(b.column(2).to_pylist()) for b in language._learn_rows(iter([learned]))) == 8000 * sum(language._counts(*reversed(language._letters(texts.slice(0, 1))))[2].tolist())
        assert max(kept, tracemalloc.get_traced_memory()[1]) < 64 << 20
    finally:
        tracemalloc.stop()
