"""Language identification by rank-order n-gram profiles.

A profile lists the most frequent character n-grams (one to three letters, word
edges included) in order.  An n-gram is its exact code points, 21 bits each, so
no two n-grams of any script share a code.  A document is compared with each language by the
out-of-place measure: for each of its own most frequent n-grams the difference
of the two ranks, or the profile's length where the language lacks it.

Defined cases: a null text, or one without any letter, is ``und`` with score 0;
rows with a null language or a null id are not learned from (a null id is not
held out); very long texts are read whole; ties of frequency are broken by the n-gram's code and ties of
distance by the language's name; without any learned language everything is
``und``; an empty table gives an empty result; only the named columns are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import frugal, rows_a_batch
from .textvec import row_slices

#: n-grams that a profile keeps.
PROFILE = 400
#: Marks in the place of the first letter that tell one- and two-letter n-grams from longer ones; no code points.
_ONE, _TWO = 0x110001, 0x110002
#: Bytes of text that a task takes at once (one longer text stands alone), and rows that it is sent or puts out at once.
SLICE, ROWS = 1 << 18, 500
#: Letters of a slice up to which an n-gram is sorted as three small numbers.
_SMALL = 1024


@cache
def _lowered() -> np.ndarray:
    """Code point of the lower-case letter for each code point; 0 is no letter."""
    table = np.zeros(0x110000, dtype=np.uint32)
    for point in range(0x110000):
        if not 0xD800 <= point < 0xE000 and (ch := chr(point)).isalpha():
            table[point] = ord(ch.lower()[0])
    return table


def _letters(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Lower-case letters of all texts, words and texts parted by single zeros, and each one's row."""
    rows = texts.to_pylist()
    whole = "\n".join(t or "" for t in rows) + "\n"
    codes = _lowered()[np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]
    size = np.fromiter((len(t) if t else 0 for t in rows), np.int64, len(rows)) + 1
    row = np.repeat(np.arange(len(rows)), size)
    keep = codes > 0
    keep[1:] |= codes[:-1] > 0
    return codes[keep], row[keep]


def gram_code(first: np.ndarray, second: np.ndarray, third: np.ndarray) -> np.ndarray:
    return (first.astype(np.int64) << 42) | (second.astype(np.int64) << 21) | third.astype(np.int64)


def _counts(owner: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Owner, n-gram and count of all n-grams, in order of owner and n-gram.

    Where a slice has few different letters they are numbered in order, so that
    owner and n-gram sort as one number; else both are sorted as they are.
    """
    before = np.concatenate((np.zeros(1, codes.dtype), codes[:-1]))[: len(codes)]
    after = np.concatenate((codes[1:], np.zeros(1, codes.dtype)))[: len(codes)]
    one, two = np.flatnonzero(codes > 0), np.flatnonzero((codes > 0) | (before > 0))
    seen = np.zeros(0x110000, dtype=bool)
    seen[codes] = seen[0] = True
    alphabet = np.flatnonzero(seen)
    if len(alphabet) <= _SMALL:
        number = np.zeros(0x110000, dtype=np.uint64)
        number[alphabet] = np.arange(len(alphabet), dtype=np.uint64)
        c, b, a = number[codes], number[before], number[after]
        ten, twenty = np.uint64(10), np.uint64(20)
        kinds = [(one, c[one] | np.uint64(1 << 30)), (two, b[two] << ten | c[two] | np.uint64(2 << 30)), (one, b[one] << twenty | c[one] << ten | a[one])]
        packed = np.concatenate([owner[at].astype(np.uint64) << np.uint64(32) | gram for at, gram in kinds])
        packed.sort()
        start = np.flatnonzero(np.concatenate(([True], packed[1:] != packed[:-1]))) if len(packed) else np.zeros(0, np.int64)
        found = packed[start]
        kind = (found >> np.uint64(30) & np.uint64(3)).astype(np.int64)
        first, second, third = (alphabet[(found >> np.uint64(s) & np.uint64(1023)).astype(np.int64)] for s in (20, 10, 0))
        gram = gram_code(np.choose(kind, (first, _ONE, _TWO)), second, third)
        held, n = (found >> np.uint64(32)).astype(np.int64), np.diff(np.append(start, len(packed)))
        return held, gram, n
    mark = lambda value, at: np.full(len(at), value, dtype=np.int64)
    gram = np.concatenate([gram_code(mark(_ONE, one), mark(0, one), codes[one]), gram_code(mark(_TWO, two), before[two], codes[two]), gram_code(before[one], codes[one], after[one])])
    return _summed(np.concatenate((owner[one], owner[two], owner[one])), gram, np.ones(len(gram), dtype=np.int64))


def _summed(owner: np.ndarray, gram: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts added up by owner and n-gram."""
    order = np.lexsort((gram, owner))
    owner, gram, n = owner[order], gram[order], n[order]
    fresh = np.ones(len(gram), dtype=bool)
    fresh[1:] = (gram[1:] != gram[:-1]) | (owner[1:] != owner[:-1])
    start = np.flatnonzero(fresh)
    return owner[start].astype(np.int64), gram[start], np.add.reduceat(n, start) if len(start) else n


def _learn_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of a whole task by language."""
    names: dict[str, int] = {}
    held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # language, n-gram, count
    for batch in batches:
        for lo, texts in row_slices(batch.column(1), SLICE):
            codes, row = _letters(texts)
            lang = np.fromiter((names.setdefault(x, len(names)) for x in batch.column(0).slice(lo, len(texts)).to_pylist()), np.int64, len(texts))
            held.append(_counts(lang[row], codes))
            if len(held) >= 32:
                held[:] = [_summed(*map(np.concatenate, zip(*held, strict=True)))]
    if held:
        owner, gram, n = _summed(*map(np.concatenate, zip(*held, strict=True)))
        by_number = list(names)
        yield pa.RecordBatch.from_arrays([pa.array([by_number[k] for k in owner.tolist()], pa.string()), pa.array(gram), pa.array(n)], names=["lang", "gram", "n"])


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def learn(docs: DataFrame, size: int = PROFILE, lang_col: str = "lang", text_col: str = "text") -> dict[str, np.ndarray]:
    """The profile of each language: its most frequent n-grams in order, from all given rows."""
    rows = docs.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text"))
    total = rows.mapInArrow(frugal(_learn_rows), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    with rows_a_batch(docs.sparkSession, ROWS):
        best = total.withColumn("place", place).filter(F.col("place") <= size).collect()  # ``size`` rows a language
    profiles: dict[str, list[tuple[int, int]]] = {}
    for r in best:
        profiles.setdefault(r.lang, []).append((r.place, r.gram))
    return {lang: np.array([g for _, g in sorted(found)], dtype=np.int64) for lang, found in sorted(profiles.items())}


def _predict_rows(profiles: dict[str, np.ndarray], size: int):
    names = list(profiles)
    union = np.unique(np.concatenate([np.zeros(0, np.int64), *profiles.values()]))
    ranks = np.full((len(union) + 1, len(names)), -1, dtype=np.int64)
    for k, grams in enumerate(profiles.values()):
        ranks[np.searchsorted(union, grams), k] = np.arange(len(grams))

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            guess, score = [], []
            for _, texts in row_slices(batch.column(1), SLICE):
                codes, row = _letters(texts)
                owner, gram, n = _counts(row, codes)
                order = np.lexsort((gram, -n, owner))
                owner, gram = owner[order], gram[order]
                first = np.searchsorted(owner, np.arange(len(texts) + 1))
                place = np.arange(len(owner)) - first[owner]
                top = place < size
                owner, gram, place = owner[top], gram[top], place[top]
                at = np.searchsorted(union, gram)
                at = np.where((at < len(union)) & (union[np.minimum(at, len(union) - 1)] == gram), at, len(union)) if len(union) else np.zeros(len(gram), np.int64)
                many = np.bincount(owner, minlength=len(texts))
                apart = np.empty((len(texts), len(names)))
                for k in range(len(names)):
                    rank = ranks[at, k]
                    apart[:, k] = np.bincount(owner, weights=np.where(rank < 0, size, np.abs(rank - place)), minlength=len(texts))
                if names:
                    best = apart.argmin(axis=1)
                    near = np.clip(1 - apart[np.arange(len(texts)), best] / np.maximum(1, size * many), 0, 1)
                for k in range(len(texts)):
                    known = bool(names) and many[k] > 0
                    guess.append(names[best[k]] if known else "und")
                    score.append(float(near[k]) if known else 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(guess, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return predict


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], size: int = PROFILE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred and score of every row; score is 1 less the out-of-place distance in units of the greatest possible one."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(frugal(_predict_rows(profiles, size)), "doc_id long, lang_pred string, score double")


def _keep_rows(names: list[str], text_col: str, profiles: dict[str, np.ndarray], least: float, size: int):
    inner = _predict_rows(profiles, size)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (whole.slice(lo, ROWS) for whole in batches for lo in range(0, len(whole), ROWS)):
            text = batch.column(names.index(text_col))
            ids = pa.array(np.arange(len(batch)))
            for said in inner(iter([pa.RecordBatch.from_arrays([ids, text], names=["doc_id", "text"])])):
                good = np.array([x != "und" for x in said.column(1).to_pylist()], dtype=bool) & (said.column(2).to_numpy() >= least)
                yield batch.filter(pa.array(good))

    return keep


def keep_languages(docs: DataFrame, profiles: dict[str, np.ndarray], least: float = 0.0, size: int = PROFILE, text_col: str = "text") -> DataFrame:
    """The rows, all columns, whose language is known with a score of at least ``least``."""
    return docs.mapInArrow(frugal(_keep_rows(docs.columns, text_col, profiles, least, size)), docs.schema)
