"""Removal of repeated word passages through difference-cover anchors.

Short windows are hashed only where a document's word index modulo a period lies
in a difference cover: any two equal passages of ``window`` words then share an
anchor at the same inner offset, whatever their places are.  Only documents that
hold an anchor of another document go on; around each such anchor all full
windows are hashed (96-bit class keys), and a window is repeated if a document
with a smaller id holds it too.  A slice of a few megabytes settles what it can
prove by itself and sends one row per class on, so that a passage that a third
of all documents share costs one row a slice, not one a document.

Defined cases: null and empty texts have no words; a null doc_id ranks after
every id and rows without an id do not remove from each other; rows that share
a doc_id count as one document; an empty table gives an empty result; only two
columns are read.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textvec import Words, mix, rolling, row_slices

_BASES = (0x2545F4914F6CDD1D, 0x9FB21C651E98DF25)
_NO_ID = (1 << 63) - 1
#: Bytes of text that settle together what they can prove; larger slices send fewer rows on.
SLICE = 4 << 20


@cache
def difference_cover(period: int) -> tuple[int, ...]:
    """The first smallest set whose differences reach every residue modulo ``period``."""
    size = 1
    while size * (size - 1) + 1 < period:
        size += 1
    while True:
        for rest in itertools.combinations(range(1, period), size - 1):
            cover = (0, *rest)
            if len({(a - b) % period for a in cover for b in cover}) == period:
                return cover
        size += 1


def _carried(window: int, period: int) -> tuple[int, np.ndarray]:
    """Anchor width and the residues that carry anchors."""
    if not 1 <= period <= window:
        raise ValueError("the period must lie between 1 and the window")
    residues = np.zeros(period, dtype=bool)
    residues[list(difference_cover(period))] = True
    return window - period + 1, residues


def _leaders(doc: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order by keys then document; and, in that order, each row's class number and class start."""
    order = np.lexsort((doc, *reversed(keys)))
    new = np.zeros(len(order), dtype=bool)
    if len(order):
        new[0] = True
        for k in keys:
            new[1:] |= k[order][1:] != k[order][:-1]
    group = np.cumsum(new) - 1
    return order, group, np.flatnonzero(new)


def _doc_ids(column: pa.Array) -> np.ndarray:
    return column.to_numpy(zero_copy_only=False).astype(np.int64)


def _anchor_rows(window: int, period: int):
    width, residues = _carried(window, period)

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, texts in row_slices(batch.column(1), SLICE):
                words = Words(texts)
                h = mix(rolling(words.hashes, width, _BASES[0]))
                row = words.rows()[: len(h)]
                pos = np.arange(len(h)) - words.first[row]
                fits = (words.first[row + 1] - words.first[row] - pos >= width) & residues[pos % period]
                # documents below the window have no repeated window
                fits &= np.diff(words.first)[row] >= window
                h, pos, doc = h[fits], pos[fits], _doc_ids(batch.column(0).slice(lo, len(texts)))[row[fits]]
                order, group, start = _leaders(doc, h)
                h, pos, doc = h[order], pos[order], doc[order]
                lead = doc[start][group] == doc if len(start) else np.zeros(0, bool)
                many = np.zeros(len(start), dtype=bool)
                many[group[~lead]] = True
                known = many[group] if len(start) else np.zeros(0, bool)
                # what is proven here and not needed elsewhere travels under a key of its own
                away = mix(doc.astype(np.uint64) * np.uint64(_BASES[1]) + pos.astype(np.uint64))
                key = np.where(known & ~lead, away, h)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(doc), pa.array(pos.astype(np.int32)), pa.array(known)], names=["h", "doc", "pos", "known"])

    return anchors


def _shared_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Input sorted by key and document: rows whose key occurs in two documents."""
    last, first_doc, multi = None, None, False
    wait_doc, wait_pos = np.zeros(0, np.int64), np.zeros(0, np.int32)
    for batch in batches:
        h, doc, pos, known = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        n = len(h)
        if not n:
            continue
        new = np.concatenate(([True], h[1:] != h[:-1]))
        start = np.flatnonzero(new)
        group = np.cumsum(new) - 1
        head = doc[start].copy()
        goes_on = last is not None and h[0] == last
        if goes_on:
            head[0] = first_doc
        other = np.zeros(len(start), dtype=bool)
        other[group[doc != head[group]]] = True
        if goes_on and multi:
            other[0] = True
        out = known | other[group]
        tail = group == len(start) - 1
        parts_doc, parts_pos = [doc[out]], [pos[out]]
        if goes_on and other[0]:  # the rows that waited are shared
            parts_doc.append(wait_doc)
            parts_pos.append(wait_pos)
        keep = tail & ~out
        if goes_on and len(start) == 1 and not other[0]:
            wait_doc, wait_pos = np.concatenate((wait_doc, doc[keep])), np.concatenate((wait_pos, pos[keep]))
        else:
            wait_doc, wait_pos = doc[keep], pos[keep]
        last, first_doc, multi = h[-1], head[-1], bool(other[-1])
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(parts_doc)), pa.array(np.concatenate(parts_pos))], names=["doc", "pos"])


def _window_rows(window: int, period: int):
    width, _ = _carried(window, period)

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(batch.column(2).is_valid())
            for lo, texts in row_slices(batch.column(1), SLICE):
                words = Words(texts)
                if len(words.hashes) < window:
                    continue
                marks = batch.column(2).slice(lo, len(texts))
                owner = np.repeat(np.arange(len(texts)), marks.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64))
                at = marks.flatten().to_numpy(zero_copy_only=False) + words.first[owner]
                # an anchor at p lies in the windows that begin at p - (window - width) .. p
                span = np.zeros(len(words.hashes) + 1, dtype=np.int64)
                np.add.at(span, np.maximum(at - (window - width), words.first[owner]), 1)
                np.add.at(span, at + 1, -1)
                ends = np.repeat(words.first[1:], np.diff(words.first))
                begin = np.flatnonzero((np.cumsum(span[:-1]) > 0) & (np.arange(len(words.hashes)) + window <= ends))
                h1 = mix(rolling(words.hashes, window, _BASES[0])[begin])
                h2 = (mix(rolling(words.hashes, window, _BASES[1])[begin]) >> np.uint64(32)).astype(np.int64)
                row = words.rows()[begin]
                pos, doc = begin - words.first[row], _doc_ids(batch.column(0).slice(lo, len(texts)))[row]
                order, group, start = _leaders(doc, h1, h2)
                h1, h2, pos, doc = h1[order], h2[order], pos[order], doc[order]
                known = doc[start][group] != doc if len(start) else np.zeros(0, bool)
                away = mix(doc.astype(np.uint64) * np.uint64(_BASES[1]) + pos.astype(np.uint64))
                key = np.where(known, away, h1)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(h2), pa.array(doc), pa.array(pos.astype(np.int32)), pa.array(known)], names=["h1", "h2", "doc", "pos", "known"])

    return windows


def _repeated_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Input sorted by class and document: windows of all but the class's first document."""
    last, first_doc = None, None
    for batch in batches:
        h1, h2, doc, pos, known = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        if not len(h1):
            continue
        new = np.concatenate(([True], (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])))
        head = doc[np.flatnonzero(new)].copy()
        if last == (h1[0], h2[0]):
            head[0] = first_doc
        out = known | (doc > head[np.cumsum(new) - 1])
        last, first_doc = (h1[-1], h2[-1]), head[-1]
        yield pa.RecordBatch.from_arrays([pa.array(doc[out]), pa.array(pos[out])], names=["doc", "pos"])


def _cut_rows(window: int):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            count, removed, digest, kept_text = [], [], [], []
            for text, marks in zip(batch.column(1), batch.column(2), strict=True):
                words = (text.as_py() or "").encode("utf-8").split()
                kept = words
                if marks.is_valid:
                    at = marks.values.to_numpy(zero_copy_only=False)
                    at = at[at < len(words)]
                    cover = np.zeros(len(words) + 1, dtype=np.int64)
                    np.add.at(cover, at, 1)
                    np.add.at(cover, np.minimum(at + window, len(words)), -1)
                    kept = list(itertools.compress(words, (np.cumsum(cover[:-1]) == 0).tolist()))
                body = b" ".join(kept)
                count.append(len(words))
                removed.append(len(words) - len(kept))
                digest.append(hashlib.sha256(body).hexdigest())
                kept_text.append(body.decode("utf-8"))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(count, pa.int64()), pa.array(removed, pa.int64()), pa.array(digest, pa.string()), pa.array(kept_text, pa.string())], names=["doc", "n_words", "n_removed", "kept_sha256", "kept_text"])

    return cut


def remove_repeats(docs: DataFrame, window: int = 50, period: int = 31, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and kept_text of every document."""
    texts = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(_NO_ID)).alias("doc"), F.col(text_col).alias("text"))
    anchors = texts.mapInArrow(_anchor_rows(window, period), "h long, doc long, pos int, known boolean")
    shared = anchors.repartition("h").sortWithinPartitions("h", "doc").mapInArrow(_shared_anchors, "doc long, pos int")
    near = texts.join(shared.groupBy("doc").agg(F.collect_list("pos").alias("marks")), "doc", "left")
    windows = near.select("doc", "text", "marks").mapInArrow(_window_rows(window, period), "h1 long, h2 long, doc long, pos int, known boolean")
    repeats = windows.repartition("h1").sortWithinPartitions("h1", "h2", "doc").mapInArrow(_repeated_windows, "doc long, pos int")
    marked = texts.join(repeats.groupBy("doc").agg(F.collect_list("pos").alias("marks")), "doc", "left")
    out = marked.select("doc", "text", "marks").mapInArrow(_cut_rows(window), "doc long, n_words long, n_removed long, kept_sha256 string, kept_text string")
    return out.select(F.nullif("doc", F.lit(_NO_ID)).alias("doc_id"), "n_words", "n_removed", "kept_sha256", "kept_text")
