"""Best-fit packing of token sequences by bulk-synchronous sweeps.

Every piece is written once with its length and its number inside its task.
Pieces and the gaps of open sequences stand in one table, run by run: equal
pieces are one row with their number, so are sequences with equal gaps.  The
table is packed in supersteps, one for each range of lengths from the longest
down.  In a superstep the rows are sorted by range over the cluster; every range
is swept from the largest size down, each piece takes its successor (the smallest
gap that holds it), and of pieces that want the same gaps those of higher rank
(longer, then earlier) take them.  What no gap of its range could take meets the
gaps that the ranges have left over in a second sweep, which opens new sequences
for the rest.  Matched sequences go on to the next superstep with what is left of
their gaps, until no piece is unplaced.  Runs number a few for each length up to
``capacity``, whatever the corpus holds; the rows themselves only learn their
rank (task offset plus number) and read their place from the resulting runs.

Defined cases: null and empty texts are documents of the single closing id;
very long texts are cut whole; repeated rows are packed each; equal lengths rank
by task and number; a null doc_id is carried; an empty table gives no row; only
two columns are read.
"""

from __future__ import annotations

import heapq
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import frugal, materialise, rows_a_batch
from .textvec import Words, row_slices

#: Words whose ids a task remembers; the table starts anew when full.
WORD_MEMORY = 500_000
#: Bytes of text that a task encodes at once (one longer text stands alone), and rows that it is sent at once.
SLICE, ROWS = 1 << 18, 500
_PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long, task int, number long"


def default_vocabulary() -> str:
    from tensorgrid import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: Words of Latin letters only: one pre-token each, so nothing but the merges is needed.
_LETTERS = re.compile(rb"(?:[a-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+")


class WordIds:
    """Ids of whole text columns, word by word.

    This vocabulary drops white space and never joins across it, so the ids of a
    text are those of its white-space words in order.  Each distinct word is
    encoded once, found again by its 64-bit hash, and its ids are copied from a
    pool; words of letters only skip the splitting rules.
    """

    def __init__(self, vocabulary: str):
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.whole = Tokenizer.from_file(vocabulary)
        self.letters = Tokenizer(self.whole.model)  # one vocabulary in memory for both
        self.letters.normalizer = normalizers.Sequence([normalizers.NFC(), normalizers.Lowercase()])
        self.letters.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        size = self.whole.get_vocab_size()
        self.last = np.fromiter(((self.whole.id_to_token(k) or "").endswith("</w>") for k in range(size)), bool, size)  # tokens that end a word
        self.forget()

    def forget(self) -> None:
        self.slots = np.zeros(1 << (2 * WORD_MEMORY).bit_length(), dtype=np.uint64)
        self.entry = np.full(len(self.slots), -1, dtype=np.int32)
        self.begin, self.length, self.pool, self.used = np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64), np.zeros(1 << 14, np.uint32), 0
        self.count = 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """The entry of each hash, -1 where unknown; open addressing, all hashes at once."""
        found = np.full(len(h), -1, dtype=np.int64)
        left, low, step = np.arange(len(h)), np.uint64(len(self.slots) - 1), 0
        while len(left):
            at = ((h[left] + np.uint64(step)) & low).astype(np.int64)
            entry = self.entry[at]
            hit = (entry >= 0) & (self.slots[at] == h[left])
            found[left[hit]] = entry[hit]
            left, step = left[(entry >= 0) & ~hit], step + 1
        return found

    def add(self, h: np.ndarray, words: list[bytes]) -> None:
        """Encode new words (distinct hashes) and enter them."""
        ids: list[np.ndarray | None] = [None] * len(words)
        plain = [k for k, w in enumerate(words) if _LETTERS.fullmatch(w)]
        if plain:
            found = np.asarray(self.letters.encode(b" ".join(words[k] for k in plain).decode(), add_special_tokens=False).ids, dtype=np.uint32)
            ends = (np.flatnonzero(self.last[found]) + 1).tolist()
            for k, lo, hi in zip(plain, [0, *ends[:-1]], ends, strict=True):
                ids[k] = found[lo:hi]
        other = [k for k, i in enumerate(ids) if i is None]
        if other:
            for k, e in zip(other, self.whole.encode_batch_fast([words[k].decode() for k in other], add_special_tokens=False), strict=True):
                ids[k] = np.asarray(e.ids, dtype=np.uint32)
        size, n = np.fromiter(map(len, ids), np.int64, len(ids)), self.count + len(ids)
        while n > len(self.begin):
            self.begin, self.length = np.append(self.begin, np.zeros_like(self.begin)), np.append(self.length, np.zeros_like(self.length))
        while self.used + size.sum() > len(self.pool):
            self.pool = np.append(self.pool, np.zeros_like(self.pool))
        self.begin[self.count : n] = self.used + np.cumsum(size) - size
        self.length[self.count : n] = size
        self.pool[self.used : self.used + int(size.sum())] = np.concatenate(ids)
        left, low, step = np.arange(len(h)), np.uint64(len(self.slots) - 1), 0
        while len(left):
            at = ((h[left] + np.uint64(step)) & low).astype(np.int64)
            free = self.entry[at] < 0
            self.entry[at[free]] = self.count + left[free]  # of several that want a slot the last one gets it
            won = free & (self.entry[at] == self.count + left)
            self.slots[at[won]] = h[left[won]]
            left, step = left[~won], step + 1
        self.count, self.used = n, self.used + int(size.sum())

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids, each text closed by id 0, and the places where texts begin (and the end)."""
        if self.count > WORD_MEMORY:
            self.forget()
        words = Words(texts, fold=True, marks=True)
        entry = self.find(words.hashes)
        fresh, at = np.unique(words.hashes[entry < 0], return_index=True)
        if len(fresh):
            at = np.flatnonzero(entry < 0)[at]
            body = words.body.tobytes()
            self.add(fresh, [body[a:b] for a, b in zip(words.starts[at].tolist(), words.ends[at].tolist(), strict=True)])
            entry[entry < 0] = self.find(words.hashes[entry < 0])
        size = self.length[entry]
        done = np.concatenate(([0], np.cumsum(size)))
        first = done[words.first] + np.arange(len(words.first))
        out = np.zeros(int(first[-1]), dtype=np.uint32)
        inner = np.arange(int(done[-1])) - np.repeat(done[:-1], size)
        out[np.repeat(done[:-1] + words.rows(), size) + inner] = self.pool[np.repeat(self.begin[entry], size) + inner]
        spelt = pc.fill_null(pc.match_substring(texts, "<|"), False).to_numpy(zero_copy_only=False)
        if not spelt.any():
            return out, first
        # special tokens are spelt in one case only: those texts go to the tokenizer as they are
        parts = [out[a:b] for a, b in zip(first[:-1], first[1:], strict=True)]
        for k in np.flatnonzero(spelt):
            parts[k] = np.asarray([*self.whole.encode(texts[int(k)].as_py(), add_special_tokens=False).ids, 0], dtype=np.uint32)
        return np.concatenate(parts), np.concatenate(([0], np.cumsum([len(x) for x in parts])))


def _pieces(capacity: int, vocabulary: str):
    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        encode = WordIds(vocabulary)  # lives as long as the task: a worker that goes on to other stages keeps nothing
        task, seen = TaskContext.get().partitionId(), np.zeros(capacity + 1, dtype=np.int64)
        for batch, lo, texts in ((b, lo, t) for b in batches for lo, t in row_slices(b.column(1), SLICE)):
            rows: list[tuple] = []
            ids, first = encode(texts)
            for doc_id, begin, end in zip(batch.column(0).slice(lo, len(texts)).to_pylist(), first[:-1].tolist(), first[1:].tolist(), strict=True):
                for k, start in enumerate(range(begin, end, capacity)):
                    length = min(capacity, end - start)
                    rows.append((doc_id, k, start - begin, length, zlib.crc32(ids[start : start + length]), task, int(seen[length])))
                    seen[length] += 1
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32", "task", "number"]) if rows else pa.RecordBatch.from_pylist([], schema=pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int32()), ("ids_crc32", pa.int64()), ("task", pa.int32()), ("number", pa.int64())]))

    return pieces


def cut(docs: DataFrame, capacity: int = 2048, vocabulary: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: place in its document, length, checksum, and its number among the task's pieces of that length."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(frugal(_pieces(capacity, vocabulary or default_vocabulary())), _PIECES)


#: A row of the packing table: a run of gaps (side 0), of unplaced pieces (1), or a match (2).
_RUNS = "side int, size int, first long, n long, per long, sequence long, offset int"
_GAP, _PIECE, _MATCH = 0, 1, 2


def sweep(rows: list[tuple], capacity: int, opened: int | None) -> list[tuple]:
    """One range from the largest size down: every piece run takes its successors among the gaps.

    A gap that is left over by a match stands in the sweep again at its new size.
    Pieces without a successor stay unplaced, or with ``opened`` (the number of the
    first new sequence) get sequences of their own, as many to one as it holds.
    """
    out = [r for r in rows if r[0] == _MATCH]
    queue = [(-r[1], r[0], r[2], r[3]) for r in rows if r[0] != _MATCH]
    heapq.heapify(queue)
    held: list[list[int]] = []  # gaps at or above the size reached, the smallest last
    while queue:
        size, side, first, n = heapq.heappop(queue)
        size = -size
        if side == _GAP:
            held.append([size, first, n])
            continue
        while n and (held or opened is not None):
            if held:
                gap, sequence, room = held.pop()
            else:
                gap, sequence, room = capacity, opened, -(-n // (capacity // size))
                opened += room
            each = gap // size
            whole = min(room, n // each)
            parts = [(whole, each)] if whole else []
            if whole < room and n - whole * each:
                parts.append((1, n - whole * each))
            for sequences, per in parts:
                out.append((_MATCH, size, first, sequences * per, per, sequence, capacity - gap))
                left = gap - per * size
                if left:
                    heapq.heappush(queue, (-left, _GAP, sequence, sequences))
                first, n, sequence, room = first + sequences * per, n - sequences * per, sequence + sequences, room - sequences
            if room:
                held.append([gap, sequence, room])
        if n:
            out.append((_PIECE, size, first, n, 0, 0, 0))
    return out + [(_GAP, gap, sequence, room, 0, 0, 0) for gap, sequence, room in held]


def _sweep_rows(capacity: int, opened: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [tuple(r.values()) for batch in batches for r in batch.to_pylist()]
        found = sweep(rows, capacity, opened)
        types = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32())
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in found], t) for k, t in enumerate(types)], names=["side", "size", "first", "n", "per", "sequence", "offset"])

    return run


def length_ranges(capacity: int) -> list[tuple[int, int]]:
    """Ranges of lengths (above, up to) from the longest down: halves and thirds first, then coarser ones."""
    ends = sorted({capacity // k for k in (1, 2, 3, 4, 6, 8, 16, 64)} - {0}, reverse=True)
    return [(lo, hi) for hi, lo in zip(ends, [*ends[1:], 0], strict=True)]


def supersteps(lengths: DataFrame, capacity: int) -> DataFrame:
    """Matches (size, first, n, per, sequence, offset) that place every piece of ``lengths`` (length, n)."""
    pieces = lengths.select(F.lit(_PIECE).alias("side"), F.col("length").cast("int").alias("size"), F.lit(0).cast("long").alias("first"), "n", *[F.lit(0).cast(t).alias(c) for c, t in (("per", "long"), ("sequence", "long"), ("offset", "int"))])
    gaps, done = pieces.limit(0), pieces.limit(0)
    for k, (above, upto) in enumerate(length_ranges(capacity)):
        table = gaps.unionByName(pieces.filter((F.col("size") > above) & (F.col("size") <= upto)))
        ranged = table.repartitionByRange(F.desc("size")).mapInArrow(_sweep_rows(capacity, None), _RUNS)
        settled = ranged.repartition(1).mapInArrow(_sweep_rows(capacity, (k + 1) << 40), _RUNS)  # runs only: their number has nothing to do with the corpus
        after = materialise(settled, "packed")
        gaps, done = after.filter(F.col("side") == _GAP), done.unionByName(after.filter(F.col("side") == _MATCH))
    return done.select("size", "first", "n", "per", "sequence", "offset")


def pack(docs: DataFrame, capacity: int = 2048, vocabulary: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Place every piece of every document; no sequence exceeds ``capacity``."""
    with rows_a_batch(docs.sparkSession, ROWS):
        pieces = materialise(cut(docs, capacity, vocabulary, id_col, text_col), "pieces")
    tasks = materialise(pieces.groupBy("task", "length").agg(F.count(F.lit(1)).alias("n")), "classes")
    before = F.sum("n").over(Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1))
    offsets = tasks.select("task", "length", F.coalesce(before, F.lit(0)).alias("before"))
    matches = supersteps(materialise(tasks.groupBy("length").agg(F.sum("n").alias("n")), "lengths"), capacity)
    runs = np.array(sorted(tuple(r) for r in matches.collect()) or np.zeros((0, 6)), dtype=np.int64).reshape(-1, 6)  # a few rows a length
    ranked = pieces.join(offsets.hint("merge"), ["task", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("number")).alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = {int(k): (int(lo), int(hi)) for k, lo, hi in zip(*_spans(runs[:, 0]), strict=True)}
        for batch in batches:
            length, rank = batch.column(3).to_numpy().astype(np.int64), batch.column(5).to_numpy()
            at = np.empty(len(length), dtype=np.int64)
            for k in np.unique(length):
                lo, hi = first[int(k)]
                mine = length == k
                at[mine] = lo + np.searchsorted(runs[lo:hi, 1], rank[mine], side="right") - 1
            run = runs[at]
            step = rank - run[:, 1]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(length), batch.column(4), pa.array(run[:, 4] + step // run[:, 3]), pa.array(run[:, 5] + step % run[:, 3] * length)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def _spans(sorted_values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    values, lo = np.unique(sorted_values, return_index=True)
    return values, lo, np.append(lo[1:], len(sorted_values)) if len(lo) else lo
