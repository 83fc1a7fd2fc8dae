"""Chroma audio fingerprints: pitch-class frames, integral-image filters, bit errors at all offsets.

A recording becomes a sequence of pitch-class vectors; sixteen rectangular
filters slide over that image, each answer is put in one of four classes, and
the sixteen two-bit codes of a place form a 32-bit integer.  Each query is laid
against every class of recordings at every offset and compared by the share of
differing bits over their overlap, so no match within the error is missed.

Equal fingerprints form one class and are searched once, so a common recording
costs one posting; matches name classes, and every recording names its class.

Defined cases: null, empty, too short or silent-only recordings have an empty
or constant fingerprint (an empty one is matched with nothing); recordings that
cannot be read raise; a null id is not searched for or found; an empty table
gives an empty result; only two columns are read.
"""

from __future__ import annotations

import io
import math
import wave
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, rows_a_batch

#: Samples a second that recordings are brought to; samples of a frame and between frames.
RATE, FRAME, HOP = 5512, 2048, 512
#: Frames that a filter's window covers at most.
WIDTH = 16
#: Fingerprints of a block at most: of all, and of asked ones; and about so many integers.
BLOCK, ASKED_BLOCK, BLOCK_INTS = 1024, 256, 1 << 20
#: Filter shape, first pitch class, pitch classes, frames; and the three class borders.
FILTERS = (
    (0, 4, 3, 15, -0.9, -0.5, -0.1), (4, 4, 6, 15, -0.6, -0.4, -0.1), (1, 0, 4, 16, -0.3, 0.0, 0.3), (3, 8, 2, 12, -0.2, 0.0, 0.2),
    (3, 4, 4, 8, -0.2, 0.0, 0.2), (4, 0, 3, 5, -0.6, -0.3, 0.0), (1, 2, 2, 9, -0.3, 0.0, 0.3), (2, 7, 3, 4, -0.2, 0.0, 0.2),
    (2, 6, 2, 16, -0.2, 0.0, 0.2), (2, 1, 3, 2, -0.1, 0.0, 0.1), (5, 10, 1, 15, -0.6, -0.3, 0.0), (3, 6, 2, 10, -0.2, 0.0, 0.2),
    (2, 1, 1, 14, -0.2, 0.0, 0.2), (3, 5, 6, 4, -0.2, 0.0, 0.2), (1, 9, 2, 12, -0.3, 0.0, 0.3), (3, 4, 2, 14, -0.2, 0.0, 0.2),
)
_GRAY = np.array([0, 1, 3, 2], dtype=np.uint64)
_SMOOTH = np.array([0.25, 0.75, 1.0, 0.75, 0.25])


def read_wav(data: bytes | None) -> np.ndarray:
    """Mono samples at ``RATE`` of a 16-bit PCM file; null and empty give none."""
    if not data:
        return np.zeros(0)
    with wave.open(io.BytesIO(data)) as f:
        if f.getsampwidth() != 2:
            raise ValueError("only 16-bit PCM is read")
        x = np.frombuffer(f.readframes(f.getnframes()), dtype="<i2").reshape(-1, f.getnchannels()).mean(axis=1) / 32768
        rate = f.getframerate()
    if rate == RATE or not len(x):
        return x
    n = int(len(x) * RATE / rate)
    return np.interp(np.arange(n) * rate / RATE, np.arange(len(x)), x)


def play_notes(values: np.ndarray | None, note: int = HOP) -> np.ndarray:
    """A tone row: each value in turn chooses one of 24 semitones from 220 Hz on, with one overtone."""
    if values is None or not len(values):
        return np.zeros(0)
    v = np.nan_to_num(np.asarray(values, dtype=float))
    tone = np.floor(np.clip((v + 0.4) / 0.8, 0, 0.999) * 24)
    phase = np.cumsum(np.repeat(2 * math.pi * 220 * 2 ** (tone / 12) / RATE, note))
    return 0.6 * np.sin(phase) + 0.2 * np.sin(2 * phase)


def pitch_frames(x: np.ndarray) -> np.ndarray:
    """Pitch-class energies of each frame, smoothed over five frames and scaled to length one."""
    if len(x) < FRAME:
        return np.zeros((0, 12))
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP] * np.hamming(FRAME)
    energy = np.abs(np.fft.rfft(frames, axis=1)) ** 2
    hertz = np.arange(1, FRAME // 2 + 1) * RATE / FRAME
    heard = (hertz >= 28) & (hertz <= 2500)
    of = np.round(12 * np.log2(hertz / 440)).astype(int) % 12
    chroma = np.zeros((len(energy), 12))
    for k in range(12):
        chroma[:, k] = energy[:, 1:][:, heard & (of == k)].sum(axis=1)
    if len(chroma) < len(_SMOOTH):
        return np.zeros((0, 12))
    smooth = sum(w * chroma[k : len(chroma) - len(_SMOOTH) + 1 + k] for k, w in enumerate(_SMOOTH))
    size = np.sqrt((smooth**2).sum(axis=1, keepdims=True))
    return np.where(size > 0.01, smooth / np.maximum(size, 1e-12), 0.0)


def integers(chroma: np.ndarray) -> np.ndarray:
    """The packed 32-bit integers of a chroma image."""
    places = len(chroma) - WIDTH + 1
    if places < 1:
        return np.zeros(0, dtype=np.int64)
    image = np.zeros((len(chroma) + 1, 13))
    image[1:, 1:] = chroma.cumsum(axis=0).cumsum(axis=1)
    at = np.arange(places)

    def area(t0: int, t1: int, p0: int, p1: int) -> np.ndarray:
        return image[at + t1, p1] - image[at + t0, p1] - image[at + t1, p0] + image[at + t0, p0]

    out = np.zeros(places, dtype=np.uint64)
    for shape, p, high, wide, *borders in FILTERS:
        ph, wh = p + high // 2, wide // 2
        whole = area(0, wide, p, p + high)
        if shape == 0:
            a, b = whole, np.zeros(places)
        elif shape == 1:
            a, b = area(0, wide, ph, p + high), area(0, wide, p, ph)
        elif shape == 2:
            a, b = area(wh, wide, p, p + high), area(0, wh, p, p + high)
        elif shape == 3:
            a = area(0, wh, ph, p + high) + area(wh, wide, p, ph)
            b = whole - a
        elif shape == 4:
            a = area(0, wide, p + high // 3, p + high - high // 3)
            b = whole - a
        else:
            a = area(wide // 3, wide - wide // 3, p, p + high)
            b = whole - a
        answer = np.log1p(np.maximum(a, 0)) - np.log1p(np.maximum(b, 0))
        if shape == 0:
            answer = answer - math.log1p(high * wide * 0.5)
        out = out << np.uint64(2) | _GRAY[np.searchsorted(borders, answer)]
    return out.astype(np.int64)


def fingerprint(recordings: DataFrame, id_col: str, audio_col: str, read: Callable = read_wav) -> DataFrame:
    """id and prints (array of 32-bit integers in longs) of every recording."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = []
            for value in batch.column(1):
                own = value.values.to_numpy(zero_copy_only=False) if value.is_valid and hasattr(value, "values") else value.as_py()
                prints.append(integers(pitch_frames(read(own))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints, pa.list_(pa.int64()))], names=["id", "prints"])

    return recordings.select(F.col(id_col).cast("long").alias("id"), F.col(audio_col).alias("audio")).mapInArrow(rows, "id long, prints array<long>")


def _blocks(heads: DataFrame, ints: int, size: int) -> DataFrame:
    """One row for up to ``size`` fingerprints: ids (one array), lens, and words (all integers, 4 bytes each)."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        words: list[np.ndarray] = []
        held = 0

        def block() -> pa.RecordBatch:
            columns = [pa.array([ids], pa.list_(pa.int64())), pa.array([[len(w) for w in words]], pa.list_(pa.int32())), pa.array([np.concatenate(words).tobytes()], pa.binary())]
            return pa.RecordBatch.from_arrays(columns, names=["ids", "lens", "words"])

        for batch in batches:
            for k, value in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids.append(k)
                words.append(value.values.to_numpy(zero_copy_only=False).astype("<u4"))
                held += len(words[-1])
                if len(ids) >= size or held >= ints:
                    yield block()
                    ids, words, held = [], [], 0
        if ids:
            yield block()

    return heads.mapInArrow(rows, "ids array<long>, lens array<int>, words binary")


def align(words: np.ndarray, table: np.ndarray, most_error: float, least_overlap: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Column, shift and bit error of every column of ``table`` (places x fingerprints) that ``words`` meets at some shift.

    All shifts are compared.  Of those within ``most_error`` the one with most bits
    agreeing beyond chance is named, then the nearest, then the smaller.
    """
    m, n = len(words), len(table)
    shifts = np.arange(1 - m, n)
    overlap = np.minimum(m, n - shifts) - np.maximum(0, -shifts)
    apart = np.zeros((m + n - 1, table.shape[1]), dtype=np.uint16 if 32 * min(m, n) < 1 << 16 else np.uint32)
    mixed, count = np.empty_like(table), np.empty(table.shape, dtype=np.uint8)
    for i, word in enumerate(words):
        np.bitwise_xor(table, word, out=mixed)
        np.bitwise_count(mixed, out=count)
        apart[m - 1 - i : m - 1 - i + n] += count
    # the largest count that is within the error, so that rounding is as in a division
    most = np.floor(32.0 * overlap * most_error).astype(np.int64) + 1
    most -= most / (32.0 * overlap) > most_error
    most[overlap < least_overlap] = -1
    row, col = np.nonzero(apart <= most[:, None])
    error, shift = apart[row, col].astype(np.int64), shifts[row]
    order = np.lexsort((shift, np.abs(shift), error - 16 * overlap[row], col))
    first = order[np.unique(col[order], return_index=True)[1]]
    return col[first], shift[first], error[first] / (32.0 * overlap[row[first]])


def _compare(most_error: float, least_overlap: int) -> Callable:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                q_ids, q_lens, q_words, ids, lens, words = (batch.column(k)[r].as_py() for k in range(6))
                lens, ids = np.array(lens), np.array(ids)
                parts = np.split(np.frombuffer(words, dtype="<u4"), np.cumsum(lens)[:-1])
                tables = [(ids[lens == n], np.ascontiguousarray(np.stack([parts[k] for k in np.flatnonzero(lens == n)], axis=1))) for n in np.unique(lens)]
                found: list[list[np.ndarray]] = [[np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]]
                for q, own in zip(q_ids, np.split(np.frombuffer(q_words, dtype="<u4"), np.cumsum(q_lens)[:-1]), strict=True):
                    for heads, table in tables:
                        col, shift, error = align(own, table, most_error, least_overlap)
                        other = heads[col] != q
                        for k, v in enumerate((np.full(other.sum(), q), heads[col][other], shift[other], error[other])):
                            found[k].append(v)
                q, head, shift, error = map(np.concatenate, found)
                yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(head, pa.int64()), pa.array(shift, pa.int32()), pa.array(error, pa.float64())], names=["q", "head", "shift", "bit_error"])

    return rows


def matches(heads: DataFrame, most_error: float, least_overlap: int) -> DataFrame:
    """q, head, shift, bit_error of all pairs of an asked class and another one within ``most_error``.

    Every asked class meets every class at every shift, in pairs of blocks: bit errors
    near the threshold leave no bits on which a key could rely.
    """
    n, n_asked = heads.agg(F.count(F.lit(1)), F.count_if("asked")).first()
    n_blocks, n_asked_blocks = -(-n // BLOCK) + 1, -(-n_asked // ASKED_BLOCK) + 3
    mine = heads.filter("asked").select("head", "prints").coalesce(n_asked_blocks)
    with rows_a_batch(heads.sparkSession, BLOCK):
        blocks = materialise(_blocks(heads.select("head", "prints").coalesce(n_blocks), BLOCK_INTS, BLOCK), "blocks")
        asked = materialise(_blocks(mine, BLOCK_INTS, ASKED_BLOCK).toDF("q_ids", "q_lens", "q_words"), "asked")
    pairs = asked.crossJoin(blocks).repartition(max(1, n_blocks * n_asked_blocks // 4))
    with rows_a_batch(heads.sparkSession, 1):
        return materialise(pairs.mapInArrow(_compare(most_error, least_overlap), "q long, head long, shift int, bit_error double"), "met")


def search(prints: DataFrame, is_query: F.Column, most_error: float = 0.2, least_overlap: int = 2) -> DataFrame:
    """One row per recording: its class and, for queries, all that they align with.

    id, n_prints, prints_sha256, class_id (smallest id of equal fingerprints; its
    own without any), class_size, is_query, and three equally long lists ordered
    by bit error: match_ids (other classes), shifts, bit_errors (null if no query).
    A match is a class with at most ``most_error`` differing bits at some shift
    that leaves ``least_overlap`` places or more.
    """
    rows = prints.withColumn("n_prints", F.size("prints")).withColumn("name", F.when(F.col("id").isNotNull() & (F.size("prints") > 0), F.xxhash64("prints")))
    rows = materialise(rows.withColumn("is_query", F.coalesce(is_query, F.lit(False)) & F.col("name").isNotNull()), "prints")
    heads = materialise(rows.filter("name is not null").groupBy("name").agg(F.min("id").alias("head"), F.count(F.lit(1)).alias("class_size"), F.max("is_query").alias("asked"), F.first("prints").alias("prints")), "heads")
    met = matches(heads, most_error, least_overlap)
    lists = met.groupBy("q").agg(F.array_sort(F.collect_list(F.struct("bit_error", F.col("head").alias("match_id"), "shift"))).alias("met"))
    named = materialise(heads.select("name", "head", "class_size").join(lists, F.col("head") == F.col("q"), "left").drop("q"), "named")
    out = rows.join(named, "name", "left")
    mine = F.when(F.col("is_query"), F.coalesce("met", F.array().cast("array<struct<bit_error:double,match_id:bigint,shift:int>>")))
    return out.select(
        "id",
        "n_prints",
        F.sha2(F.array_join(F.transform("prints", lambda x: F.hex(x)), ",").cast("binary"), 256).alias("prints_sha256"),
        F.coalesce("head", "id").alias("class_id"),
        F.coalesce("class_size", F.lit(1)).alias("class_size"),
        "is_query",
        F.transform(mine, lambda m: m["match_id"]).alias("match_ids"),
        F.transform(mine, lambda m: m["shift"]).alias("shifts"),
        F.transform(mine, lambda m: m["bit_error"]).alias("bit_errors"),
    )
