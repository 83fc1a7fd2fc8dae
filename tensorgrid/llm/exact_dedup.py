"""Exact deduplication against immutable snapshots screened by binary-fuse filters.

A snapshot keeps one row per distinct normalised text in exact buckets, and per
shard a static filter over the 64-bit keys of its bucket.  An incoming batch is
first grouped by itself (new-batch duplicates), then each distinct digest is
screened by its shard's filter; only positives meet the exact buckets.  Whatever
met is then checked byte by byte: the normalised texts of every digest that more
than one row has are compared, one copy a task, and texts that share a digest
without being equal are parted.  Everything is keyed by digest, so a text that
fills a third of all rows is reduced map-side before any shuffle.

Defined cases: null text counts as empty; an empty text is a text like any
other, a very long one too; of equal rows with one doc_id all are kept or none;
a null doc_id ranks after every id; an empty table gives an empty result; only
the two named columns are read, so further columns cannot clash.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, materialise
from .textvec import mix

#: Keys that one shard's filter holds on average.
SHARD_KEYS = 1 << 20
#: Digests whose texts are compared may be broadcast below this number (40 bytes each); beyond it the join shuffles.
BROADCAST_KEYS = 1 << 20
_FILTER = "shard int, seed long, segment int, segments int, prints binary"


class FuseFilter:
    """Three-wise binary-fuse filter with 8-bit fingerprints, built by rounds of parallel peeling."""

    def __init__(self, seed: int, segment: int, segments: int, prints: np.ndarray):
        self.seed, self.segment, self.segments, self.prints = seed, segment, segments, prints

    @staticmethod
    def _slots(keys: np.ndarray, seed: int, segment: int, segments: int) -> tuple[np.ndarray, np.ndarray]:
        h = mix(keys + np.uint64(seed))
        first = ((h >> np.uint64(32)) * np.uint64(segment * segments)) >> np.uint64(32)
        low = np.uint64(segment - 1)
        second = (first + np.uint64(segment)) ^ ((h >> np.uint64(18)) & low)
        third = (first + np.uint64(2 * segment)) ^ (h & low)
        return np.stack((first, second, third)).astype(np.int64), ((h ^ (h >> np.uint64(32))) & np.uint64(255)).astype(np.uint8)

    @classmethod
    def build(cls, keys: np.ndarray) -> "FuseFilter":
        keys = np.unique(keys.astype(np.uint64))
        n = len(keys)
        if n == 0:
            return cls(0, 0, 0, np.zeros(0, np.uint8))
        segment = 1 << max(2, min(18, int(math.log(max(n, 2)) / math.log(3.33) + 2.25)))
        room = n * max(1.125, 0.875 + 0.25 * math.log(1e6) / math.log(max(n, 2)))
        segments = max(1, math.ceil(room / segment) - 2)
        for attempt in range(200):
            seed = 0x51ED27 + 0x9E3779B9 * attempt
            at, marks = cls._slots(keys, seed, segment, segments)
            order = cls._peel(at, n, (segments + 2) * segment)
            if order is not None:
                prints = np.zeros((segments + 2) * segment, dtype=np.uint8)
                for who, slot in reversed(order):
                    rest = prints[at[0, who]] ^ prints[at[1, who]] ^ prints[at[2, who]] ^ prints[slot]
                    prints[slot] = marks[who] ^ rest
                return cls(seed, segment, segments, prints)
            segments += 1 + segments // 50
        raise RuntimeError("no peeling order found")

    @staticmethod
    def _peel(at: np.ndarray, n: int, size: int) -> list[tuple[np.ndarray, np.ndarray]] | None:
        count = np.bincount(at.ravel(), minlength=size)
        total = np.zeros(size, dtype=np.int64)
        ids = np.arange(n, dtype=np.int64)
        for row in at:
            np.add.at(total, row, ids)
        order, left, fresh = [], n, np.flatnonzero(count == 1)
        while len(fresh):
            who, where = np.unique(total[fresh], return_index=True)
            order.append((who, fresh[where]))
            left -= len(who)
            touched = at[:, who]
            for row in touched:
                np.subtract.at(count, row, 1)
                np.subtract.at(total, row, who)
            fresh = np.unique(touched)
            fresh = fresh[count[fresh] == 1]
        return order if left == 0 else None

    def holds(self, keys: np.ndarray) -> np.ndarray:
        if not self.segments or not len(keys):
            return np.zeros(len(keys), dtype=bool)
        at, marks = self._slots(keys.astype(np.uint64), self.seed, self.segment, self.segments)
        return (self.prints[at[0]] ^ self.prints[at[1]] ^ self.prints[at[2]]) == marks


def sha256_of(bare: Column) -> Column:
    return F.unhex(F.sha2(bare, 256))


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest=sha256_of, *more: str) -> DataFrame:
    """doc_id, digest (of the normalised bytes), size (normalised bytes), points (code points of the original), key (64 bits of the digest).

    ``more`` may name ``bare``, the normalised bytes, and ``mark``, a hash of the original text.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    columns = [F.translate(text, WHITE, "").cast("binary").alias("bare"), F.length(text).alias("points"), F.xxhash64(text).alias("mark")]
    rows = docs.select(F.col(id_col).alias("doc_id"), *columns)
    return rows.select("doc_id", digest(F.col("bare")).alias("digest"), F.octet_length("bare").alias("size"), "points", *more).withColumn("key", F.xxhash64("digest"))


def _best() -> F.Column:
    """Most code points, then smallest doc_id, a null id last."""
    return F.min(F.struct((-F.col("points")).alias("less"), F.col("doc_id").isNull().alias("gone"), F.col("doc_id").alias("id"))).alias("best")


def group_digests(rows: DataFrame) -> DataFrame:
    """One row per distinct digest with the row that stays and the number of rows."""
    return rows.groupBy("key", "digest", "size").agg(_best(), F.count(F.lit(1)).alias("n"))


def shards_for(distinct: int) -> int:
    return max(1, math.ceil(distinct / SHARD_KEYS))


def _shard(shards: int) -> F.Column:
    return F.pmod(F.shiftrightunsigned("key", 20), F.lit(shards)).cast("int").alias("shard")


def build_filters(buckets: DataFrame, shards: int) -> DataFrame:
    """One static filter per shard of a snapshot."""

    def build(key: tuple, part: pa.Table) -> pa.Table:
        f = FuseFilter.build(part.column("key").to_numpy().view(np.uint64))
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int32()), "seed": [f.seed], "segment": pa.array([f.segment], pa.int32()), "segments": pa.array([f.segments], pa.int32()), "prints": [f.prints.tobytes()]})

    return buckets.select(_shard(shards), "key").groupBy("shard").applyInArrow(build, _FILTER)


def screen(distinct: DataFrame, filters: DataFrame, shards: int) -> DataFrame:
    """Adds ``maybe``: False means that the snapshot surely lacks the digest."""
    columns = ["key", "digest", "size", "n"]

    def probe(key: tuple, part: pa.Table, held: pa.Table) -> pa.Table:
        seen = np.zeros(len(part), dtype=bool)
        for f in held.to_pylist():
            seen |= FuseFilter(f["seed"], f["segment"], f["segments"], np.frombuffer(f["prints"], np.uint8)).holds(part.column("key").to_numpy().view(np.uint64))
        return part.drop_columns(["shard"]).append_column("maybe", pa.array(seen))

    flat = distinct.select(_shard(shards), *columns, F.col("best.less").alias("less"), F.col("best.gone").alias("gone"), F.col("best.id").alias("id"))
    schema = "key long, digest binary, size int, n long, less int, gone boolean, id long, maybe boolean"
    return flat.groupBy("shard").cogroup(filters.groupBy("shard")).applyInArrow(probe, schema)


def ingest(incoming: DataFrame, buckets: DataFrame, filters: DataFrame, shards: int) -> DataFrame:
    """The next snapshot's buckets after ``incoming`` (from :func:`digests`).

    Negatives of the filters are new texts; positives join the exact buckets.
    """
    screened = materialise(screen(group_digests(incoming), filters, shards), "screened")
    positives = screened.filter("maybe").select("key", "digest", "size", "n", F.struct("less", "gone", "id").alias("best"))
    negatives = screened.filter("not maybe").select("key", "digest", "size", F.struct("less", "gone", "id").alias("best"), "n")
    old, new = buckets.alias("old"), positives.alias("new")
    met = old.join(new, ["key", "digest", "size"], "full_outer").select("key", "digest", "size", F.least("old.best", "new.best").alias("best"), (F.coalesce("old.n", F.lit(0)) + F.coalesce("new.n", F.lit(0))).alias("n"))
    return met.unionByName(negatives)


def clashes(docs: DataFrame, shared: DataFrame, id_col: str, text_col: str, digest) -> DataFrame:
    """The byte check: (key, digest) in ``shared`` that stand for different texts.

    Of each digest the distinct normalised texts are gathered, reduced in every task
    first; where there is one the digest's rows are equal byte by byte.
    """
    wanted = shared.select("key", "digest")
    if wanted.count() <= BROADCAST_KEYS:
        wanted = F.broadcast(wanted)
    texts = digests(docs, id_col, text_col, digest, "bare").join(wanted, ["key", "digest"], "left_semi").select("key", "digest", "bare").distinct()
    several = texts.groupBy("key", "digest").agg(F.count(F.lit(1)).alias("texts")).filter("texts > 1")
    return materialise(several.select("key", "digest"), "clashes")


def dedup(docs: DataFrame, in_snapshot: F.Column | None = None, id_col: str = "doc_id", text_col: str = "text", digest=sha256_of) -> DataFrame:
    """Deduplicate a table as one snapshot and one incoming batch.

    ``in_snapshot`` tells which rows arrived first (default: a hash of the id
    deals the table in halves; the result does not depend on it).  ``mark`` in the
    result is a hash of the row's original text.
    """
    rows = digests(docs, id_col, text_col, digest, "mark")
    first = F.coalesce(in_snapshot if in_snapshot is not None else F.xxhash64("doc_id") % 2 == 0, F.lit(True))
    rows = materialise(rows.withColumn("first", first), "digests")
    incoming = rows.filter("not first")
    buckets = materialise(group_digests(rows.filter("first")), "buckets")
    shards = shards_for(max(buckets.count(), incoming.select("key").distinct().count()))
    filters = materialise(build_filters(buckets, shards), "filters")
    after = materialise(ingest(incoming, buckets, filters, shards), "buckets")
    found = after.select("digest", F.col("best.id").alias("keep_id"), (-F.col("best.less")).alias("keep_points"), F.col("n").alias("group_size"))
    differing = clashes(docs, after.filter("n > 1"), id_col, text_col, digest)
    met = rows.join(found, "digest")
    if not differing.isEmpty():
        met = _parted(docs, met, differing, id_col, text_col, digest)
    return met.select(
        "doc_id",
        "keep_id",
        "group_size",
        (F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("points") == F.col("keep_points"))).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
        "mark",
    )


def _parted(docs: DataFrame, met: DataFrame, differing: DataFrame, id_col: str, text_col: str, digest) -> DataFrame:
    """Rows of clashing digests grouped by their bytes instead."""
    own = materialise(digests(docs, id_col, text_col, digest, "mark", "bare").join(differing, ["key", "digest"], "left_semi"), "parted")
    groups = own.groupBy("bare").agg(_best(), F.count(F.lit(1)).alias("group_size")).select("bare", "group_size", F.col("best.id").alias("keep_id"), (-F.col("best.less")).alias("keep_points"))
    columns = ["doc_id", "keep_id", "keep_points", "group_size", "points", "digest", "mark"]
    return met.join(differing, ["key", "digest"], "left_anti").select(*columns).unionByName(own.join(groups, "bare").select(*columns))
