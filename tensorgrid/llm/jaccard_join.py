"""Exact n-gram Jaccard join by universe partition and pigeonhole.

Sets are dealt into schemes by size band.  A scheme hashes the universe of
shingles into segments.  Two sets of a scheme that reach the similarity differ
in at most ``bound`` shingles, so they agree on whole segments, or differ by one
shingle in a segment that is indexed with its one-deletion neighbourhood.  With
``slack`` spare segments each set may leave out its ``slack`` cheapest-looking
(smallest) segments: the order is the same for all sets, so an agreeing segment
always stays on both sides.  A segment without shingles says nothing, and its key
would be shared by all such sets: sets that would have to stay in one are indexed
again under a further hash of the universe, both sides alike, a few times over.
How many segments get neighbourhoods and how much
slack a scheme has is chosen by expected cost from the sizes of all documents.

Sets that share a key first meet in a star around the smallest of them; pairs
are screened by odd sketches (the parities of the set's hash bits, whose
distance never exceeds the true difference) and verified on whole sets.
Keys whose sets did not end up in one class are then compared pair by pair
across classes, in pairs of blocks where a key holds many.  No link between
different sets is lost, and a group of copies costs one row each.

Defined cases: null text and text without words have an empty set and link with
nothing; texts of fewer words than a shingle are one shingle; equal sets form
one node from the start; a null doc_id ranks after every id and its component is
named by the smallest id present (null if there is none); rows that share a
doc_id stand for one document; an empty table gives an empty result; only two
columns are read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frugal, materialise, rows_a_batch
from .graph import components
from .textvec import Words, mix, rolling, row_slices

_BASE = 0xD1342543DE82EF95
_SALT = np.uint64(0xA24BAED4963EE407)
#: Ratio of one size band's end to its begin.
BAND = 1.4
#: Prior chance that two sets of a band share some passage, and that of a shingle to lie in it.
SHARING, PRIOR = 0.01, 0.1
#: Cost of a screened pair in units of an indexed key.
PAIR_COST = 0.5
#: Hashes of the universe tried before an empty segment becomes a key.
LEVELS = 4
#: Nodes of one key that a task compares with each other; more are dealt into blocks, every pair of blocks a group of its own.
BLOCK_NODES = 4096
#: Rows of an Arrow batch: texts, sketches and whole sets are wide.
BATCH_ROWS = 1000
_NO_ID = (1 << 63) - 1


def difference_bound(total: int, num: int, den: int) -> int:
    """Most shingles in which two sets of ``total`` shingles together may differ at similarity ``num/den``."""
    return total - 2 * -(-num * total // (num + den))


def scheme_bound(largest: int, num: int, den: int) -> int:
    """Most shingles in which linked sets of up to ``largest`` shingles each may differ, over all totals."""
    return 2 * largest * (den - num) // (den + num)


def band_of(sizes: np.ndarray) -> np.ndarray:
    return np.ceil(np.log(np.maximum(sizes, 1)) / math.log(BAND) - 1e-9).astype(np.int64)


def band_end(band: int) -> int:
    """Largest size of the band."""
    return int(math.floor(BAND**band + 1e-6))


@dataclass(frozen=True)
class Scheme:
    """Segments of one size band: the first ``near`` have one-deletion neighbourhoods, ``exact`` more are plain, of which the ``slack`` smallest are left out."""

    near: int
    exact: int
    slack: int

    @property
    def segments(self) -> int:
        return self.near + self.exact


def _segment_sizes(largest: int, segments: int) -> list[float]:
    """Chance of each size of a segment: binomial, up to where it vanishes."""
    if segments == 1:
        return [0.0] * largest + [1.0]
    mean, p = largest / segments, 1 / segments
    log = lambda k: math.lgamma(largest + 1) - math.lgamma(k + 1) - math.lgamma(largest - k + 1) + k * math.log(p) + (largest - k) * math.log1p(-p)
    return [math.exp(log(k)) for k in range(min(largest, int(mean + 8 * math.sqrt(mean)) + 10) + 1)]


def allocate(bound: int, largest: int, sets: int) -> Scheme:
    """The cheapest allocation for sets of up to ``largest`` shingles that differ in at most ``bound``."""
    best: tuple[float, Scheme] | None = None
    most_near = (bound + 2) // 2
    for near in sorted({0, 1, 2, 3, most_near // 2, most_near} & set(range(most_near + 1))):
        need = max(0, bound + 1 - 2 * near)
        for slack in sorted({0, need // 8, need // 4, need // 2, need}):
            exact = need + slack if need else 0
            mean = largest / (near + exact)
            weights = _segment_sizes(largest, near + exact)
            clash = [1.0, *(SHARING * PRIOR**k for k in range(1, len(weights)))]  # empty segments always agree
            meet, keep = 0.0, need / exact if exact else 0.0  # the larger segments stay
            for k in reversed(range(len(weights))):
                part = min(weights[k], keep)
                meet, keep = meet + part * clash[k], keep - part
            meet = meet * exact + near * sum(w * clash[max(0, k - 1)] * (k + 1) for k, w in enumerate(weights))
            cost = need + near * (mean + 1) + PAIR_COST * sets * meet
            if best is None or cost < best[0]:
                best = cost, Scheme(near, exact, slack if need else 0)
    return best[1]


class Sets:
    """The distinct shingles of some rows: hashes ordered by row, and row offsets."""

    def __init__(self, texts: pa.Array, width: int):
        words = Words(texts, fold=True)
        counts = np.diff(words.first)
        h = rolling(words.hashes, width, _BASE)
        row = words.rows()[: len(h)]
        whole = np.arange(len(h)) + width <= words.first[row + 1]
        h, row = mix(h[whole] + _SALT), row[whole]
        few = np.flatnonzero((counts > 0) & (counts < width))
        if len(few):
            short = np.zeros(len(few), dtype=np.uint64)
            for k in range(1, width):
                of = counts[few] == k
                short[of] = mix(rolling(words.hashes, k, _BASE)[words.first[few[of]]] + np.uint64(int(_SALT) * (k + 1) % (1 << 64)))
            h, row = np.concatenate((h, short)), np.concatenate((row, few))
        order = np.lexsort((h, row))
        h, row = h[order], row[order]
        fresh = np.ones(len(h), dtype=bool)
        fresh[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
        self.h, self.row = h[fresh], row[fresh]
        self.sizes = np.bincount(self.row, minlength=len(texts)).astype(np.int64)
        self.first = np.concatenate(([0], np.cumsum(self.sizes)))

    def nodes(self) -> np.ndarray:
        """A 64-bit name of each row's set."""
        return mix(_sums(mix(self.h ^ _SALT), self.first) + self.sizes.astype(np.uint64))


def _sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(values, dtype=np.uint64)))
    return total[first[1:]] - total[first[:-1]]


def sketch_bits(size: int, num: int, den: int) -> int:
    """Room of the odd sketch of a set: a power of two of at least eight times its bound, and 512."""
    return 1 << max(9, (8 * difference_bound(2 * size, num, den)).bit_length())


def _sketch(h: np.ndarray, bits: int) -> bytes:
    odd = np.bincount((h & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _head_rows(width: int, num: int, den: int):
    def heads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, texts in row_slices(batch.column(1)):
                sets = Sets(texts, width)
                sketches = [_sketch(sets.h[a:b], sketch_bits(int(b - a), num, den)) if b > a else None for a, b in zip(sets.first[:-1], sets.first[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, len(texts)), pa.array(sets.sizes), pa.array(sets.nodes().view(np.int64)), pa.array(sketches, pa.binary())], names=["doc", "size", "node", "sketch"])

    return heads


def _level_keys(h: np.ndarray, row: np.ndarray, sets: int, scheme: Scheme, band: int, level: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys of ``sets`` sets under one hash of the universe, the sets they belong to, and which sets need a further level.

    Two sets meet in an empty key only where both would put it out (an empty
    segment that stays, or a neighbourhood of one shingle less one): then it is held
    back and both go on to the next level, the last of which puts it out.
    """
    m, last = scheme.segments, level == LEVELS - 1
    salt = mix(np.arange(m, dtype=np.uint64) * _SALT + np.uint64(band) + np.uint64(level << 32))
    token = mix(h + np.uint64(band) + np.uint64(level << 32))
    segment = (((token >> np.uint64(32)) * np.uint64(m)) >> np.uint64(32)).astype(np.int64)
    cell = row * m + segment
    total = np.zeros(sets * m, dtype=np.uint64)
    np.add.at(total, cell, token)
    count = np.bincount(cell, minlength=len(total))
    key = mix(total + np.tile(salt, sets))
    cells = np.arange(len(total))
    near = cells % m < scheme.near
    keys, rows, again = [], [], np.zeros(sets, dtype=bool)
    if scheme.exact:
        plain = cells[~near]
        if scheme.slack:
            order = np.lexsort((key[plain], count[plain], plain // m))
            rank = np.empty(len(plain), dtype=np.int64)
            rank[order] = np.arange(len(plain)) % scheme.exact
            plain = plain[rank >= scheme.slack]
        if not last:
            again[plain[count[plain] == 0] // m] = True
            plain = plain[count[plain] > 0]
        keys.append(key[plain])
        rows.append(plain // m)
    if scheme.near:
        cells = cells[near]
        of = segment < scheme.near
        if not last:
            again[cells[count[cells] <= 1] // m] = True
            cells = cells[count[cells] > 0]
            of &= count[cell] > 1
        keys.append(key[cells])
        rows.append(cells // m)
        keys.append(mix(total[cell[of]] - token[of] + salt[segment[of]]))
        rows.append(row[of])
    return np.concatenate(keys), np.concatenate(rows), again


def _keys_of(sets: Sets, schemes: dict[int, Scheme], num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
    """Keys and the rows they belong to, of all rows under all their schemes."""
    keys, rows = [], []
    own = band_of(sets.sizes)
    # the band of the largest set that may link with a set of this size
    top = band_of(sets.sizes * den // num)
    for up in range(int(top.max() - own.min()) + 1 if len(own) else 0):
        band = own + up
        for b in np.unique(band[(band <= top) & (sets.sizes > 0)]):
            scheme = schemes.get(int(b))
            if scheme is None:  # no set of that band exists, or none that links
                continue
            pick = np.flatnonzero((band == b) & (band <= top) & (sets.sizes > 0))
            chosen = np.zeros(len(sets.sizes), dtype=bool)
            chosen[pick] = True
            of = chosen[sets.row]
            place = np.cumsum(chosen) - 1
            h, row = sets.h[of], place[sets.row[of]]
            for level in range(LEVELS):
                found, at, again = _level_keys(h, row, len(pick), scheme, int(b), level)
                keys.append(found)
                rows.append(pick[at])
                if not again.any():
                    break
                stays = again[row]
                h, row, pick = h[stays], (np.cumsum(again) - 1)[row[stays]], pick[again]
    if not keys:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(keys), np.concatenate(rows)


def _key_rows(width: int, schemes: dict[int, Scheme], num: int, den: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in row_slices(batch.column(0)):
                sets = Sets(texts, width)
                key, row = _keys_of(sets, schemes, num, den)
                node = sets.nodes().view(np.int64)[row]
                order = np.lexsort((node, key))
                key, node = key[order], node[order]
                fresh = np.ones(len(key), dtype=bool)
                fresh[1:] = (key[1:] != key[:-1]) | (node[1:] != node[:-1])
                key, node = key[fresh], node[fresh]
                new = np.ones(len(key), dtype=bool)
                new[1:] = key[1:] != key[:-1]
                lead = node[np.flatnonzero(new)][np.cumsum(new) - 1] if len(key) else node
                # a slice's own stars travel under keys of their own; one node of each goes on
                route = np.where(new, key, mix(key ^ node.view(np.uint64)))
                yield pa.RecordBatch.from_arrays([pa.array(route.view(np.int64)), pa.array(key.view(np.int64)), pa.array(lead), pa.array(node, mask=new)], names=["route", "key", "a", "b"])

    return rows


def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Input sorted by route and node: pairs of each key's first node with the others."""
    last, first = None, None
    for batch in batches:
        route, key, a = (batch.column(k).to_numpy() for k in range(3))
        if not len(route):
            continue
        own = batch.column(3).is_valid().to_numpy(zero_copy_only=False)
        done = pa.RecordBatch.from_arrays([pa.array(key[own]), pa.array(a[own]), batch.column(3).filter(pa.array(own))], names=["key", "a", "b"])
        key, a = key[~own], a[~own]
        new = np.ones(len(key), dtype=bool)
        new[1:] = key[1:] != key[:-1]
        if len(key):
            head = a[np.flatnonzero(new)].copy()
            if key[0] == last:
                head[0] = first
            lead = head[np.cumsum(new) - 1]
            last, first = key[-1], head[-1]
            pair = lead != a
            yield pa.RecordBatch.from_arrays([pa.array(key[pair]), pa.array(lead[pair]), pa.array(a[pair])], names=["key", "a", "b"])
        yield done


def _fold(sketch: np.ndarray, size: int) -> np.ndarray:
    while len(sketch) > size:
        half = len(sketch) // 2
        sketch = sketch[:half] ^ sketch[half:]
    return sketch


def _screen(num: int, den: int):
    def screen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            na, nb = batch.column(2).to_numpy(), batch.column(4).to_numpy()
            stays = den * np.minimum(na, nb) >= num * np.maximum(na, nb)
            sa, sb = batch.column(3), batch.column(5)
            for i in np.flatnonzero(stays):
                x, y = np.frombuffer(sa[i].as_buffer(), np.uint8), np.frombuffer(sb[i].as_buffer(), np.uint8)
                size = min(len(x), len(y))
                stays[i] = int(np.bitwise_count(_fold(x, size) ^ _fold(y, size)).sum()) <= difference_bound(int(na[i] + nb[i]), num, den)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(stays)), batch.column(1).filter(pa.array(stays))], names=["a", "b"])

    return screen


def _set_rows(width: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in row_slices(batch.column(0)):
                sets = Sets(texts, width)
                yield pa.RecordBatch.from_arrays([pa.array(sets.nodes().view(np.int64)), pa.array([sets.h[a:b].tobytes() for a, b in zip(sets.first[:-1], sets.first[1:], strict=True)], pa.binary())], names=["node", "hashes"])

    return rows


def _verify(num: int, den: int):
    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            links = np.zeros(len(batch), dtype=bool)
            for i, (x, y) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(x) + len(y) - len(np.unique(np.concatenate((x, y))))
                links[i] = den * both >= num * (len(x) + len(y) - both)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(links)), batch.column(1).filter(pa.array(links))], names=["a", "b"])

    return verify


class _Held:
    """The nodes of one key with equally long sketches, and the class each is taken to be in."""

    def __init__(self, length: int):
        self.n, self.sketches, self.nodes, self.sizes, self.roots = 0, np.zeros((4, length), np.uint8), np.zeros(4, np.int64), np.zeros(4, np.int64), np.zeros(4, np.int64)

    def add(self, sketch: np.ndarray, node: int, size: int, root: int) -> None:
        if self.n == len(self.nodes):
            self.sketches, self.nodes, self.sizes, self.roots = (np.concatenate((x, np.zeros_like(x))) for x in (self.sketches, self.nodes, self.sizes, self.roots))
        self.sketches[self.n], self.nodes[self.n], self.sizes[self.n], self.roots[self.n] = sketch, node, size, root
        self.n += 1

    def near(self, sketch: np.ndarray, size: int, root: int, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
        """Places of nodes of other classes that the sketches cannot tell apart from linked, and their distances."""
        sizes = self.sizes[: self.n]
        at = np.flatnonzero((self.roots[: self.n] != root) & (den * np.minimum(sizes, size) >= num * np.maximum(sizes, size)))
        room = min(self.sketches.shape[1], len(sketch))
        rows = self.sketches[at]
        while rows.shape[1] > room:
            half = rows.shape[1] // 2
            rows = rows[:, :half] ^ rows[:, half:]
        apart = np.bitwise_count(rows ^ _fold(sketch, room)).sum(axis=1)
        total = sizes[at] + size
        close = apart <= total - 2 * -(-num * total // (num + den))
        return at[close], apart[close]


def _cross_pairs(num: int, den: int, forest: bool):
    """Input sorted by key, class and node: screened pairs of a key's nodes that lie in different classes.

    With ``forest`` a pair is put out only where it joins two classes that no
    earlier pair of the task has joined, the nearest first: one row a class at
    most.  Without, all pairs are.  A key's nodes are held with their sketches
    (a few hundred bytes each).
    """

    def cross(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last_key, held, present = None, {}, set()
        parent: dict[int, int] = {}  # classes that pairs of this task have joined

        def root_of(comp: int) -> int:
            top = comp
            while top in parent:
                top = parent[top]
            while comp != top:
                parent[comp], comp = top, parent[comp]
            return top

        for batch in batches:
            key, node, comp, size = (batch.column(k).to_numpy() for k in range(4))
            left, right = [], []
            for i in range(len(key)):
                if key[i] != last_key:
                    last_key, held, present = key[i], {}, set()
                root = root_of(int(comp[i]))
                present.add(root)
                own = np.frombuffer(batch.column(4)[i].as_buffer(), np.uint8)
                for block in held.values() if len(present) > 1 else ():
                    at, apart = block.near(own, int(size[i]), root, num, den)
                    if not forest:
                        left.append(np.minimum(block.nodes[at], node[i]))
                        right.append(np.maximum(block.nodes[at], node[i]))
                        continue
                    while len(at):
                        best = at[apart.argmin()]
                        left.append(np.array([min(block.nodes[best], node[i])]))
                        right.append(np.array([max(block.nodes[best], node[i])]))
                        joined = int(block.roots[best])
                        parent[joined] = root
                        present.discard(joined)
                        for other in held.values():
                            other.roots[: other.n][other.roots[: other.n] == joined] = root
                        stays = block.roots[at] != root
                        at, apart = at[stays], apart[stays]
                held.setdefault(len(own), _Held(len(own))).add(own, node[i], size[i], root)
            if left:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(left)), pa.array(np.concatenate(right))], names=["a", "b"])

    return cross


def _across(stars: DataFrame, pairs: DataFrame, classes: DataFrame, nodes: DataFrame, num: int, den: int, forest: bool) -> DataFrame:
    """Screened pairs across the classes of all keys that hold more than one."""
    comp_a = classes.select(F.col("node").alias("a"), F.col("comp").alias("ca"))
    comp_b = classes.select(F.col("node").alias("b"), F.col("comp").alias("cb"))
    split = pairs.join(comp_a, "a", "left").join(comp_b, "b", "left").filter(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")
    mixed = stars.select("key", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).join(split, ["a", "b"], "left_semi").select("key").distinct()
    inside = stars.join(mixed, "key", "left_semi")
    members = materialise(inside.select("key", F.col("a").alias("node")).unionByName(inside.select("key", F.col("b").alias("node"))).distinct(), "members")
    crowded = members.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 2")  # a key of two was settled by its star
    blocks = F.ceil(F.col("n") / BLOCK_NODES).cast("int")
    own, other = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"), F.col("other")
    dealt = members.join(crowded, "key").withColumn("blocks", blocks).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    route = F.when(F.col("blocks") == 1, F.col("key")).otherwise(F.xxhash64("key", F.least("own", other), F.greatest("own", other)))
    labelled = dealt.select(route.alias("key"), "node").join(classes, "node", "left").join(nodes, "node")
    labelled = labelled.select("key", "node", F.coalesce("comp", "node").alias("comp"), "size", "sketch")
    return labelled.repartition("key").sortWithinPartitions("key", "comp", "node").mapInArrow(frugal(_cross_pairs(num, den, forest)), "a long, b long").distinct()


def _merged(classes: DataFrame, links: DataFrame) -> DataFrame:
    """Classes after further links."""
    return materialise(components(links.unionByName(classes.filter("node <> comp").select(F.col("node").alias("a"), F.col("comp").alias("b")))), "classes")


def similar_groups(docs: DataFrame, width: int = 4, num: int = 85, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles and component_id of every document, for links at a Jaccard similarity of ``num/den`` or more."""
    with rows_a_batch(docs.sparkSession, BATCH_ROWS):
        return _similar_groups(docs, width, num, den, id_col, text_col)


def _similar_groups(docs: DataFrame, width: int, num: int, den: int, id_col: str, text_col: str) -> DataFrame:
    texts = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(_NO_ID)).alias("doc"), F.col(text_col).alias("text"))
    heads = materialise(texts.mapInArrow(frugal(_head_rows(width, num, den)), "doc long, size long, node long, sketch binary"), "heads")
    size = F.col("size")
    counts = {r.size: r.n for r in heads.filter("size > 0").groupBy(F.ceil(F.log(size.cast("double")) / math.log(BAND) - 1e-9).cast("long").alias("size")).agg(F.count(F.lit(1)).alias("n")).collect()}  # a row a band
    schemes = {}
    for band, sets in counts.items():
        largest = band_end(band)
        lower = counts.get(band - 1, 0)
        bound = scheme_bound(largest, num, den)
        if bound:  # sets so small that only equal ones link are nodes of their own already
            schemes[band] = allocate(bound, largest, sets + lower)
    keyed = texts.select("text").mapInArrow(frugal(_key_rows(width, schemes, num, den)), "route long, key long, a long, b long")
    stars = materialise(keyed.repartition("route").sortWithinPartitions("route", "a").mapInArrow(_stars, "key long, a long, b long"), "stars")
    nodes = materialise(heads.filter("size > 0").groupBy("node").agg(F.min("doc").alias("doc"), F.first("size").alias("size"), F.first("sketch").alias("sketch")), "nodes")

    def verified(pairs: DataFrame) -> DataFrame:
        """The pairs that link, from screening and whole sets."""
        one = nodes.select(F.col("node").alias("a"), F.col("size").alias("na"), F.col("sketch").alias("sa"))
        two = nodes.select(F.col("node").alias("b"), F.col("size").alias("nb"), F.col("sketch").alias("sb"))
        left = materialise(pairs.join(one, "a").join(two, "b").select("a", "b", "na", "sa", "nb", "sb").mapInArrow(_screen(num, den), "a long, b long"), "screened")
        asked = left.select(F.col("a").alias("node")).unionByName(left.select(F.col("b").alias("node"))).distinct()
        holders = nodes.join(asked, "node", "left_semi").select("doc").distinct()
        # rows that share an id may hold other sets: each set is named anew by what it holds
        known = texts.join(holders, "doc", "left_semi").select("text").mapInArrow(frugal(_set_rows(width)), "node long, hashes binary")
        known = materialise(known.join(asked, "node", "left_semi").dropDuplicates(["node"]), "sets")
        with_b = left.join(known.withColumnsRenamed({"node": "b", "hashes": "hb"}), "b")
        with_a = with_b.join(known.withColumnsRenamed({"node": "a", "hashes": "ha"}), "a")
        return materialise(with_a.select("a", "b", "ha", "hb").mapInArrow(_verify(num, den), "a long, b long"), "links")

    pairs = materialise(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "pairs")
    classes = components(verified(pairs))
    # keys whose nodes are not all in one class: compare across the classes, first as forests while that
    # links anything, then every pair that is left
    tested, forest = pairs, True
    while True:
        cross = _across(stars, pairs, classes, nodes, num, den, forest)
        fresh = materialise(cross.join(tested, ["a", "b"], "left_anti"), "cross")
        found = verified(fresh) if not fresh.isEmpty() else fresh
        if not found.isEmpty():
            classes = _merged(classes, found)
            tested = tested.unionByName(fresh)
        elif forest:
            forest = False
            continue
        if not forest:
            break
    least = classes.join(nodes.select("node", "doc"), "node").groupBy("comp").agg(F.min("doc").alias("least"))
    named = materialise(classes.join(materialise(least, "least"), "comp").select("node", "least"), "named")
    named = nodes.select("node", "doc").join(named, "node", "left").select("node", F.coalesce("least", "doc").alias("component"))
    out = heads.select("doc", "size", "node").join(materialise(named, "component"), "node", "left")
    return out.select(F.nullif("doc", F.lit(_NO_ID)).alias("doc_id"), F.col("size").alias("n_shingles"), F.nullif(F.coalesce("component", "doc"), F.lit(_NO_ID)).alias("component_id"))
