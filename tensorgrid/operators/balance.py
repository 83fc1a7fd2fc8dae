"""Chunk edges of a mode: greedy, optimal and equal-length.

Edges are searched over prefix sums of the permuted histogram.  The driver holds
sums of at most ``BLOCKS`` blocks of neighbouring slices; only the blocks that an
edge falls in are read in detail, so long modes need no long list.
"""

from __future__ import annotations

import bisect
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most block sums that reach the driver.
BLOCKS = 1 << 20


class Prefix:
    """Cumulative nonzeros by slice position; ``upto(x)`` counts positions below x."""

    def __init__(self, hist: DataFrame | None, length: int, counts: np.ndarray | None = None, blocks: int = BLOCKS):
        self.length, self.width = length, max(1, -(-length // blocks))
        self.hist, self.read = hist, {}
        sums = np.zeros(-(-length // self.width) if length else 0, dtype=np.int64)
        if counts is not None:
            self.width, sums = 1, np.asarray(counts, dtype=np.int64)
        else:
            found = hist.select(F.col("pos").alias("b"), F.col("cnt").alias("n"))
            if self.width > 1:
                found = found.groupBy(F.floor(F.col("b") / self.width).cast("long").alias("b")).agg(F.sum("n").alias("n"))
            found = found.toArrow()
            sums[found.column("b").to_numpy()] = found.column("n").to_numpy()
        self.cum = np.concatenate(([0], np.cumsum(sums)))

    @property
    def total(self) -> int:
        return int(self.cum[-1])

    def _block(self, b: int) -> np.ndarray:
        if b not in self.read:
            lo = b * self.width
            counts = np.zeros(min(self.width, self.length - lo), dtype=np.int64)
            for r in self.hist.filter((F.col("pos") >= lo) & (F.col("pos") < lo + self.width)).select("pos", "cnt").collect():
                counts[r.pos - lo] = r.cnt
            self.read = {b: np.concatenate(([0], np.cumsum(counts)))}
        return self.read[b]

    def upto(self, x: int) -> int:
        b, inner = divmod(x, self.width)
        return int(self.cum[b]) if inner == 0 else int(self.cum[b] + self._block(b)[inner])

    def first_at_least(self, value: int | float) -> int:
        """The smallest x with ``upto(x) >= value`` (the length if there is none)."""
        b = bisect.bisect_left(self.cum, value) - 1
        if b < 0:
            return 0
        if b >= len(self.cum) - 1:
            return self.length
        if self.width == 1:
            return b + 1
        return b * self.width + int(np.searchsorted(self._block(b), value - self.cum[b], side="left"))


def greedy(prefix: Prefix, q: int, target: str = "fixed") -> list[int]:
    """Begins of the chunks and the end.

    A chunk takes slices until it reaches its target; the slice that crosses is
    kept if that lands at least as near.  ``fixed`` restarts from each edge with
    the same target, ``remaining`` divides what is left anew, ``cumulative`` aims
    at multiples of the mean.  No chunk is empty while slices suffice.
    """
    edges, n = [0], prefix.length
    for k in range(q - 1):
        lo = edges[-1]
        done = prefix.upto(lo)
        goal = {"fixed": done + prefix.total / q, "remaining": done + (prefix.total - done) / (q - k), "cumulative": prefix.total * (k + 1) / q}[target]
        hi = max(lo + 1, prefix.first_at_least(goal))
        if hi - 1 > lo and abs(prefix.upto(min(hi, n)) - goal) > abs(prefix.upto(hi - 1) - goal):
            hi -= 1
        edges.append(min(max(hi, lo), max(lo, n - (q - k - 1))) if n >= q else min(hi, n))
    return [*edges, n]


def optimal(prefix: Prefix, q: int) -> list[int]:
    """Chunks whose largest is as small as possible: bisection over the bottleneck with a greedy probe."""

    def probe(most: int) -> list[int] | None:
        edges = [0]
        for _ in range(q):
            lo = edges[-1]
            hi = prefix.first_at_least(prefix.upto(lo) + most + 1)
            hi = prefix.length if prefix.upto(prefix.length) <= prefix.upto(lo) + most else hi - 1
            edges.append(max(hi, lo))
        return edges if edges[-1] == prefix.length else None

    low, high = -(-prefix.total // q), prefix.total
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if probe(mid) else (mid + 1, high)
    return probe(low) or [0] * q + [prefix.length]


def uniform(prefix: Prefix, q: int) -> list[int]:
    return [k * prefix.length // q for k in range(q + 1)]


METHODS: dict[str, Callable] = {"greedy": greedy, "remaining": lambda p, q: greedy(p, q, "remaining"), "cumulative": lambda p, q: greedy(p, q, "cumulative"), "optimal": optimal, "uniform": uniform}


def chunk_loads(prefix: Prefix, edges: list[int]) -> list[tuple[int, int, int, int]]:
    """(chunk, first position, position after, nonzeros)."""
    return [(k, lo, hi, prefix.upto(hi) - prefix.upto(lo)) for k, (lo, hi) in enumerate(zip(edges[:-1], edges[1:], strict=True))]
