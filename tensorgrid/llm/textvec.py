"""Vectorised words and n-gram hashes over Arrow string columns.

White space is the ASCII set [\\x20\\x09-\\x0D]; its bytes never occur inside a
multi-byte UTF-8 character, so all work is done on the raw bytes of a column.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_MARK = np.zeros(256, dtype=bool)
_MARK[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
_SMALL = np.zeros(256, dtype=bool)
_SMALL[97:123] = True
_BASE = 0x9E3779B97F4A7C15 | 5  # odd multiplier of the byte polynomial
_PIECE = 1 << 18
_powers: tuple[np.ndarray, np.ndarray] | None = None

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser with full avalanche on 64 bits."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``n`` powers of the multiplier and of its inverse, modulo 2**64."""
    global _powers
    if _powers is None or len(_powers[0]) < n:
        both = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            steps = np.full(max(n, _PIECE), base, dtype=np.uint64)
            steps[0] = 1
            both.append(np.cumprod(steps, dtype=np.uint64))
        _powers = both[0], both[1]
    return _powers


def row_slices(column: pa.Array, most: int = 1 << 20) -> Iterator[tuple[int, pa.Array]]:
    """Runs of rows of at most ``most`` bytes together (one longer row stands alone)."""
    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(sizes)
    lo = 0
    while lo < len(column):
        done = ends[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, done + most, side="right")))
        yield lo, column.slice(lo, hi - lo)
        lo = hi


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; null counts as empty."""
    column = pc.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    body = np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(offsets) else np.zeros(0, np.uint8)
    return body, offsets - offsets[0]


class Words:
    """All words of some rows: byte spans, 64-bit hashes, and each row's word range."""

    def __init__(self, column: pa.Array, fold: bool = False, marks: bool = False):
        """``fold`` lower-cases A-Z; ``marks`` parts ASCII marks that close a word after a-z from it."""
        body, offsets = raw(column)
        if fold:
            body = LOWER[body]
        self.body, self.offsets = body, offsets
        n = len(body)
        word = ~_SPACE[body]
        edge = np.zeros(n + 1, dtype=bool)
        edge[offsets] = True
        if n:
            before = np.concatenate(([False], word[:-1]))
            self.starts = np.flatnonzero(word & (~before | edge[:n]))
            after = np.concatenate((word[1:], [False]))
            self.ends = np.flatnonzero(word & (~after | edge[1:])) + 1
        else:
            self.starts = self.ends = np.zeros(0, dtype=np.int64)
        if marks and len(self.starts):
            at = np.where(_MARK[body], -1, np.arange(n))
            stem = np.maximum.accumulate(at)[self.ends - 1]
            parted = (stem >= self.starts) & (stem < self.ends - 1)
            parted[parted] = _SMALL[body[stem[parted]]]
            cuts = stem[parted] + 1
            self.starts = np.sort(np.concatenate((self.starts, cuts)))
            self.ends = np.sort(np.concatenate((self.ends, cuts)))
        self.first = np.searchsorted(self.starts, offsets)  # word index at which each row begins
        self.hashes = self._hash()

    def _hash(self) -> np.ndarray:
        out = np.empty(len(self.starts), dtype=np.uint64)
        lo = 0
        while lo < len(self.starts):
            base = self.starts[lo]
            hi = max(lo + 1, int(np.searchsorted(self.ends, base + _PIECE, side="right")))
            size = int(self.ends[hi - 1] - base)
            up, down = powers(size + 1)
            sums = np.zeros(size + 1, dtype=np.uint64)
            np.cumsum((self.body[base : base + size].astype(np.uint64) + np.uint64(1)) * up[:size], out=sums[1:])
            s, e = self.starts[lo:hi] - base, self.ends[lo:hi] - base
            out[lo:hi] = (sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
            lo = hi
        return mix(out)

    def rows(self) -> np.ndarray:
        """The row of each word."""
        return np.repeat(np.arange(len(self.offsets) - 1), np.diff(self.first))


def rolling(h: np.ndarray, width: int, base: int) -> np.ndarray:
    """Polynomial hash of every ``width`` consecutive values, by doubling; no mixing."""
    if len(h) < width:
        return np.zeros(0, dtype=np.uint64)
    result: np.ndarray | None = None
    length, part, size = 0, h, 1
    while True:
        if width & size:
            if result is None:
                result, length = part, size
            else:  # part stands to the right of what is gathered
                n = len(h) - (length + size) + 1
                result = result[:n] * np.uint64(pow(base, size, 1 << 64)) + part[length : length + n]
                length += size
        if size * 2 > width:
            return result
        n = len(h) - 2 * size + 1
        part = part[:n] * np.uint64(pow(base, size, 1 << 64)) + part[size : size + n]
        size *= 2
