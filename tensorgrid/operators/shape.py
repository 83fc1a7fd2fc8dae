"""Grid shapes: how many chunks each mode gets."""

from __future__ import annotations

import itertools
import math
from dataclasses import dataclass


@dataclass(frozen=True)
class Step:
    step: int
    prime: int
    mode: int
    ideal: float
    shape: tuple[int, ...]


def prime_factors(p: int) -> list[int]:
    """Prime factors, the largest first."""
    found, k = [], 2
    while k * k <= p:
        while p % k == 0:
            found.append(k)
            p //= k
        k += 1
    return sorted(found + ([p] if p > 1 else []), reverse=True)


def grid_trace(dims: tuple[int, ...], p: int) -> list[Step]:
    """Each prime goes to the mode whose chunks are longest against the ideal; ties go to the lowest mode."""
    ideal, shape, steps = sum(dims) / p, [1] * len(dims), []
    for k, prime in enumerate(prime_factors(p), 1):
        excess = [d / q - ideal for d, q in zip(dims, shape, strict=True)]
        mode = excess.index(max(excess))
        shape[mode] *= prime
        steps.append(Step(k, prime, mode, ideal, tuple(shape)))
    return steps


def grid_shape(dims: tuple[int, ...], p: int, fixed: tuple[int, ...] | None = None) -> tuple[int, ...]:
    if fixed is not None:
        if len(fixed) != len(dims) or math.prod(fixed) != p:
            raise ValueError(f"{fixed} does not multiply to {p} over {len(dims)} modes")
        return tuple(fixed)
    steps = grid_trace(dims, p)
    return steps[-1].shape if steps else (1,) * len(dims)


def shapes(p: int, modes: int):
    if modes == 1:
        yield (p,)
        return
    for q in range(1, p + 1):
        if p % q == 0:
            for rest in shapes(p // q, modes - 1):
                yield (q, *rest)


def expected_rows(dims: tuple[int, ...], nnz: int, shape: tuple[int, ...]) -> list[float]:
    """Rows of each mode that a cell of uniform data touches."""
    n = nnz / math.prod(shape)
    return [(c := d / q) * -math.expm1(-n / c) for d, q in zip(dims, shape, strict=True)]


def grid_shape_search(dims: tuple[int, ...], nnz: int, p: int) -> tuple[int, ...]:
    """The factorisation of ``p`` with least modelled volume (rows touched but not owned)."""
    volume = lambda s: sum(max(0.0, r - d / p) for r, d in zip(expected_rows(dims, nnz, s), dims, strict=True))
    return min(shapes(p, len(dims)), key=lambda s: (volume(s), s))


def cell_number(coords: tuple[int, ...], shape: tuple[int, ...]) -> int:
    n = 0
    for x, q in zip(coords, shape, strict=True):
        n = n * q + x
    return n


def layer(shape: tuple[int, ...], mode: int, x: int) -> list[int]:
    """The cells that share coordinate ``x`` of a mode."""
    return [cell_number(c, shape) for c in itertools.product(*[range(q) for q in shape]) if c[mode] == x]
