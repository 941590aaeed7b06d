"""Shift vectors of the curve runs; run 0 is the data as it is."""

from __future__ import annotations

import random


def make(d: int, bits: int, alpha: int, seed: int = 42) -> list[tuple[int, ...]]:
    """The zero vector and ``alpha`` random ones. Coordinates below 2^bits then stay below 2^(bits+1)."""
    r = random.Random(f"{seed}:{d}:{bits}")
    return [(0,) * d] + [tuple(r.randrange(1 << bits) for _ in range(d)) for _ in range(alpha)]


def diagonal(d: int, bits: int) -> list[tuple[int, ...]]:
    """d+1 fixed shifts along the diagonal."""
    return [((i << bits) // (d + 1),) * d for i in range(d + 1)]


def default_alpha(d: int) -> int:
    return min(4, d)
