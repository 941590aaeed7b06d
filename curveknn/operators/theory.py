"""Closed forms of the covering-box law and of page costs, and their observed counterparts."""

from __future__ import annotations

from math import ceil, log

from pyspark.sql import Column
from pyspark.sql import functions as F


def level_prob(j: int, d: int, model: str = "retoss") -> float:
    """Chance that the smallest cell enclosing a randomly shifted box of side 1 has side 2^j.

    'retoss' multiplies the misses of all lower levels as if each were tossed anew; 'nested' knows that a box inside a cell is
    inside its parent too, which is how a single shift behaves.
    """
    inside = lambda i: (1 - 2.0**-i) ** d if i > 0 else 0.0
    if model == "nested":
        return inside(j) - inside(j - 1) if j > 0 else 0.0
    miss = 1.0
    for i in range(1, j):
        miss *= 1 - inside(i)
    return miss * inside(j)


def level_bound(j: int, d: int) -> float:
    """Upper bound on the retoss form: each miss of level i costs at most d / 2^i."""
    return min(1.0, d ** (j - 1) / 2.0 ** ((j * j - j) / 2)) if j > 0 else 0.0


def expected_inflation(d: int, levels: int = 40) -> float:
    """Mean side of the enclosing cell over the box's side, in the retoss form."""
    return sum(2.0**j * level_prob(j, d) for j in range(1, levels))


def observed_level(lo: list[Column], hi: list[Column]) -> Column:
    """Level of a box by its corner cells: the highest bit in which they differ, counted from 1; 0 if they are equal."""
    parts = [a.bitwiseXOR(b) for a, b in zip(lo, hi, strict=True)]
    top = F.greatest(*parts) if len(parts) > 1 else parts[0]
    return F.when(top == 0, 0).otherwise(F.length(F.bin(top))).cast("int")


def pages_knn(n: int, page_rows: int, fan_out: int, k: int, runs: int = 1, gamma: int | None = None) -> float:
    """Page reads of one search: a descent and a short sequential read in each run."""
    descent = max(1.0, log(max(2, n / page_rows), fan_out))
    return runs * (descent + ceil((2 * (gamma or k) + 1) / page_rows))


def pages_join_paper(m: int, n: int, page_rows: int, fan_out: int, k: int) -> float:
    """The join's cost as printed: queries share descents by the page."""
    return m / page_rows * (max(1.0, log(max(2, n / page_rows), fan_out)) + k / page_rows)


def pages_join_per_row(m: int, n: int, page_rows: int, fan_out: int, k: int) -> float:
    """The join's cost if each row descends on its own."""
    return m * (max(1.0, log(max(2, n / page_rows), fan_out)) + k / page_rows)


def pages_exact(n: int, page_rows: int, fan_out: int, k: int, interval: int) -> float:
    """A repaired search: the approximate one, two descents, and the interval read in sequence."""
    return pages_knn(n, page_rows, fan_out, k) + 2 * max(1.0, log(max(2, n / page_rows), fan_out)) + interval / page_rows
