"""Distances as Column expressions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, parts)


def dist2(xs: list[Column], ys: list[Column]) -> Column:
    return _sum([(x - y) * (x - y) for x, y in zip(xs, ys, strict=True)])


def dist(xs: list[Column], ys: list[Column]) -> Column:
    return F.sqrt(dist2(xs, ys))


def l1(xs: list[Column], ys: list[Column]) -> Column:
    return _sum([F.abs(x - y) for x, y in zip(xs, ys, strict=True)])


def linf(xs: list[Column], ys: list[Column]) -> Column:
    parts = [F.abs(x - y) for x, y in zip(xs, ys, strict=True)]
    return F.greatest(*parts) if len(parts) > 1 else parts[0]


#: For each metric a comparable measure ("d2" in results) and the radius of a ball of that measure.
MEASURES = {"l2": dist2, "l1": l1, "linf": linf}


def root_up(c: Column) -> Column:
    """Least integer whose square is at least c; exact for longs, though the root is taken in double."""
    r = F.floor(F.sqrt(c.cast("double"))).cast("long")
    low = F.when(r * r > c, r - 1).otherwise(r)
    high = F.when((low + 1) * (low + 1) <= c, low + 1).otherwise(low)
    return F.when(high * high == c, high).otherwise(high + 1)


def radius_of(measure: Column, metric: str) -> Column:
    return root_up(measure) if metric == "l2" else measure
