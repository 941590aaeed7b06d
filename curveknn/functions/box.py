"""Balls, boxes and the key intervals that hold every row of a box."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from . import zorder
from .grid import PointSpec


def corners(spec: PointSpec, shift: list[Column], radius: Column) -> tuple[list[Column], list[Column]]:
    """Corners of the box of ``radius`` around the query columns x1..xd in a run's shifted grid, clamped to it. Null radius: the whole grid."""
    top = (1 << spec.key_bits) - 1
    lo, hi = [], []
    for x, v in zip(spec.queries, shift, strict=True):
        at = F.col(x) + v
        lo.append(F.coalesce(F.least(F.greatest(at - radius, F.lit(0).cast("long")), F.lit(top).cast("long")), F.lit(0).cast("long")))
        hi.append(F.coalesce(F.least(F.greatest(at + radius, F.lit(0).cast("long")), F.lit(top).cast("long")), F.lit(top).cast("long")))
    # a null radius must not be hidden by greatest/least, which skip nulls
    whole = radius.isNull()
    lo = [F.when(whole, F.lit(0).cast("long")).otherwise(c) for c in lo]
    hi = [F.when(whole, F.lit(top).cast("long")).otherwise(c) for c in hi]
    return lo, hi


def key_range(spec: PointSpec, lo: list[Column], hi: list[Column]) -> tuple[Column, Column]:
    return zorder.key(lo, spec.key_bits), zorder.key(hi, spec.key_bits)


def clamp(spec: PointSpec, x: Column) -> Column:
    """Off-grid queries are clamped for their key alone; distances and boxes use the true coordinates."""
    return F.least(F.greatest(x, F.lit(0).cast("long")), F.lit(spec.top).cast("long"))
