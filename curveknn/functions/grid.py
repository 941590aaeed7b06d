"""Raw coordinates to cells of an integer grid."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PointSpec:
    """A point table: columns pid, y1..yd (longs from 0, below 2^bits) and attributes."""

    d: int
    bits: int
    attrs: tuple[str, ...] = ()
    pid: str = "pid"

    @property
    def coords(self) -> list[str]:
        return [f"y{i}" for i in range(1, self.d + 1)]

    @property
    def queries(self) -> list[str]:
        return [f"x{i}" for i in range(1, self.d + 1)]

    @property
    def key_bits(self) -> int:
        return self.bits + 1  # one more for the shift

    @property
    def top(self) -> int:
        return (1 << self.bits) - 1


def to_cells(df: DataFrame, pid: str, cells: list[Column], attrs: tuple[str, ...] = (), on_null: str = "error") -> DataFrame:
    """Columns -> (pid, y1.., attrs). Null coordinates are refused, or dropped with on_null='drop'."""
    out = df.select(F.col(pid).cast("long").alias("pid"), *[c.cast("long").alias(f"y{i}") for i, c in enumerate(cells, 1)], *attrs)
    names = [f"y{i}" for i in range(1, len(cells) + 1)]
    if on_null == "drop":
        return out.dropna(subset=names)
    return out.withColumns({n: F.when(F.col(n).isNull(), F.raise_error(F.lit(f"null coordinate {n}")).cast("long")).otherwise(F.col(n)) for n in names})


def check_range(points: DataFrame, spec: PointSpec) -> None:
    row = points.agg(F.min(F.least(*spec.coords) if spec.d > 1 else F.col("y1")).alias("lo"), F.max(F.greatest(*spec.coords) if spec.d > 1 else F.col("y1")).alias("hi")).first()
    if row.lo is not None and (row.lo < 0 or row.hi > spec.top):
        raise ValueError(f"cells from {row.lo} to {row.hi} do not fit {spec.bits} bits")


def unit_scale(df: DataFrame, columns: list[str], mu: int = 20, per_axis: bool = True) -> DataFrame:
    """Scale columns into [0, 1) and keep the first ``mu`` bits: column c becomes the long c. Unequal axis scales change the metric."""
    bounds = df.agg(*[F.min(c).cast("double").alias(f"lo_{c}") for c in columns], *[F.max(c).cast("double").alias(f"hi_{c}") for c in columns]).first().asDict()
    spans = {c: (bounds[f"hi_{c}"] or 0.0) - (bounds[f"lo_{c}"] or 0.0) for c in columns}
    if not per_axis:
        spans = dict.fromkeys(columns, max(spans.values(), default=0.0))

    def cell(c: str) -> Column:
        unit = (F.col(c).cast("double") - F.lit(bounds[f"lo_{c}"] or 0.0)) / F.lit(spans[c] or 1.0)
        return F.least(F.floor(unit * float(1 << mu)).cast("long"), F.lit((1 << mu) - 1).cast("long"))

    return df.withColumns({c: cell(c) for c in columns})
