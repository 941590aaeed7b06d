"""Scans of a point table that compare each query with the rows of nearby square cells alone: no index, nothing of the points is written or shuffled.

Cells are squares on the first axes with sides of powers of two, so a row's cell at any level is a shift of its coordinates and a query
meets its rows by an equi-join on (level, cell).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import metric as metrics
from ..functions.grid import PointSpec
from . import topk
from .index import settle

#: Queries of one scan; their cells (at most four a query) are broadcast. More are searched in blocks.
MOST = 250_000
#: Cells asked for on all levels at once up to which one scan counts them all; more are bisected.
AT_ONCE = 1 << 18
#: Axes that make up cells, and bits between levels.
AXES, STEP = 2, 2


def _measure(spec: PointSpec, metric: str) -> Column:
    return metrics.MEASURES[metric]([F.col(x) for x in spec.queries], [F.col(y) for y in spec.coords])


def _shifted(c: Column, by: Column) -> Column:
    return F.call_function("shiftright", c, by)


def _cells(spec: PointSpec) -> list[str]:
    return [f"c{j}" for j in range(1, min(AXES, spec.d) + 1)]


def _placed(points: DataFrame, spec: PointSpec, levels: list[int], low: list[int] | None = None) -> DataFrame:
    """Every row once for each level, with its cell; cells are counted from ``low``."""
    low = low or [0] * spec.d
    leveled = points.select("pid", *spec.coords, F.explode(F.array(*[F.lit(i) for i in levels])).alias("level"))
    return leveled.withColumns({c: _shifted(F.col(y) - b, F.col("level")) for c, y, b in zip(_cells(spec), spec.coords, low)})


def _counted(points: DataFrame, spec: PointSpec, levels: list[int], low: list[int], wanted: DataFrame, k: int) -> DataFrame:
    """Which of the wanted cells (level, c..) that hold rows are full: k rows or more."""
    key = ["level", *_cells(spec)]
    return _placed(points, spec, levels, low).join(F.broadcast(wanted.distinct()), key).groupBy(*key).agg((F.count("*") >= k).alias("full"))


def pairs_within(q: DataFrame, points: DataFrame, spec: PointSpec, metric: str = "l2") -> DataFrame:
    """Written q(qid, x.., r) -> all pairs (qid, pid, dist2) at most r apart.

    A query's level is the first at which its box is no wider than a cell, so the box meets at most two cells on an axis.
    """
    level = (F.ceil(F.length(F.bin(2 * F.col("r"))) / STEP) * STEP).cast("int")
    asked = q.where("r is not null").withColumn("level", level)
    levels = sorted(r.level for r in asked.select("level").distinct().collect())  # at most 64 / STEP
    if not levels:
        levels = [0]
    for c, x in zip(_cells(spec), spec.queries):
        ends = F.array_distinct(F.array(_shifted(F.col(x) - F.col("r"), F.col("level")), _shifted(F.col(x) + F.col("r"), F.col("level"))))
        asked = asked.withColumn(c, F.explode(ends))
    met = _placed(points, spec, levels).join(F.broadcast(asked), ["level", *_cells(spec)]).withColumn("dist2", _measure(spec, metric))
    return met.where(F.col("dist2") <= (F.col("r") * F.col("r") if metric == "l2" else F.col("r"))).select("qid", "pid", "dist2")


def radii(q: DataFrame, points: DataFrame, spec: PointSpec, k: int, metric: str = "l2") -> DataFrame:
    """Written q(qid, x..) -> the same with a radius r that holds k rows, or all rows if there are fewer; no rows without points.

    The smallest cell around each query with k rows is found from counts of the cells that queries ask for: of all levels in one scan, or,
    where those are many, by bisection over the levels;
    the k-th distance within that cell is the radius.
    """
    ends = points.agg(F.count("*").alias("n"), *[f(c).alias(f"{name}_{c}") for c in spec.coords for f, name in ((F.min, "lo"), (F.max, "hi"))]).first()
    if not ends.n:
        return settle(q.withColumn("r", F.lit(0).cast("long")).limit(0), "radii")
    low, high = [ends[f"lo_{c}"] for c in spec.coords], [ends[f"hi_{c}"] for c in spec.coords]
    widest = max(b - a for a, b in list(zip(low, high))[: len(_cells(spec))])
    steps = -(-widest.bit_length() // STEP)  # at this level all rows share a cell
    spans = {(0, steps)}
    inside = [F.least(F.greatest(F.col(x), F.lit(a)), F.lit(b)) - a for x, a, b in zip(spec.queries, low, high)]

    def at(df: DataFrame, step: Column) -> DataFrame:
        df = df.withColumn("level", (step * STEP).cast("int"))
        return df.withColumns({c: _shifted(i, F.col("level")) for c, i in zip(_cells(spec), inside)})

    key, each = ["level", *_cells(spec)], q.select("qid", *spec.queries)
    if 0 < steps and q.count() * steps <= AT_ONCE:
        asked = at(each.withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(steps - 1)))), F.col("to"))
        full = _counted(points, spec, [i * STEP for i in range(steps)], low, asked.select(*key), k).where("full")
        least = asked.join(F.broadcast(full), key, "left_semi").groupBy("qid").agg(F.min("to").alias("to"))
        state = settle(each.join(least, "qid", "left").select("qid", *spec.queries, F.coalesce("to", F.lit(steps)).alias("to")), "levels")
        spans = set()
    else:
        state = each.withColumns({"from": F.lit(0), "to": F.lit(steps)})
    while any(a < b for a, b in spans):
        middle = F.floor((F.col("from") + F.col("to")) / 2).cast("int")
        levels = sorted({(a + b) // 2 * STEP for a, b in spans if a < b})
        asked = at(state, middle)
        wanted = asked.where(F.col("from") < F.col("to")).select(*key)
        counts = _counted(points, spec, levels, low, wanted, k)
        full, open_ = F.coalesce("full", F.lit(False)), F.col("from") < F.col("to")
        moved = asked.join(F.broadcast(counts), key, "left").withColumn("mid", middle)
        moved = moved.select("qid", *spec.queries, F.when(open_ & ~full, F.col("mid") + 1).otherwise(F.col("from")).alias("from"), F.when(open_ & full, F.col("mid")).otherwise(F.col("to")).alias("to"))
        state = settle(moved, "bisected")
        spans = {s for a, b in spans for s in (((a, (a + b) // 2), ((a + b) // 2 + 1, b)) if a < b else ((a, b),))}
    found = at(state, F.col("to"))
    levels = sorted(r.level for r in found.select("level").distinct().collect()) or [0]
    own = _placed(points, spec, levels, low).join(F.broadcast(found), key).select("qid", "pid", _measure(spec, metric).alias("dist2"))
    far = topk.per_group(own, k, ["qid"]).groupBy("qid").agg(F.max("dist2").alias("far"), F.count("*").alias("n"))
    # where there are fewer rows, as far as the farthest corner of all
    corners = {f"_{x}": F.greatest(F.abs(F.col(x) - a), F.abs(F.col(x) - b)) for x, a, b in zip(spec.queries, low, high)}
    all_ = metrics.MEASURES[metric]([F.col(c) for c in corners], [F.lit(0).cast("long")] * spec.d)
    reached = settle(state.join(far, "qid", "left").withColumns(corners).select("qid", *spec.queries, F.when(F.col("n") >= k, F.col("far")).otherwise(all_).alias("far")), "reached")
    return reached.select("qid", *spec.queries, metrics.radius_of(F.col("far"), metric).alias("r"))


def nearest_pairs(q: DataFrame, points: DataFrame, spec: PointSpec, k: int, metric: str = "l2") -> DataFrame:
    """Pairs (qid, pid, dist2) among which are each query's k nearest rows and all at the k-th distance."""
    return pairs_within(radii(settle(q.select("qid", *spec.queries), "asked"), points, spec, k, metric), points, spec, metric)
