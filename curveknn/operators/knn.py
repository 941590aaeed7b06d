"""Approximate nearest neighbours from a few shifted curve runs, for one point or many."""

from __future__ import annotations

import warnings
from collections.abc import Iterable, Sequence
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import metric as metrics
from ..functions.box import clamp
from ..functions.grid import PointSpec
from . import point, rank, topk
from .index import BLOCK_BITS, CurveIndex, settle, shift_array, spread, with_key


def local(spark: SparkSession, rows: pa.Table, like: T.StructType) -> DataFrame:
    """A small table as a local relation: Spark plans and broadcasts it without a job."""
    return spark.createDataFrame(rows, like)


def queries(spark: SparkSession, points: DataFrame | Iterable[Sequence[int]], spec: PointSpec) -> DataFrame:
    """A frame (qid, x1..xd, ...) as it is; tuples of d numbers get qids from 0."""
    if isinstance(points, DataFrame):
        return points
    rows = [(i, *map(int, p)) for i, p in enumerate(points)]
    like = T.StructType([T.StructField(c, T.LongType()) for c in ("qid", *spec.queries)])
    return local(spark, pa.table([pa.array([r[i] for r in rows], pa.int64()) for i in range(spec.d + 1)], names=like.names), like)


def choose_plan(q: DataFrame, idx: CurveIndex, plan: str = "auto") -> str:
    """Broadcast the queries if they are few, by count; else shuffle."""
    if plan != "auto":
        return plan
    most = rank.MAX_BROADCAST // max(1, idx.n_runs)
    return "broadcast" if q.select(F.lit(1)).limit(most + 1).count() <= most else "shuffle"


def held(df: DataFrame, plan: str, most: int | None = None) -> tuple[DataFrame, str]:
    """A step's small result, ready to be read again: local if the plan allows and it has at most ``most`` rows, else written."""
    most = rank.MAX_BROADCAST if most is None else most
    if plan in ("auto", "broadcast"):
        rows = df.limit(most + 1).toArrow()
        if rows.num_rows <= most:
            return local(df.sparkSession, rows, df.schema), "broadcast"
    return spread(settle(df)), "shuffle"


def with_runs(q: DataFrame, idx: CurveIndex, runs: Iterable[int] | None = None) -> DataFrame:
    """A row for each query and run, with the run's key of the query (clamped to the grid)."""
    chosen = set(range(idx.n_runs) if runs is None else runs)
    out = q.withColumn("s", F.explode(shift_array(idx.vectors))).where(F.col("s.run").isin(sorted(chosen)))
    cells = [F.col(x) if idx.curve == "line" else clamp(idx.spec, F.col(x)) for x in idx.spec.queries]
    return with_key(out, idx.spec, idx.curve, cells, "key").withColumn("run", F.col("s.run")).drop("s")


def windows(q: DataFrame, idx: CurveIndex, gamma: int, runs: Iterable[int] | None = None, plan: str = "broadcast") -> DataFrame:
    """Successor position s and the window [a, b] of 2*gamma+1 positions around it, topped up at the ends of the run."""
    probes = with_runs(q, idx, runs).withColumn("closed", F.lit(False))
    found = rank.ranks(probes, idx, plan)
    last = F.col("total") - 1
    out = found.withColumn("s", F.least(F.col("rank"), last))
    out = out.withColumn("a", F.greatest(F.least(F.col("s") - gamma, last - 2 * gamma), F.lit(0)))
    return out.withColumn("b", F.least(last, F.col("a") + 2 * gamma)).drop("rank", "closed")


def _measured(rows: DataFrame, idx: CurveIndex, metric: str) -> DataFrame:
    return rows.withColumn("dist2", metrics.MEASURES[metric]([F.col(x) for x in idx.spec.queries], [F.col(y) for y in idx.spec.coords]))


def widened(q: DataFrame, idx: CurveIndex, gamma: int, runs: Iterable[int] | None = None, plan: str = "broadcast", metric: str = "l2", where_pq: Column | str | None = None) -> DataFrame:
    """Qualifying rows around each query's place in each run: as `candidates`, with [a, b] the positions read and s the place among all rows.

    Both sides are read in steps that grow eightfold or more until gamma rows before the place and gamma + 1 from it on qualify, or, where a run
    ends, 2 * gamma + 1 in all. Only blocks within a step are read, with the predicate in their scan; sides that have enough are read no further.
    """
    probes = with_runs(q, idx, runs).withColumn("closed", F.lit(False))
    extra = [c for c in q.columns if c not in idx.spec.attrs]
    place = rank.ranks(probes, idx, plan).select(*extra, "run", "total", F.col("rank").alias("s"), F.col("rank").alias("lo"), F.col("rank").alias("hi"), F.lit(0).cast("long").alias("before"), F.lit(0).cast("long").alias("after"))
    state, plan = held(place, plan)
    whole = 2 * gamma + 1
    first, last = F.col("lo") == 0, F.col("hi") == F.col("total")
    want_before = F.when(last, F.greatest(F.lit(gamma), whole - F.col("after"))).otherwise(gamma)
    want_after = F.when(first, F.greatest(F.lit(gamma + 1), whole - F.col("before"))).otherwise(gamma + 1)
    left, right = ~first & (F.col("before") < want_before), ~last & (F.col("after") < want_after)
    found, settled, step = [], [], max(1 << BLOCK_BITS, 4 * gamma)
    while True:
        flagged = state.withColumns({"l": left, "r": right})
        settled.append(flagged.where("NOT l AND NOT r").drop("l", "r"))
        open_ = flagged.where("l OR r")
        if found and open_.isEmpty():
            break
        reach = open_.withColumns({"lo2": F.when(F.col("l"), F.greatest(F.col("lo") - step, F.lit(0))).otherwise(F.col("lo")), "hi2": F.when(F.col("r"), F.least(F.col("hi") + step, F.col("total"))).otherwise(F.col("hi"))})
        sides = F.array(F.struct(F.col("lo2").alias("p_from"), F.col("lo").alias("p_to")), F.struct(F.col("hi").alias("p_from"), F.col("hi2").alias("p_to")))
        spans = reach.select(*extra, "run", "s", F.explode(sides).alias("_s")).select(*extra, "run", "s", "_s.*")
        rows = rank.scan(spans, idx, plan, step)
        rows = settle(_measured(rows if where_pq is None else rows.where(where_pq), idx, metric).drop("p_from", "p_to"), "widened")
        found.append(rows)
        met = rows.groupBy("qid", "run").agg(F.count_if(F.col("pos") < F.col("s")).alias("b"), F.count_if(F.col("pos") >= F.col("s")).alias("f"))
        moved = reach.join(met, ["qid", "run"], "left").select(*extra, "run", "total", "s", F.col("lo2").alias("lo"), F.col("hi2").alias("hi"), (F.col("before") + F.coalesce("b", F.lit(0))).alias("before"), (F.col("after") + F.coalesce("f", F.lit(0))).alias("after"))
        state, plan = held(moved, plan)
        # the share that qualified so far tells how far to go next, eightfold at least
        seen = state.agg(F.sum(F.col("before") + F.col("after")).alias("met"), F.sum(F.col("hi") - F.col("lo")).alias("read")).first()
        step = max(8 * step, int(1.5 * (gamma + 1) * seen.read / seen.met) if seen.met else 64 * step)
    both = lambda frames: reduce(DataFrame.unionByName, frames)
    reached = both(settled).select("qid", "run", F.col("lo").alias("a"), (F.col("hi") - 1).alias("b"), "before", "after")
    return both(found).join(rank.small(reached, plan), ["qid", "run"])  # rows carry s, a and b as those of `candidates` do


def trimmed(c: DataFrame, gamma: int) -> DataFrame:
    """Of `widened` rows those that a run of the qualifying rows alone would show: 2 * gamma + 1 around the place."""
    early, whole = F.col("pos") < F.col("s"), 2 * gamma + 1
    near = F.row_number().over(Window.partitionBy("qid", "run", "early").orderBy(F.abs(F.col("pos") - F.col("s"))))
    share = F.when(F.col("early"), F.greatest(F.lit(gamma), whole - F.col("after"))).otherwise(F.greatest(F.lit(gamma + 1), whole - F.col("before")))
    return c.withColumn("early", early).withColumn("_near", near).where(F.col("_near") <= share).drop("early", "_near")


def candidates(q: DataFrame, idx: CurveIndex, gamma: int, runs: Iterable[int] | None = None, plan: str = "broadcast", metric: str = "l2") -> DataFrame:
    """Rows of all windows: (qid, run, pid, dist2, pos, x.., y.., attrs of both); a pid may come from several runs."""
    if idx.whole is not None:
        return trimmed(widened(q, idx, gamma, runs, plan, metric), gamma)
    w = windows(q, idx, gamma, runs, plan)
    extra = [c for c in q.columns if c not in idx.spec.attrs]
    spans = w.select(*extra, "run", "s", "a", "b", F.col("a").alias("p_from"), (F.col("b") + 1).alias("p_to"))
    return _measured(rank.scan(spans, idx, plan, 2 * gamma + 1), idx, metric)


def distinct_candidates(c: DataFrame) -> DataFrame:
    """One row for each query and point: a narrow aggregate, payload is joined later."""
    return c.groupBy("qid", "pid").agg(F.min("dist2").alias("dist2"))


def answer(c: DataFrame, k: int, ties: str = "row_number") -> DataFrame:
    out = topk.per_group(c, k, ["qid"], ties)
    return out.select("qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank")


def curve_knn(
    q: DataFrame | Iterable[Sequence[int]], idx: CurveIndex, k: int, gamma: int | None = None, runs: Iterable[int] | None = None, where: Column | str | None = None, where_pq: Column | str | None = None,
    ties: str = "row_number", plan: str = "auto", exclude_self: bool = False, metric: str = "l2",
) -> DataFrame:
    """(qid, pid, dist2, dist, rank): the k nearest of the rows near each query on each run.

    ``where`` holds for the points, ``where_pq`` may use both sides; neighbourhoods hold qualifying rows alone.
    """
    gamma = 2 * k if gamma is None else gamma
    if gamma < k:
        warnings.warn("gamma below k voids the accuracy bound", stacklevel=2)
    idx = idx.where(where) if where is not None else idx
    one = single(q, plan, ties, exclude_self, metric, where_pq)
    if one and point.table(idx) is not None:
        return point.curve_knn(one, idx, k, gamma, runs)
    q, plan = held(queries(idx.spark, q, idx.spec), plan, rank.MAX_BROADCAST // max(1, idx.n_runs))
    span = gamma + int(exclude_self)
    found = candidates(q, idx, span, runs, plan, metric) if where_pq is None else trimmed(widened(q, idx, span, runs, plan, metric, where_pq), span)
    if exclude_self:
        found = found.where("pid <> qid")
    return answer(distinct_candidates(found), k, ties)


def single(q, plan: str, ties: str, exclude_self: bool, metric: str, where_pq) -> Sequence[int] | None:
    """The only point of a search without further conditions, which has a shorter way."""
    plain = plan == "auto" and ties == "row_number" and not exclude_self and metric == "l2" and where_pq is None
    return q[0] if plain and isinstance(q, list) and len(q) == 1 else None


def staged_knn(at: Sequence[int], idx: CurveIndex, k: int, gamma: int | None = None) -> DataFrame:
    """Two steps for one point: find the windows first, then ask for them with literals, which prune files when planned."""
    if point.table(idx) is None:
        return curve_knn([at], idx, k, gamma, plan="broadcast")
    return point.curve_knn(at, idx, k, 2 * k if gamma is None else gamma)


def attach(result: DataFrame, points: DataFrame) -> DataFrame:
    """Payload columns of the answers, joined last."""
    return points.join(F.broadcast(result), "pid")
