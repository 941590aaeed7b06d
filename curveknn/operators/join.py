"""Joins of a query table with an index: nearest neighbours of every row, and all pairs within a distance."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import metric as metrics
from . import exact, knn, rank
from .index import CurveIndex


def _split(q: DataFrame, where_q: Column | str | None) -> DataFrame:
    return q if where_q is None else q.where(where_q)


def curve_knn_join(q: DataFrame, idx: CurveIndex, k: int, gamma: int | None = None, where_p: Column | str | None = None, where_q: Column | str | None = None, where_pq: Column | str | None = None, exclude_self: bool = False, plan: str = "auto", runs: Iterable[int] | None = None) -> DataFrame:
    return knn.curve_knn(_split(q, where_q), idx, k, gamma, runs, where_p, where_pq, plan=plan, exclude_self=exclude_self)


def exact_knn_join(q: DataFrame, idx: CurveIndex, k: int, gamma: int | None = None, where_p: Column | str | None = None, where_q: Column | str | None = None, where_pq: Column | str | None = None, exclude_self: bool = False, plan: str = "auto", certificate: str = "count", radius: str = "per_run") -> DataFrame:
    """where_pq: a condition on both sides, such as equal attributes; it may use any column of q and the index's attributes."""
    return exact.exact_knn(_split(q, where_q), idx, k, gamma, certificate, radius, None, where_p, plan, exclude_self=exclude_self, where_pq=where_pq)


def loop_knn_join(q: DataFrame, idx: CurveIndex, k: int, gamma: int | None = None, most: int = 1000) -> DataFrame:
    """One search a query row, in a driver loop: kept for comparison, refuses more than ``most`` rows."""
    rows = q.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} queries; use curve_knn_join")
    out = None
    for r in rows:
        one = knn.curve_knn(idx.spark.createDataFrame([r], q.schema), idx, k, gamma, plan="broadcast")
        out = one if out is None else out.unionByName(one)
    return out if out is not None else knn.curve_knn(q, idx, k, gamma, plan="broadcast")


def within_join(q: DataFrame, idx: CurveIndex, theta: int, how: str = "inner", run: int | None = None, where_p: Column | str | None = None, plan: str = "auto", metric: str = "l2") -> DataFrame:
    """All pairs at most ``theta`` apart. One run's key interval holds all partners of a query; the shortest is read.

    how: 'inner' pairs (qid, pid, dist2), 'semi' / 'anti' the query rows with / without a partner, 'count' their number of partners.
    """
    idx = idx.where(where_p) if where_p is not None else idx
    plan = knn.choose_plan(q, idx, plan)
    runs = range(idx.n_runs) if run is None else [run]
    asked = q.select("qid", *idx.spec.queries).withColumn("run", F.explode(F.array(*[F.lit(i) for i in runs]))).withColumn("r", F.lit(int(theta)).cast("long"))
    chosen = exact.best_run(exact.intervals(asked, idx, plan))
    spans = chosen.select("qid", "run", F.col("p_lo").alias("p_from"), F.col("p_hi").alias("p_to")).join(q.select("qid", *idx.spec.queries), "qid")
    measure = metrics.MEASURES[metric]([F.col(x) for x in idx.spec.queries], [F.col(y) for y in idx.spec.coords])
    bound = theta * theta if metric == "l2" else theta
    pairs = rank.scan(spans, idx, plan).withColumn("dist2", measure).where(F.col("dist2") <= bound).select("qid", "pid", "dist2")
    if how == "inner":
        return pairs
    if how == "count":
        return q.select("qid").join(pairs.groupBy("qid").agg(F.count("*").alias("n")), "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))
    return q.join(pairs.select("qid").distinct(), "qid", f"left_{how}")


def within_range(point: Sequence[int], idx: CurveIndex, theta: int, where: Column | str | None = None) -> DataFrame:
    """All rows at most ``theta`` from one point: (pid, dist2)."""
    return within_join(knn.queries(idx.spark, [point], idx.spec), idx, theta, where_p=where, plan="broadcast").select("pid", "dist2")
