"""Search under a predicate by three plans with equal answers, chosen by how many rows qualify."""

from __future__ import annotations

import warnings
from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.grid import PointSpec
from . import baseline, exact, knn
from .index import CurveIndex, settle

#: Qualifying rows up to which a filtered scan is cheaper than ranking them.
FEW = 20_000


def filtered_scan(q: DataFrame | Iterable[Sequence[int]], points: DataFrame, spec: PointSpec, k: int, where: Column | str) -> DataFrame:
    """The scan of `filtered_knn` on a point table that no index was built on."""
    return baseline.scan_knn_join(knn.queries(points.sparkSession, q, spec), points, spec, k, where_p=where)


def filtered_knn(q: DataFrame | Iterable[Sequence[int]], idx: CurveIndex, k: int, where: Column | str, strategy: str = "auto", max_rounds: int = 6) -> DataFrame:
    """(qid, pid, dist2, dist, rank) of the k nearest qualifying rows, exact.

    scan: filter, then compare all that is left.  widen: search the index as it is, reading on until enough rows qualify; writes no index.
    rank: number the qualifying rows within buckets and write them, then search as usual, which pays where many searches share a predicate.
    overscan: exact search among all rows with k growing until k qualify, for predicates that most rows meet; what is still open
    after ``max_rounds`` goes to 'widen'.  auto: a bounded count chooses between scan and widen.
    """
    q = knn.queries(idx.spark, q, idx.spec)
    if strategy == "auto":
        strategy = "scan" if idx.base().where(where).select(F.lit(1)).limit(FEW + 1).count() <= FEW else "widen"
    if strategy == "scan":
        return filtered_scan(q, idx.base(), idx.spec, k, where)
    if strategy == "rank":
        return exact.exact_knn(q, idx.subset(where), k).drop("certified")
    if strategy == "widen":
        return exact.exact_knn(q, idx, k, where=where).drop("certified")
    open_, out, want = q, None, 2 * k
    total = idx.directory.where("run = 0").agg(F.sum("n")).first()[0] or 0
    qualifying = idx.base().where(where).select("pid")
    for _ in range(max_rounds):
        near = exact.exact_knn(open_, idx, want).join(qualifying, "pid", "left_semi").drop("rank", "certified", "dist")
        best = settle(knn.answer(near, k))
        full = best.groupBy("qid").agg(F.count("*").alias("n")).where((F.col("n") >= k) | F.lit(want >= total)).select("qid")
        done = best.join(full, "qid", "left_semi")
        out = done if out is None else out.unionByName(done)
        open_ = settle(open_.join(full, "qid", "left_anti"))
        if want >= total or open_.isEmpty():
            return out
        want *= 4
    return out.unionByName(exact.exact_knn(open_, idx, k, where=where).drop("certified"))


def post_filter_knn(q: DataFrame | Iterable[Sequence[int]], idx: CurveIndex, k: int, where: Column | str) -> DataFrame:
    """The other meaning: the k nearest of all rows, those that qualify shown; may give fewer than k."""
    warnings.warn("post-filtering may return fewer than k rows", stacklevel=2)
    return exact.exact_knn(q, idx, k).drop("certified").join(idx.base().where(where).select("pid"), "pid", "left_semi").select("qid", "pid", "dist2", "dist", "rank")
