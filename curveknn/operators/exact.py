"""Exact nearest neighbours: approximate first, then certify, or repair within the cheapest run's key interval."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import box as boxes
from ..functions import metric as metrics
from ..functions import ranges
from . import cells, point, rank, topk
from .index import CurveIndex, settle
from .knn import answer, candidates, distinct_candidates, held, queries, single, widened


def per_run(c: DataFrame, idx: CurveIndex, k: int, metric: str = "l2") -> DataFrame:
    """Candidates -> a row for each query and run: radius r of the run's own k nearest (null if it holds fewer), its window and end keys."""
    place = F.row_number().over(Window.partitionBy("qid", "run").orderBy("dist2", "pid"))
    own = c.withColumn("_r", place)
    got = own.groupBy("qid", "run").agg(
        F.max(F.when(F.col("_r") <= k, F.col("dist2"))).alias("far"), F.max("_r").alias("n"), F.first("a").alias("a"), F.first("b").alias("b"), F.min("z").alias("z_a"), F.max("z").alias("z_b"), *[F.first(x).alias(x) for x in idx.spec.queries]
    )
    return got.withColumn("r", F.when(F.col("n") >= k, metrics.radius_of(F.col("far"), metric))).drop("far", "n")


def intervals(asked: DataFrame, idx: CurveIndex, plan: str = "broadcast") -> DataFrame:
    """asked(qid, x.., run, r, ...) -> box corners, their keys, positions [p_lo, p_hi) of all rows whose keys lie between, and l = their number."""
    lo, hi = boxes.corners(idx.spec, idx.shift_of_run(), F.col("r"))
    d = range(1, idx.spec.d + 1)
    z_lo, z_hi = boxes.key_range(idx.spec, [F.col(f"lo{j}") for j in d], [F.col(f"hi{j}") for j in d])
    cornered = asked.withColumns({**{f"lo{j}": lo[j - 1] for j in d}, **{f"hi{j}": hi[j - 1] for j in d}})
    boxed = cornered.withColumns({"z_lo": z_lo, "z_hi": z_hi})
    ends = F.explode(F.array(F.struct(F.lit(False).alias("closed"), F.col("z_lo").alias("key")), F.struct(F.lit(True).alias("closed"), F.col("z_hi").alias("key"))))
    probes = boxed.withColumn("e", ends).select(*boxed.columns, "e.closed", "e.key")
    ranked = rank.ranks(probes, idx, plan).drop("key")
    out = ranked.groupBy(*boxed.columns, "total").agg(F.max(F.when(~F.col("closed"), F.col("rank"))).alias("p_lo"), F.max(F.when(F.col("closed"), F.col("rank"))).alias("p_hi"))
    return out.withColumn("l", F.col("p_hi") - F.col("p_lo"))


def certificates(c: DataFrame, idx: CurveIndex, k: int, radius: str = "per_run", plan: str = "broadcast", metric: str = "l2") -> DataFrame:
    """A row for each query and run: box, interval, window and whether the window certifies the answer (by count and by keys).

    count: every position of the interval was scanned. interval: the window's end keys enclose the corner keys, strictly
    unless the window ends where the run does, since rows of equal key may lie just outside.
    """
    asked = per_run(c, idx, k, metric)
    if radius == "merged":
        best = topk.per_group(distinct_candidates(c), k, ["qid"]).groupBy("qid").agg(F.max("dist2").alias("far"), F.count("*").alias("n"))
        merged = best.select("qid", F.when(F.col("n") >= k, metrics.radius_of(F.col("far"), metric)).alias("r"))
        asked = asked.drop("r").join(merged, "qid")
    out = intervals(asked, idx, plan)
    by_count = (F.col("a") <= F.col("p_lo")) & (F.col("p_hi") - 1 <= F.col("b"))
    by_keys = ((F.col("a") == 0) | (F.col("z_a") < F.col("z_lo"))) & ((F.col("b") == F.col("total") - 1) | (F.col("z_b") > F.col("z_hi")))
    return out.withColumn("by_count", by_count).withColumn("by_interval", by_keys)


def best_run(certified: DataFrame) -> DataFrame:
    """The run with the shortest interval for each query; ties to the lower run."""
    return certified.groupBy("qid").agg(F.min_by(F.struct("run", "l", "p_lo", "p_hi"), F.struct("l", "run")).alias("m")).select("qid", "m.*")


def exact_knn(
    q: DataFrame | Iterable[Sequence[int]], idx: CurveIndex, k: int, gamma: int | None = None, certificate: str = "count", radius: str = "per_run", runs: Iterable[int] | None = None, where: Column | str | None = None,
    plan: str = "auto", metric: str = "l2", exclude_self: bool = False, ties: str = "row_number", split: int = 0, where_pq: Column | str | None = None,
) -> DataFrame:
    """(qid, pid, dist2, dist, rank, certified). certificate: 'count', 'interval' or 'none' (always repair).

    ``where`` holds for the points, ``where_pq`` may use both sides; either is part of the scans of neighbourhoods and intervals.
    split: read the box in up to so many key ranges instead of one interval (keys of one word only).
    Few queries are held locally with their verdicts, so one step is written: the candidates, which are read twice.
    """
    gamma = 2 * k if gamma is None else gamma
    idx = idx.where(where) if where is not None else idx
    one = single(q, plan, ties, exclude_self, metric, where_pq) if (certificate, radius, runs, split) == ("count", "per_run", None, 0) else None
    if one and point.table(idx) is not None:
        return point.exact_knn(one, idx, k, gamma)
    want = k + int(exclude_self)
    q, plan = held(queries(idx.spark, q, idx.spec), plan, rank.MAX_BROADCAST // max(1, idx.n_runs))
    if idx.whole is not None or where_pq is not None:
        c = widened(q, idx, max(gamma, want), runs, plan, metric, where_pq)  # from written rows
    else:
        c = settle(candidates(q, idx, max(gamma, want), runs, plan, metric), "candidates")  # queries x runs x window rows at most
    flags = certificates(c, idx, want, radius, plan, metric)
    passed = {"count": F.col("by_count"), "interval": F.col("by_interval"), "none": F.lit(False)}[certificate]
    verdict = flags.groupBy("qid").agg(F.max(passed).alias("certified"), F.min_by(F.struct("run", "p_lo", "p_hi", "r", *idx.spec.queries), F.struct("l", "run")).alias("m"))
    verdict, plan = held(verdict, plan)  # a row for each query
    size = verdict.agg(F.count_if("certified").alias("kept"), F.count_if(~F.col("certified")).alias("open"), F.sum(F.when(~F.col("certified"), F.col("m.p_hi") - F.col("m.p_lo"))).alias("rows"), F.max(F.when(~F.col("certified"), F.col("m.p_hi") - F.col("m.p_lo"))).alias("most")).first()
    parts = []
    if size.kept or not size.open:
        kept = c.join(rank.small(verdict.where("certified").select("qid"), plan), "qid", "left_semi") if size.open else c
        parts.append(distinct_candidates(kept).withColumn("certified", F.lit(True)))
    if size.open:
        spans = verdict.where("not certified").select("qid", "m.run", F.col("m.p_lo").alias("p_from"), F.col("m.p_hi").alias("p_to"), "m.r", *[f"m.{x}" for x in idx.spec.queries])
        # what the intervals' pieces come to decides, not the number of queries: an interval can be most of the table
        how = plan if rank.pieces(size.rows, size.open, idx) <= rank.MAX_BROADCAST else "shuffle"
        if split > 1:
            spans = split_spans(spans, idx, split, plan)
        if where_pq is not None:
            spans = spans.join(q.drop(*idx.spec.queries), "qid")
        repaired = rank.scan(spans, idx, how, size.most)
        repaired = repaired if where_pq is None else repaired.where(where_pq)
        measured = repaired.withColumn("dist2", metrics.MEASURES[metric]([F.col(x) for x in idx.spec.queries], [F.col(y) for y in idx.spec.coords]))
        parts.append(measured.select("qid", "pid", "dist2").withColumn("certified", F.lit(False)))
    either = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
    if exclude_self:
        either = either.where("pid <> qid")
    out = topk.per_group(either, k, ["qid"], ties)
    return out.select("qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank", "certified")


def split_spans(spans: DataFrame, idx: CurveIndex, most: int, plan: str) -> DataFrame:
    """spans(qid, x.., run, r) -> the position intervals of the box's key ranges."""
    lo, hi = boxes.corners(idx.spec, idx.shift_of_run(), F.col("r"))
    parts = spans.withColumn("z", F.explode(ranges.split_column(lo, hi, idx.spec.key_bits, most))).select("qid", *idx.spec.queries, "run", "r", "z.z_lo", "z.z_hi")
    ends = F.explode(F.array(F.struct(F.lit(False).alias("closed"), F.col("z_lo").alias("key")), F.struct(F.lit(True).alias("closed"), F.col("z_hi").alias("key"))))
    ranked = rank.ranks(parts.withColumn("e", ends).select(*parts.columns, "e.closed", "e.key"), idx, plan)
    return ranked.groupBy(*parts.columns).agg(F.max(F.when(~F.col("closed"), F.col("rank"))).alias("p_from"), F.max(F.when(F.col("closed"), F.col("rank"))).alias("p_to")).drop("z_lo", "z_hi")


def radius_scan_knn(q: DataFrame, points: DataFrame, spec, radii: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The straightforward repair: scan all points, keep those within each query's radius, cut to k. radii(qid, r).

    A row meets only the queries whose box reaches its cell (see `cells`).
    """
    asked = settle(q.select("qid", *spec.queries).join(radii, "qid").where("r is not null"), "asked")
    parts = [answer(cells.pairs_within(part, points, spec, metric), k) for part in rank.query_blocks(asked, cells.MOST)]
    return reduce(DataFrame.unionByName, parts)
