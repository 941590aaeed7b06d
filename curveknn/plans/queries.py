"""The registered queries of the engine: every block, method, variant, baseline and measure on the given tables."""

from __future__ import annotations

import uuid
from dataclasses import replace
from functools import partial
from math import floor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import grid, shifts, zorder
from ..operators import baseline, exact, join, knn, measure, theory, topk, update
from ..operators import filtered as filters
from ..operators.index import CurveIndex, settle, shared_folder
from ..sources import fixtures as fx
from ..streaming.stream import IndexHolder, apply_updates
from . import sql
from .duck import OWN

K, GAMMA = 10, 20
_HELD: dict[tuple, CurveIndex] = {}


def asked(ps: fx.PointSet, m: int = 20, edges: bool = True) -> list[tuple[int, ...]]:
    return fx.uniform_queries(ps, m) + (fx.edge_queries(ps) if edges else [])


ASKED = {ps.name: asked(ps) for ps in (fx.ORDERS, fx.EVENTS, fx.LINEITEM, fx.PART, fx.CUSTOMER, fx.DOCS, fx.embeddings(2), fx.embeddings(4), fx.embeddings(10))}


def points(spark: SparkSession, d: str, ps: fx.PointSet) -> DataFrame:
    return ps.load(spark, d)


def index(spark: SparkSession, d: str, ps: fx.PointSet, alpha: int | None = None, vectors=None, curve: str = "z") -> CurveIndex:
    """Built once for each session and set; the runs are files, so later queries only read."""
    at = (spark.sparkContext.applicationId, d, ps.name, alpha, tuple(vectors or ()), curve)
    if at not in _HELD:
        _HELD[at] = CurveIndex.build(points(spark, d, ps), ps.spec, alpha, vectors=vectors, curve=curve)
    return _HELD[at]


def plain_index(spark: SparkSession, d: str, ps: fx.PointSet, alpha: int | None = None) -> CurveIndex:
    """For what reads no attributes: an index without them, unless the session holds one with them."""
    held = (spark.sparkContext.applicationId, d, ps.name, alpha, (), "z") in _HELD
    return index(spark, d, ps if held else replace(ps, name=f"{ps.name} alone", spec=replace(ps.spec, attrs=())), alpha)


def q_of(spark: SparkSession, d: str, ps: fx.PointSet, rows=None) -> DataFrame:
    """Given points, edges, and every row of the set whose id is divisible by 100, numbered above them."""
    own = points(spark, d, ps).where("pid % 100 = 0").select((F.col("pid") + OWN).alias("qid"), *[F.col(y).alias(x) for x, y in zip(ps.spec.queries, ps.spec.coords)])
    return fx.frame(spark, rows or ASKED[ps.name], ps.spec.d).unionByName(own)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    return exact.exact_knn(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS), K)


# -- building blocks ------------------------------------------------------------------------------------------------------
def zorder_example(spark, d):
    """The worked example of three bits an axis, for the top bits of all orders: cell, rows in it, key, and the key taken apart."""
    ps = fx.ORDERS
    top = [F.shiftright(y, ps.spec.bits - 3).alias(c) for y, c in zip(ps.spec.coords, "ab")]
    cells = points(spark, d, ps).select(*top).groupBy("a", "b").agg(F.count("*").alias("n"))
    coded = cells.withColumn("z", zorder.encode([F.col("a"), F.col("b")], 3))
    back = zorder.decode(F.col("z"), 2, 3)
    return coded.withColumns({"back_a": back[0], "back_b": back[1]})


def zorder_orders(spark, d):
    ps = fx.ORDERS
    return points(spark, d, ps).select("pid", zorder.encode([F.col("y1"), F.col("y2")], 26).alias("z"))


def zorder_wide(spark, d):
    ps = fx.embeddings(10)
    words = zorder.encode_words([F.col(c) for c in ps.spec.coords], 17)
    return points(spark, d, ps).select("pid", *[w.alias(f"w{i}") for i, w in enumerate(words)])


def grid_unit_scale(spark, d):
    ev = spark.read.parquet(f"{d}/events.parquet").select(F.col("event_id").cast("long").alias("pid"), F.col("value").cast("double").alias("y1"), F.col("user_id").cast("double").alias("y2"))
    return grid.unit_scale(ev, ["y1", "y2"], 20)


def shift_apply(spark, d):
    ps = fx.EVENTS
    from ..operators.index import keyed

    return keyed(points(spark, d, ps), ps.spec, shifts.make(2, ps.spec.bits, 2)).select("run", "pid", "z")


def index_positions(spark, d):
    return index(spark, d, fx.ORDERS, 2).positions().select("run", "pid", "z", "pos")


def directory_counts(spark, d):
    return measure.space(index(spark, d, fx.ORDERS, 2)).select("run", "n_rows")


def successor(spark, d):
    w = knn.windows(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, 2), GAMMA)
    return w.select("qid", "run", "s", "a", "b", "total")


def neighbourhood(spark, d):
    return knn.candidates(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, 2), GAMMA).select("qid", "run", "pos", "pid", "dist2")


def candidate_union(spark, d):
    return knn.distinct_candidates(knn.candidates(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, 2), GAMMA))


# -- search ---------------------------------------------------------------------------------------------------------------
def curve(ps: fx.PointSet, spark, d, alpha=None, gamma=GAMMA, runs=None, where=None, plan="auto"):
    return knn.curve_knn(q_of(spark, d, ps), index(spark, d, ps, alpha), K, gamma, runs, where, plan=plan)


def single_point_sql(spark, d):
    idx = index(spark, d, fx.ORDERS, 2)
    sql.register(idx, "orders_curve")
    return spark.sql(sql.curve_knn_sql(idx, "orders_curve", ASKED["orders2d"][3][1:], K)).select("pid", "dist2", "dist")


def staged(spark, d):
    return knn.staged_knn(ASKED["orders2d"][3][1:], index(spark, d, fx.ORDERS, 2), K).drop("qid", "rank")


def exact_query(ps: fx.PointSet, spark, d, **kw):
    return exact.exact_knn(q_of(spark, d, ps), index(spark, d, ps), K, GAMMA, **kw).drop("certified")


def exact_metric(metric: str, spark, d):
    return exact.exact_knn(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS), K, GAMMA, metric=metric).select("qid", "pid", F.col("dist2").alias("measure"), "rank")


def radius_scan(spark, d):
    ps, q = fx.ORDERS, q_of(spark, d, fx.ORDERS)
    near = knn.curve_knn(q, index(spark, d, ps), K)
    radii = near.where(F.col("rank") == K).select("qid", F.ceil("dist").cast("long").alias("r"))
    return exact.radius_scan_knn(q, points(spark, d, ps), ps.spec, radii, K)


def _flags(spark, d, ps=fx.EVENTS):
    idx = index(spark, d, ps, 2)
    return exact.certificates(settle(knn.candidates(q_of(spark, d, ps), idx, GAMMA), "candidates"), idx, K), idx


def interval_sizes(spark, d):
    return _flags(spark, d)[0].select("qid", "run", "r", "p_lo", "p_hi", "l")


def certificate_flags(spark, d):
    return _flags(spark, d)[0].select("qid", "run", "by_count", "by_interval")


def best_run(spark, d):
    return exact.best_run(_flags(spark, d)[0])


# -- joins ----------------------------------------------------------------------------------------------------------------
def _order_queries(spark, d) -> DataFrame:
    return points(spark, d, fx.ORDERS).where("pid % 100 = 0").select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), F.col("y2").alias("x2"), "o_orderstatus")


def _event_queries(spark, d) -> DataFrame:
    return points(spark, d, fx.EVENTS).where("pid % 100 = 0").select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), F.col("y2").alias("x2"))


def knn_join(spark, d):
    return join.curve_knn_join(_order_queries(spark, d).drop("o_orderstatus"), index(spark, d, fx.ORDERS, 2), K, GAMMA)


def knn_join_shuffle(spark, d):
    return join.curve_knn_join(_order_queries(spark, d).drop("o_orderstatus"), index(spark, d, fx.ORDERS, 2), K, GAMMA, plan="shuffle")


def self_join(spark, d):
    every = points(spark, d, fx.EVENTS).select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), F.col("y2").alias("x2"))
    return join.curve_knn_join(every, index(spark, d, fx.EVENTS, 2), K, GAMMA, exclude_self=True)


def exact_join(spark, d):
    return join.exact_knn_join(_order_queries(spark, d).drop("o_orderstatus"), index(spark, d, fx.ORDERS), K).drop("certified")


def exact_join_filtered(spark, d):
    return join.exact_knn_join(_event_queries(spark, d), index(spark, d, fx.EVENTS), K, where_p="event_type = 'click'", exclude_self=True).drop("certified")


def within(how: str, ps: fx.PointSet, theta: int, spark, d):
    q = _event_queries(spark, d) if ps is fx.EVENTS else q_of(spark, d, ps)
    out = join.within_join(q, index(spark, d, ps), theta, how)
    return out.select("qid") if how in ("semi", "anti") else out


# -- predicates -----------------------------------------------------------------------------------------------------------
def where_query(ps: fx.PointSet, condition: str, spark, d):
    return exact.exact_knn(q_of(spark, d, ps), index(spark, d, ps), K, where=condition).drop("certified")


def filtered(strategy: str, spark, d):
    if strategy == "scan":  # reads the table itself
        return filters.filtered_scan(q_of(spark, d, fx.EVENTS), points(spark, d, fx.EVENTS), fx.EVENTS.spec, K, "event_type = 'click'")
    return filters.filtered_knn(q_of(spark, d, fx.EVENTS), index(spark, d, fx.EVENTS), K, "event_type = 'click'", strategy)


def within_one(spark, d):
    return join.within_range(ASKED["events2d"][3][1:], index(spark, d, fx.EVENTS), 60_000)


def topk_aggregate(spark, d):
    c = knn.distinct_candidates(knn.candidates(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS), GAMMA))
    return topk.by_aggregate(c, K, ["qid"])


def pair_predicate(spark, d):
    sup = points(spark, d, fx.SUPPLIER).select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), "s_nationkey")
    return join.exact_knn_join(sup, index(spark, d, fx.CUSTOMER), 3, where_pq="s_nationkey = c_nationkey").drop("certified")


def exact_join_pair(spark, d):
    q = points(spark, d, fx.EVENTS).where("pid % 100 = 0").select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), F.col("y2").alias("x2"), F.col("event_type").alias("own"))
    return join.exact_knn_join(q, index(spark, d, fx.EVENTS), K, where_pq="own = event_type", exclude_self=True).drop("certified")


def docs_quality(spark, d):
    """A predicate through a join, on the index of all documents."""
    good = spark.read.parquet(f"{d}/labels.parquet").where("quality = 1").select(F.col("doc_id").cast("long").alias("pid"))
    view = index(spark, d, fx.DOCS).where(lambda rows: rows.where("lang = 'en'").join(good, "pid", "left_semi"))
    return exact.exact_knn(q_of(spark, d, fx.DOCS), view, K).drop("certified")


def rollup_report(spark, d):
    """Neighbours by event type and group of users, with sums of both levels."""
    found = exact.exact_knn(q_of(spark, d, fx.EVENTS), index(spark, d, fx.EVENTS), K).select("pid")
    rows = found.join(points(spark, d, fx.EVENTS).select("pid", "event_type", (F.col("user_id") % 3).alias("user_group")), "pid")
    return rows.rollup("event_type", "user_group").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("level"))


# -- updates --------------------------------------------------------------------------------------------------------------
_CUT = 20 * 86_400


def _base_and_rest(spark, d):
    ev = points(spark, d, fx.EVENTS)
    return ev.where(F.col("y2") < _CUT), ev.where(F.col("y2") >= _CUT)


def _after(idx, spark, d):
    return exact.exact_knn(q_of(spark, d, fx.EVENTS), idx, K).drop("certified")


def after_insert(spark, d):
    base, rest = _base_and_rest(spark, d)
    return _after(update.insert(CurveIndex.build(base, fx.EVENTS.spec), rest), spark, d)


def insert_into_empty(spark, d):
    ev = points(spark, d, fx.EVENTS)
    return _after(update.insert(CurveIndex.build(ev.limit(0), fx.EVENTS.spec), ev), spark, d)


def after_delete(spark, d):
    ev = points(spark, d, fx.EVENTS)
    return _after(update.delete(CurveIndex.build(ev, fx.EVENTS.spec), ev.where("pid % 7 = 0").select("pid")), spark, d)


def after_upsert(spark, d):
    base, _ = _base_and_rest(spark, d)
    ev = points(spark, d, fx.EVENTS).where("pid % 5 = 0")
    moved = ev.withColumn("y1", F.col("y1") + 1000)
    return _after(update.compact(update.upsert(CurveIndex.build(base, fx.EVENTS.spec), moved)), spark, d)


def stream_insert(spark, d):
    base, rest = _base_and_rest(spark, d)
    holder = IndexHolder(CurveIndex.build(base, fx.EVENTS.spec))
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    raw.createOrReplaceTempView("events_arriving")
    arriving = spark.sql(fx.EVENTS.spark.replace("{src}", "events_arriving")).where(F.col("y2") >= _CUT)
    done = apply_updates(arriving, holder, f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}")
    done.awaitTermination()
    return _after(holder.index, spark, d)


# -- baselines ------------------------------------------------------------------------------------------------------------
def scan(spark, d):
    return baseline.scan_knn(ASKED["orders2d"][3][1:], points(spark, d, fx.ORDERS), fx.ORDERS.spec, K).drop("qid")


def scan_udf(spark, d):
    return baseline.scan_knn_udf(ASKED["orders2d"][3][1:], points(spark, d, fx.ORDERS), fx.ORDERS.spec, K).drop("qid")


def scan_join(spark, d):
    return baseline.scan_knn_join(q_of(spark, d, fx.ORDERS), points(spark, d, fx.ORDERS), fx.ORDERS.spec, K)


def _rings(spark, d):
    return baseline.build_rings(points(spark, d, fx.ORDERS), fx.ORDERS.spec, baseline.lattice_pivots(fx.ORDERS.spec, fx.ORDERS.extent))


def ring(spark, d):
    return baseline.ring_knn(q_of(spark, d, fx.ORDERS, asked(fx.ORDERS, edges=False)), _rings(spark, d), K).drop("rounds")


def ring_join(spark, d):
    q = q_of(spark, d, fx.ORDERS, asked(fx.ORDERS, edges=False))
    radii = knn.curve_knn(q, index(spark, d, fx.ORDERS), K).where(F.col("rank") == K).select("qid", F.ceil("dist").cast("long").alias("r"))
    return baseline.ring_knn_join(q, _rings(spark, d), K, radii)


def rankagg(stop: str, spark, d):
    return baseline.rankagg_knn(q_of(spark, d, fx.EVENTS, asked(fx.EVENTS, edges=False)), baseline.build_projections(points(spark, d, fx.EVENTS), fx.EVENTS.spec), K, stop)


def hilbert(spark, d):
    return baseline.hilbert_knn(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, vectors=shifts.diagonal(2, 26), curve="hilbert"), K)


def diagonal(spark, d):
    return knn.curve_knn(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, vectors=shifts.diagonal(2, 26)), K, GAMMA)


def lsh(spark, d):
    ps = fx.embeddings(10)
    return baseline.lsh_knn(q_of(spark, d, ps), points(spark, d, ps), ps.spec, K, width=8000.0)


# -- measures -------------------------------------------------------------------------------------------------------------
def _both(spark, d, alpha=2):
    """Approximate answers, written, and true ones: a scan that looks as far as the approximate ones reach."""
    ps = fx.ORDERS
    q, _ = knn.held(q_of(spark, d, ps), "auto")
    got = settle(knn.curve_knn(q, plain_index(spark, d, ps, alpha), K, GAMMA), "answers")
    return got, baseline.bounded_scan_join(q, points(spark, d, ps), ps.spec, got, K)


def ratio(spark, d):
    return measure.ratio(*_both(spark, d), K)


def ratio_summary(spark, d):
    return measure.ratio_summary(measure.ratio(*_both(spark, d), K))


def recall(spark, d):
    return measure.recall(*_both(spark, d))


def false_positives(spark, d):
    flags, idx = _flags(spark, d, fx.ORDERS)
    return measure.false_positives(flags, idx)


def candidate_counts(spark, d):
    return measure.candidate_counts(knn.candidates(q_of(spark, d, fx.ORDERS), index(spark, d, fx.ORDERS, 2), GAMMA))


def certificate_rate(spark, d):
    flags, _ = _flags(spark, d, fx.ORDERS)
    return measure.certificate_rate(flags.select("qid", F.col("by_count").alias("certified")))


#: Bits of the side of the boxes whose enclosing cells are counted.
BOX_BITS = 8


def theory_levels(spark, d):
    """Chance of each level of the smallest cell around a box by both models, beside the share of boxes at the embeddings that have it."""
    rows = [(dim, j, model, floor(theory.level_prob(j, dim, model) * 1e6 + 0.5) / 1e6) for dim in (1, 2, 3, 4) for j in range(1, 9) for model in ("retoss", "nested")]
    ps = fx.embeddings(4)
    lo = [F.col(c) for c in ps.spec.coords]
    hi = [c + (1 << BOX_BITS) - 1 for c in lo]
    seen = F.array(*[F.struct(F.lit(dim).alias("d"), (theory.observed_level(lo[:dim], hi[:dim]) - BOX_BITS).alias("level")) for dim in (1, 2, 3, 4)])
    counts = points(spark, d, ps).select(F.explode(seen).alias("s")).groupBy("s.d", "s.level").agg(F.count("*").alias("n"))
    shares = counts.withColumn("all_", F.sum("n").over(Window.partitionBy("d"))).select("d", "level", (F.floor(F.col("n") / F.col("all_") * 1e6 + 0.5) / 1e6).alias("observed"))  # a few levels a dimension
    model = spark.createDataFrame(rows, "d int, level int, model string, p double")
    return model.join(F.broadcast(shares), ["d", "level"], "left").select("d", "level", "model", "p", F.coalesce("observed", F.lit(0.0)).alias("observed"))


def bench_cube(spark, d):
    q = q_of(spark, d, fx.ORDERS)
    truth = baseline.scan_knn_join(q, points(spark, d, fx.ORDERS), fx.ORDERS.spec, K).persist()
    out = None
    for alpha in (0, 2):
        got = knn.curve_knn(q, index(spark, d, fx.ORDERS, 2), K, GAMMA, range(alpha + 1)).persist()  # the first run has no shift
        for k in (1, K):
            one = measure.ratio(got, truth, k).select(F.lit(alpha).alias("alpha"), F.lit(k).alias("k"), "ratio")
            out = one if out is None else out.unionByName(one)
    return out.cube("alpha", "k").agg(F.count("*").alias("n"), F.round(F.avg("ratio"), 6).alias("mean_ratio"))


QUERIES = {
    "q_zorder_example": zorder_example,
    "q_zorder_orders": zorder_orders,
    "q_zorder_wide": zorder_wide,
    "q_grid_unit_scale": grid_unit_scale,
    "q_shift_apply": shift_apply,
    "q_index_positions": index_positions,
    "q_directory": directory_counts,
    "q_successor": successor,
    "q_neighbourhood": neighbourhood,
    "q_candidates": candidate_union,
    "q_curve_knn_orders": partial(curve, fx.ORDERS),
    "q_curve_knn_events": partial(curve, fx.EVENTS),
    "q_curve_knn_lineitem": partial(curve, fx.LINEITEM),
    "q_curve_knn_part_ties": partial(curve, fx.PART),
    "q_curve_knn_customer": partial(curve, fx.CUSTOMER),
    "q_curve_knn_emb4": partial(curve, fx.embeddings(4)),
    "q_curve_knn_alpha0": partial(curve, fx.ORDERS, alpha=2, runs=(0,)),
    "q_curve_knn_gamma_k": partial(curve, fx.ORDERS, alpha=2, gamma=K, runs=(1,)),
    "q_curve_knn_where": partial(curve, fx.EVENTS, where="event_type = 'click'"),
    "q_curve_knn_shuffle": partial(curve, fx.ORDERS, plan="shuffle"),
    "q_curve_knn_sql": single_point_sql,
    "q_curve_knn_staged": staged,
    "q_exact_knn_orders": partial(exact_query, fx.ORDERS),
    "q_exact_knn_events": partial(exact_query, fx.EVENTS),
    "q_exact_knn_part": partial(exact_query, fx.PART),
    "q_exact_knn_emb2": partial(exact_query, fx.embeddings(2)),
    "q_exact_knn_emb4": partial(exact_query, fx.embeddings(4)),
    "q_exact_certificate_interval": partial(exact_query, fx.ORDERS, certificate="interval"),
    "q_exact_always_repair": partial(exact_query, fx.ORDERS, certificate="none"),
    "q_exact_merged_radius": partial(exact_query, fx.ORDERS, radius="merged"),
    "q_exact_split_ranges": partial(exact_query, fx.ORDERS, certificate="none", split=8),
    "q_exact_shuffle": partial(exact_query, fx.ORDERS, plan="shuffle"),
    "q_exact_l1": partial(exact_metric, "l1"),
    "q_exact_linf": partial(exact_metric, "linf"),
    "q_radius_scan": radius_scan,
    "q_best_run": best_run,
    "q_interval_sizes": interval_sizes,
    "q_certificate_flags": certificate_flags,
    "q_curve_knn_join": knn_join,
    "q_curve_knn_join_shuffle": knn_join_shuffle,
    "q_curve_knn_join_self": self_join,
    "q_exact_knn_join": exact_join,
    "q_exact_knn_join_filtered": exact_join_filtered,
    "q_within_join": partial(within, "inner", fx.EVENTS, 20_000),
    "q_within_count": partial(within, "count", fx.EVENTS, 20_000),
    "q_within_semi": partial(within, "semi", fx.EVENTS, 20_000),
    "q_within_anti": partial(within, "anti", fx.PART, 300),
    "q_knn_where_selective": partial(where_query, fx.EVENTS, "user_id = 7"),
    "q_knn_where_scan": partial(filtered, "scan"),
    "q_knn_where_widen": partial(filtered, "widen"),
    "q_knn_where_rank": partial(filtered, "rank"),
    "q_exact_join_pair": exact_join_pair,
    "q_insert_into_empty": insert_into_empty,
    "q_exact_knn_emb10": partial(exact_query, fx.embeddings(10)),
    "q_rollup_report": rollup_report,
    "q_knn_where_overscan": partial(filtered, "overscan"),
    "q_within_range": within_one,
    "q_topk_aggregate": topk_aggregate,
    "q_knn_where_json": partial(where_query, fx.EVENTS, "get_json_object(props, '$.k') = '3'"),
    "q_knn_where_empty": partial(where_query, fx.ORDERS, "o_orderstatus = 'none'"),
    "q_knn_pair_predicate": pair_predicate,
    "q_knn_docs_quality": docs_quality,
    "q_after_insert": after_insert,
    "q_after_delete": after_delete,
    "q_after_upsert": after_upsert,
    "q_stream_insert_knn": stream_insert,
    "q_scan_knn": scan,
    "q_scan_knn_udf": scan_udf,
    "q_scan_knn_join": scan_join,
    "q_ring_knn": ring,
    "q_ring_knn_join": ring_join,
    "q_rankagg_majority": partial(rankagg, "majority"),
    "q_rankagg_threshold": partial(rankagg, "threshold"),
    "q_hilbert_knn": hilbert,
    "q_diag_shift_knn": diagonal,
    "q_lsh_knn": lsh,
    "q_ratio": ratio,
    "q_ratio_summary": ratio_summary,
    "q_recall": recall,
    "q_false_positives": false_positives,
    "q_candidate_counts": candidate_counts,
    "q_certificate_rate": certificate_rate,
    "q_theory_levels": theory_levels,
    "q_bench_cube": bench_cube,
}
