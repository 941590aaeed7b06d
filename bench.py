"""Runs the headline queries and prints one JSON line; BENCH_SF_DIR and BENCH_CPUS choose data and cores.

``python bench.py W5 W13`` runs experiment workloads instead and prints their summaries.
"""

from __future__ import annotations

import json
import os
import sys
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 8))


def session():
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline(spark):
    """name -> thunk. All indexes, the baselines' too, are built first under names of their own; every method then reads files."""
    from curveknn.operators import baseline, exact, join, knn
    from curveknn.operators.index import settle
    from curveknn.plans.queries import index
    from curveknn.sources import fixtures as fx

    o, e = fx.ORDERS, fx.EVENTS
    q = fx.frame(spark, fx.uniform_queries(o, 100), 2)
    qe = fx.frame(spark, fx.uniform_queries(e, 100), 2)
    pts = settle(o.load(spark, SF_DIR).repartition(int(CPUS)), "points")  # one row group on disk: dealt out, so that scans use all cores
    made = {}

    def build(name, make):
        def run():
            made[name] = make()
            return spark.range(1)

        return run

    yield "build_orders", build("o", lambda: index(spark, SF_DIR, o, 2))
    yield "build_events", build("e", lambda: index(spark, SF_DIR, e, 4))
    yield "build_rings", build("rings", lambda: baseline.build_rings(pts, o.spec, baseline.kmeans_pivots(pts, o.spec)))
    yield "build_lists", build("lists", lambda: baseline.build_projections(pts, o.spec))
    yield "warm_up", lambda: knn.curve_knn(q, made["o"], 10)
    yield "warm_up", lambda: exact.exact_knn(qe, made["e"], 10)
    yield "curve_knn_100q", lambda: knn.curve_knn(q, made["o"], 10)
    yield "curve_knn_100q_events", lambda: knn.curve_knn(qe, made["e"], 10)
    yield "exact_knn_100q", lambda: exact.exact_knn(q, made["o"], 10)
    yield "exact_knn_100q_events", lambda: exact.exact_knn(qe, made["e"], 10)
    yield "curve_knn_1q", lambda: knn.curve_knn([(25_000_000, 24_000_000)], made["o"], 10)
    yield "exact_knn_1q", lambda: exact.exact_knn([(25_000_000, 24_000_000)], made["o"], 10)
    yield "curve_knn_where_100q", lambda: knn.curve_knn(q, made["o"], 10, where="o_orderpriority = '1-URGENT'")
    yield "exact_knn_join_1pct", lambda: join.exact_knn_join(pts.where("pid % 100 = 0").selectExpr("pid AS qid", "y1 AS x1", "y2 AS x2"), made["o"], 10)
    yield "curve_self_join_all", lambda: join.curve_knn_join(pts.selectExpr("pid AS qid", "y1 AS x1", "y2 AS x2"), made["o"], 10, exclude_self=True)
    yield "within_join", lambda: join.within_join(qe, made["e"], 20_000)
    yield "scan_knn_join_100q", lambda: baseline.scan_knn_join(q, pts, o.spec, 10)
    yield "rankagg_100q", lambda: baseline.rankagg_knn(q, made["lists"], 10)
    yield "ring_100q", lambda: baseline.ring_knn(q, made["rings"], 10)


def main(names: list[str]) -> None:
    spark = session()
    if names:
        from curveknn.plans.workloads import SCHEMA, WORKLOADS, summary

        for n in names:
            out = WORKLOADS[n](spark, SF_DIR)
            (summary(out) if len(out.columns) == len(SCHEMA.split(", ")) else out).show(500, truncate=False)
        return
    took = {}
    for name, make in headline(spark):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    took.pop("warm_up", None)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(SF_DIR.rstrip("/"))}))


if __name__ == "__main__":
    main(sys.argv[1:])
