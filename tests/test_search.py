"""Search, joins and updates on small sets, against brute force."""

import random

import pytest
from pyspark.sql import functions as F

from curveknn.api import Neighbours
from curveknn.functions import shifts
from curveknn.functions.grid import PointSpec
from curveknn.operators import baseline, exact, filtered, join, knn, measure, rank, topk, update
from curveknn.operators.index import CurveIndex
from curveknn.sources import fixtures as fx
from curveknn.sources import gen, io

SPEC = PointSpec(2, 10, ("tag",))


def frame(spark, pts):
    return spark.createDataFrame([(i, *p, i % 3) for i, p in enumerate(pts)], "pid long, y1 long, y2 long, tag int")


def brute(pts, q, k, keep=lambda i: True):
    d = sorted((sum((a - b) ** 2 for a, b in zip(p, q)), i) for i, p in enumerate(pts) if keep(i))
    return [(i, x) for x, i in d[:k]]


def by_query(df):
    out = {}
    for r in df.orderBy("qid", "rank").collect():
        out.setdefault(r.qid, []).append((r.pid, r.dist2))
    return out


@pytest.fixture(scope="module")
def cloud():
    r = random.Random(5)
    return [(r.randrange(1024), r.randrange(1024)) for _ in range(600)] + [(500, 500)] * 12 + [(7, y) for y in range(0, 1000, 20)]


@pytest.fixture(scope="module")
def idx(spark, cloud):
    return CurveIndex.build(frame(spark, cloud), SPEC, alpha=2, buckets=5)


QS = [(0, 0), (1023, 1023), (500, 500), (512, 3), (-50, 2000), (7, 77), (900, 100)]


@pytest.mark.parametrize("kw", [{}, {"certificate": "interval"}, {"certificate": "none"}, {"radius": "merged"}, {"plan": "shuffle"}, {"gamma": 5}, {"split": 6}, {"split": 6, "certificate": "none"}])
def test_exact_equals_brute_force(idx, cloud, kw):
    got = by_query(exact.exact_knn(QS, idx, 5, **kw))
    assert got == {i: brute(cloud, q, 5) for i, q in enumerate(QS)}


def test_certified_answers_are_exact_and_windows_are_bounded(spark, idx, cloud):
    q = knn.queries(spark, QS, SPEC)
    c = knn.candidates(q, idx, 10)
    per = {(r.qid, r.run): r.n for r in c.groupBy("qid", "run").agg(F.count("*").alias("n")).collect()}
    assert set(per.values()) == {21} and len(per) == 3 * len(QS)
    for r in exact.exact_knn(QS, idx, 5).where("certified").select("qid").distinct().collect():
        assert by_query(knn.curve_knn(q, idx, 5, 10))[r.qid] == brute(cloud, QS[r.qid], 5)


def test_approximate_properties(spark, idx, cloud):
    few, many = by_query(knn.curve_knn(QS, idx, 5, 10, runs=[0])), by_query(knn.curve_knn(QS, idx, 5, 10))
    wide = by_query(knn.curve_knn(QS, idx, 5, 20))
    for i, q in enumerate(QS):
        true = brute(cloud, q, 5)[-1][1]
        assert true <= many[i][-1][1] <= few[i][-1][1] and wide[i][-1][1] <= many[i][-1][1]
    with pytest.warns(UserWarning):
        knn.curve_knn(QS, idx, 5, 2)


def test_layout_does_not_change_answers(spark, cloud, idx):
    want = by_query(knn.curve_knn(QS, idx, 5))
    for buckets in (1, 13):
        other = CurveIndex.build(frame(spark, cloud).repartition(3), SPEC, alpha=2, buckets=buckets)
        assert by_query(knn.curve_knn(QS, other, 5)) == want
    assert by_query(knn.curve_knn(QS, idx, 5, plan="shuffle")) == want
    assert [r.pid for r in knn.staged_knn(QS[3], idx, 5).orderBy("rank").collect()] == [p for p, _ in want[3]]


def test_one_point_has_the_same_answers(spark, idx, cloud):
    bare = CurveIndex.build(frame(spark, []), SPEC, alpha=2, buckets=4)
    for q in [*QS, (501, 501)]:
        plain = knn.curve_knn([q], idx, 5, plan="broadcast")
        short = knn.curve_knn([q], idx, 5)
        assert short.schema.simpleString() == plain.schema.simpleString() and by_query(short) == by_query(plain)
        assert by_query(exact.exact_knn([q], idx, 5)) == {0: brute(cloud, q, 5)}
        assert knn.curve_knn([q], bare, 5).count() == 0 == exact.exact_knn([q], bare, 5).count()
    assert by_query(exact.exact_knn([QS[0]], idx, 10**4)) == {0: brute(cloud, QS[0], 10**4)}


@pytest.mark.parametrize("n", [0, 1, 3, 20, 21])
def test_small_sets(spark, n):
    pts = [(i * 37 % 1024, i * 91 % 1024) for i in range(n)]
    small = CurveIndex.build(frame(spark, pts), SPEC, alpha=2, buckets=4)
    assert by_query(exact.exact_knn(QS, small, 10)) == ({i: brute(pts, q, 10) for i, q in enumerate(QS)} if n else {})
    assert by_query(knn.curve_knn(QS, small, 10)).keys() == (set(range(len(QS))) if n else set())


def test_all_points_equal(spark):
    pts = [(9, 9)] * 50
    same = CurveIndex.build(frame(spark, pts), SPEC, alpha=1, buckets=4)
    assert by_query(exact.exact_knn([(9, 9), (0, 0)], same, 3)) == {0: [(0, 0), (1, 0), (2, 0)], 1: [(0, 162), (1, 162), (2, 162)]}
    assert exact.exact_knn([(9, 9)], same, 3, ties="rank").count() == 50


def test_predicates(spark, idx, cloud):
    got = by_query(exact.exact_knn(QS, idx, 4, where="tag = 1"))
    assert got == {i: brute(cloud, q, 4, lambda p: p % 3 == 1) for i, q in enumerate(QS)}
    assert exact.exact_knn(QS, idx, 4, where="tag = 99").count() == 0


@pytest.mark.parametrize("strategy", ["auto", "scan", "widen", "rank", "overscan"])
def test_predicate_strategies_agree(idx, cloud, strategy):
    assert by_query(filtered.filtered_knn(QS, idx, 4, "tag = 1", strategy)) == {i: brute(cloud, q, 4, lambda p: p % 3 == 1) for i, q in enumerate(QS)}


@pytest.mark.parametrize("plan", ["broadcast", "shuffle"])
@pytest.mark.parametrize("condition,keep", [("tag = 1", lambda p, x: p % 3 == 1), ("y1 > 1000", lambda p, x: x[0] > 1000), ("pid in (3, 611)", lambda p, x: p in (3, 611)), ("tag = 9", lambda p, x: False)])
def test_views_read_on_until_enough_rows_qualify(idx, cloud, plan, condition, keep, monkeypatch):
    monkeypatch.setattr(rank, "SHORT", 0)  # joins on buckets as well
    got = by_query(exact.exact_knn(QS, idx, 4, where=condition, plan=plan))
    want = {i: w for i, q in enumerate(QS) if (w := brute(cloud, q, 4, lambda p: keep(p, cloud[p])))}
    assert got == want
    assert by_query(knn.curve_knn(QS, idx, 4, where=condition, plan=plan)) == by_query(knn.curve_knn(QS, idx.subset(condition), 4, plan=plan))


@pytest.mark.parametrize("plan", ["broadcast", "shuffle"])
def test_pair_predicates_through_the_index(spark, idx, cloud, plan):
    q = spark.createDataFrame([(i, *x, i % 4) for i, x in enumerate(QS)], "qid long, x1 long, x2 long, own int")
    got = by_query(join.exact_knn_join(q, idx, 4, where_pq="own = tag", plan=plan))
    assert got == {i: brute(cloud, x, 4, lambda p, i=i: p % 3 == i % 4) for i, x in enumerate(QS) if i % 4 < 3}
    near = by_query(join.curve_knn_join(q, idx, 4, where_pq="own = tag", plan=plan))
    assert near.keys() == got.keys() and all(len(v) == 4 for v in near.values())
    assert by_query(Neighbours(idx).join(q, 4, where_pq="own = tag")) == got


def test_predicates_write_no_index(spark, idx, tmp_path):
    from pathlib import Path

    before = {str(p): p.stat().st_size for p in Path(idx.path).rglob("*") if p.is_file()}
    steps = Path(idx.path).parent / f"steps-{spark.sparkContext.applicationId}"
    had = {p for p in steps.rglob("*.parquet")} if steps.exists() else set()
    assert exact.exact_knn(QS[:2], idx, 3, where="tag = 1").count() == 6
    assert {str(p): p.stat().st_size for p in Path(idx.path).rglob("*") if p.is_file()} == before
    assert not [p for p in {p for p in steps.rglob("*.parquet")} - had if p.parent.name.split("-")[0] in ("filtered", "keys", "fences", "directory")]


def test_repair_of_a_whole_table_makes_few_rows(spark, idx, cloud):
    q = knn.queries(spark, QS, SPEC)
    spans = q.crossJoin(spark.range(3).select(F.col("id").cast("int").alias("run"))).withColumns({"p_from": F.lit(0).cast("long"), "p_to": F.lit(len(cloud)).cast("long")})
    assert rank.scan(spans, idx).count() == 3 * len(QS) * len(cloud) == rank.scan(spans, idx, "shuffle").count()
    n, buckets = idx.size()
    assert n == len(cloud) and rank.pieces(10**9, 1, idx) < 10**9 * buckets // n + 1000


def test_queries_in_blocks(spark, idx, cloud, monkeypatch):
    monkeypatch.setattr(rank, "MAX_BROADCAST", 3)
    q = knn.queries(spark, QS, SPEC)
    want = {i: brute(cloud, x, 5) for i, x in enumerate(QS)}
    assert len(rank.query_blocks(q)) > 1
    assert by_query(baseline.scan_knn_join(q, frame(spark, cloud), SPEC, 5)) == want == by_query(exact.exact_knn(QS, idx, 5))
    assert by_query(exact.exact_knn(QS, idx, 4, where="tag = 1")) == {i: brute(cloud, x, 4, lambda p: p % 3 == 1) for i, x in enumerate(QS)}


def test_other_surfaces(spark, idx, cloud, tmp_path):
    with pytest.warns(UserWarning):
        assert filtered.post_filter_knn(QS, idx, 4, "tag = 1").count() <= 4 * len(QS)
    assert {r.pid for r in join.within_range((500, 500), idx, 30).collect()} == {p for p, x in enumerate(cloud) if (x[0] - 500) ** 2 + (x[1] - 500) ** 2 <= 900}
    q = knn.queries(spark, QS, SPEC)
    c = knn.distinct_candidates(knn.candidates(q, idx, 10))
    assert by_query(topk.by_aggregate(c.repartition(3), 5, ["qid"])) == by_query(knn.curve_knn(q, idx, 5, 10))
    q.write.option("header", True).csv(str(tmp_path / "q"))
    assert io.read_queries(spark, str(tmp_path / "q"), SPEC, "csv").exceptAll(q).count() == 0
    io.write_result(knn.curve_knn(q, idx, 3), str(tmp_path / "r"), by=["rank"])
    assert spark.read.parquet(str(tmp_path / "r")).count() == 3 * len(QS)
    frame(spark, cloud).createOrReplaceTempView("cloud")
    assert io.points_from_view(spark, "cloud", "pid", [F.col("y1"), F.col("y2")], ("tag",)).count() == len(cloud)


def test_joins(spark, idx, cloud):
    q = frame(spark, cloud).where("pid % 40 = 0").selectExpr("pid AS qid", "y1 AS x1", "y2 AS x2")
    ids = [i for i in range(len(cloud)) if i % 40 == 0]
    assert by_query(join.exact_knn_join(q, idx, 3, exclude_self=True)) == {i: brute(cloud, cloud[i], 3, lambda p, i=i: p != i) for i in ids}
    assert by_query(join.loop_knn_join(q.limit(3), idx, 3)) == {k: v for k, v in by_query(join.curve_knn_join(q, idx, 3)).items() if k in [r.qid for r in q.limit(3).collect()]}
    pairs = {(r.qid, r.pid) for r in join.within_join(q, idx, 40).collect()}
    assert pairs == {(i, p) for i in ids for p, x in enumerate(cloud) if sum((a - b) ** 2 for a, b in zip(cloud[i], x)) <= 1600}
    assert pairs == {(r.qid, r.pid) for r in join.within_join(q, idx, 40, run=1, plan="shuffle").collect()}
    assert {r.qid: r.n for r in join.within_join(q, idx, 40, how="count").collect()} == {i: sum(1 for a, _ in pairs if a == i) for i in ids}
    assert join.within_join(q, idx, 40, how="anti").count() == 0


@pytest.mark.parametrize("name,far", [("l1", lambda a, b: abs(a[0] - b[0]) + abs(a[1] - b[1])), ("linf", lambda a, b: max(abs(a[0] - b[0]), abs(a[1] - b[1])))])
def test_other_metrics(idx, cloud, name, far):
    got = by_query(exact.exact_knn(QS, idx, 5, metric=name))
    for i, q in enumerate(QS):
        assert got[i] == [(p, d) for d, p in sorted((far(x, q), p) for p, x in enumerate(cloud))[:5]]


def test_updates(spark, cloud):
    pts = frame(spark, cloud)
    base = CurveIndex.build(pts.where("pid < 400"), SPEC, alpha=2, buckets=5)
    grown = update.insert(base, pts.where("pid >= 400"))
    want = {i: brute(cloud, q, 5) for i, q in enumerate(QS)}
    assert by_query(exact.exact_knn(QS, grown, 5)) == want
    assert grown.positions().groupBy("run").agg(F.countDistinct("pos").alias("n"), F.max("pos").alias("m")).where(f"n <> {len(cloud)} or m <> {len(cloud) - 1}").count() == 0
    back = update.delete(grown, pts.where("pid >= 400").select("pid"))
    assert by_query(exact.exact_knn(QS, back, 5)) == by_query(exact.exact_knn(QS, base, 5)) == {i: brute(cloud, q, 5, lambda p: p < 400) for i, q in enumerate(QS)}
    moved = [(x + 5, y) if i % 50 == 0 else (x, y) for i, (x, y) in enumerate(cloud)]
    changed = update.upsert(grown, frame(spark, moved).where("pid % 50 = 0"))
    assert by_query(exact.exact_knn(QS, changed, 5)) == {i: brute(moved, q, 5) for i, q in enumerate(QS)}
    assert by_query(exact.exact_knn(QS, update.compact(changed), 5)) == {i: brute(moved, q, 5) for i, q in enumerate(QS)}
    assert not update.needs_compaction(base)


def test_updates_of_empty_indexes(spark, cloud):
    pts = frame(spark, cloud)
    bare = CurveIndex.build(pts.limit(0), SPEC, alpha=2, buckets=3)
    want = {i: brute(cloud, q, 5) for i, q in enumerate(QS)}
    assert by_query(exact.exact_knn(QS, update.insert(bare, pts), 5)) == want == by_query(exact.exact_knn(QS, update.upsert(bare, pts), 5))
    gone = update.delete(CurveIndex.build(pts, SPEC, alpha=2, buckets=3), pts.select("pid"))
    assert gone.base().count() == 0 and exact.exact_knn(QS, gone, 5).count() == 0
    assert by_query(exact.exact_knn(QS, update.insert(gone, pts), 5)) == want
    assert update.delete(bare, pts.select("pid")).base().count() == 0


def test_baselines(spark, idx, cloud):
    pts, q = frame(spark, cloud), knn.queries(spark, QS, SPEC)
    want = {i: brute(cloud, x, 5) for i, x in enumerate(QS)}
    assert by_query(baseline.scan_knn_join(q, pts, SPEC, 5)) == want
    assert by_query(baseline.scan_knn(QS[3], pts, SPEC, 5))[0] == want[3] == by_query(baseline.scan_knn_udf(QS[3], pts, SPEC, 5))[0]
    rings = baseline.build_rings(pts, SPEC, baseline.kmeans_pivots(pts, SPEC, 8))
    assert by_query(baseline.ring_knn(q, rings, 5)) == want
    proj = baseline.build_projections(pts, SPEC)
    assert by_query(baseline.rankagg_knn(q, proj, 5, stop="threshold")) == want
    some = by_query(baseline.rankagg_knn(q, proj, 5))
    assert all(len(some[i]) == 5 and some[i][-1][1] >= 0 for i in want)
    hil = by_query(baseline.hilbert_knn(q, baseline.build_hilbert(pts, SPEC, buckets=4), 5))
    assert all(max(d for _, d in hil[i]) >= want[i][-1][1] for i in want)
    assert by_query(exact.radius_scan_knn(q, pts, SPEC, q.select("qid", F.lit(4000).alias("r")), 5)) == want


def test_measures(spark, idx, cloud):
    q = knn.queries(spark, QS, SPEC)
    got, truth = knn.curve_knn(q, idx, 5), baseline.scan_knn_join(q, frame(spark, cloud), SPEC, 5)
    ratios = measure.ratio(got, truth, 5)
    assert ratios.where("ratio < 1").count() == 0 and measure.ratio(truth, truth, 5).where("ratio <> 1").count() == 0
    assert measure.within_factor(ratios, 1e9).where("not within").count() == 0
    s = measure.ratio_summary(ratios).first()
    assert 1 <= s.mean <= s.worst
    assert measure.recall(truth, truth).where("recall <> 1").count() == 0
    assert measure.space(idx).where(f"n_rows <> {len(cloud)}").count() == 0 and measure.stored_bytes(idx) > 0
    flags = exact.certificates(knn.candidates(q, idx, 10).persist(), idx, 5)
    fp = measure.false_positives(flags, idx).collect()
    assert all(r.in_box >= 5 and r.l == r.in_box + r.false_positives for r in fp)
    # what the key interval test accepts, the count test accepts too
    assert flags.where("by_interval and not by_count").count() == 0
    spans = flags.select("qid", "run", F.col("p_lo").alias("p_from"), F.col("p_hi").alias("p_to"))
    assert measure.touched(spans, idx).count() == len(QS)
    assert measure.doubling_constant(frame(spark, cloud), SPEC, q, 200) >= 1


def test_wide_keys_and_generators(spark):
    spec = gen.spec(5)
    pts = gen.clustered(spark, 400, 5)
    rows = [tuple(r)[1:6] for r in pts.orderBy("pid").collect()]
    idx5 = CurveIndex.build(pts, spec, alpha=2, buckets=4)
    qs = [tuple(x[1:]) for x in gen.uniform_queries(4, 5)]
    assert by_query(exact.exact_knn(qs, idx5, 5)) == {i: brute(rows, q, 5) for i, q in enumerate(qs)}
    assert gen.uniform(spark, 100, 3).exceptAll(gen.uniform(spark, 100, 3).repartition(7)).count() == 0


def test_plans(spark, idx):
    q = knn.queries(spark, QS, SPEC)
    plan = knn.curve_knn(q, idx, 5, plan="broadcast")._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "dynamicpruning" in plan.lower() and "WindowGroupLimit" in plan
    merged = rank.ranks(knn.with_runs(q, idx).withColumn("closed", F.lit(False)), idx, "shuffle")._jdf.queryExecution().toString()
    assert "CartesianProduct" not in merged and "BroadcastNestedLoopJoin" not in merged


def test_surface(spark, cloud):
    n = Neighbours.build(frame(spark, cloud), SPEC, alpha=1)
    assert [r.pid for r in n.knn((500, 500), 3).orderBy("rank").collect()] == [p for p, _ in brute(cloud, (500, 500), 3)]
    assert n.knn((500, 500), 3, exact_=False, where="tag = 0").count() == 3
    again = Neighbours.load(spark, n.index.path, SPEC, n.index.vectors)
    assert again.stats().count() == 2
    assert n.within(knn.queries(spark, [(500, 500)], SPEC), 1).count() == 12
    assert fx.uniform_queries(fx.ORDERS, 3) == fx.uniform_queries(fx.ORDERS, 3) and len(shifts.make(2, 5, 0)) == 1
