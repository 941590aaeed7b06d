"""Scans over cells: the same rows as brute force, without a nested loop."""

import random

import pytest
from conftest import same_rows
from pyspark.sql import functions as F

from curveknn.functions.grid import PointSpec
from curveknn.operators import baseline, cells, exact, filtered, knn, rank
from curveknn.operators.index import CurveIndex, summarize
from curveknn.plans import queries
from curveknn.plans.oracles import ORACLES

SPEC = PointSpec(2, 10, ("tag",))


def cloud():
    r = random.Random(11)
    return [(r.randrange(1024), r.randrange(1024)) for _ in range(300)] + [(500, 500)] * 15 + [(7 + r.randrange(3), r.randrange(900, 910)) for _ in range(200)]


def frame(spark, pts, d=2):
    return spark.createDataFrame([(i, *p, i % 3) for i, p in enumerate(pts)], "pid long, " + ", ".join(f"y{j} long" for j in range(1, d + 1)) + ", tag int")


def asked(spark, qs, d=2):
    return spark.createDataFrame([(i, *q) for i, q in enumerate(qs)], "qid long, " + ", ".join(f"x{j} long" for j in range(1, d + 1)))


QS = [(0, 0), (500, 500), (8, 905), (512, 3), (-5000, 2000), (7, 77), (9_000_000, 100)]
FAR = {"l2": lambda p, q: sum((a - b) ** 2 for a, b in zip(p, q)), "l1": lambda p, q: sum(abs(a - b) for a, b in zip(p, q)), "linf": lambda p, q: max(abs(a - b) for a, b in zip(p, q))}


def brute(pts, qs, k, keep=lambda i, q: True, metric="l2", ties=False):
    out = {}
    for j, q in enumerate(qs):
        d = sorted((FAR[metric](p, q), i) for i, p in enumerate(pts) if keep(i, j))
        out[j] = [(i, x) for n, (x, i) in enumerate(d) if n < k or (ties and x == d[k - 1][0])]
    return {j: rows for j, rows in out.items() if rows}


def found(df):
    out = {}
    for r in df.orderBy("qid", "rank", "pid").collect():
        out.setdefault(r.qid, []).append((r.pid, r.dist2))
    return out


def looped(df):
    return "NestedLoop" in df._jdf.queryExecution().executedPlan().toString() or "CartesianProduct" in df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture
def large(monkeypatch):
    monkeypatch.setattr(baseline, "PAIRS", -1)


@pytest.mark.parametrize("kw", [{}, {"metric": "l1"}, {"metric": "linf"}, {"ties": "rank"}, {"exclude_self": True}, {"where_p": "tag = 1"}, {"where_p": "tag = 9"}])
def test_scan_join_over_cells(spark, large, kw):
    pts = cloud()
    keep = (lambda i, j: i != j) if "exclude_self" in kw else (lambda i, j: i % 3 == int(kw["where_p"][-1])) if "where_p" in kw else (lambda i, j: True)
    got = baseline.scan_knn_join(asked(spark, QS), frame(spark, pts), SPEC, 5, **kw)
    assert not looped(got)
    assert found(got) == brute(pts, QS, 5, keep, kw.get("metric", "l2"), "ties" in kw)


@pytest.mark.parametrize("d", [1, 3])
def test_scan_join_in_other_dimensions(spark, large, d):
    r = random.Random(d)
    pts, qs = [tuple(r.randrange(64) for _ in range(d)) for _ in range(200)], [tuple(r.randrange(-9, 70) for _ in range(d)) for _ in range(12)]
    got = baseline.scan_knn_join(asked(spark, qs, d), frame(spark, pts, d), PointSpec(d, 6, ("tag",)), 4)
    assert found(got) == brute(pts, qs, 4)


@pytest.mark.parametrize("n", [0, 1, 4, 5])
def test_scan_join_of_few_or_equal_rows(spark, large, n):
    for pts in ([(3, 900)] * n, [(i, 2 * i) for i in range(n)]):
        assert found(baseline.scan_knn_join(asked(spark, QS), frame(spark, pts), SPEC, 5)) == brute(pts, QS, 5)


def test_scan_join_in_blocks_of_queries(spark, large, monkeypatch):
    monkeypatch.setattr(cells, "MOST", 3)
    assert found(baseline.scan_knn_join(asked(spark, QS), frame(spark, cloud()), SPEC, 5)) == brute(cloud(), QS, 5)


def test_filtered_scan_has_no_loop(spark, large):
    pts = cloud()
    got = filtered.filtered_knn(QS, CurveIndex.build(frame(spark, pts), SPEC, alpha=1, buckets=3), 4, "tag = 1", "scan")
    assert not looped(got) and found(got) == brute(pts, QS, 4, lambda i, j: i % 3 == 1)


def test_filtered_scan_query_builds_no_index(spark, sf, duck, large, monkeypatch):
    monkeypatch.setattr(queries, "_HELD", {})
    monkeypatch.setattr(CurveIndex, "build", lambda *a, **kw: pytest.fail("an index was built"))
    same_rows(queries.QUERIES["q_knn_where_scan"](spark, sf).toPandas(), duck.sql(ORACLES["q_knn_where_scan"]).df())


@pytest.mark.parametrize("metric", ["l2", "l1"])
def test_radius_scan_has_no_loop(spark, metric):
    pts, radii = cloud(), [(0, 700), (1, 0), (2, 2), (3, None), (4, 9000), (5, 1), (6, 9_000_500)]
    got = exact.radius_scan_knn(asked(spark, QS), frame(spark, pts), SPEC, spark.createDataFrame(radii, "qid long, r long"), 5, metric)
    near = {j: [(i, x) for i, x in rows if radii[j][1] is not None and x <= radii[j][1] ** (2 if metric == "l2" else 1)][:5] for j, rows in brute(pts, QS, len(pts), metric=metric).items()}
    assert not looped(got) and found(got) == {j: rows for j, rows in near.items() if rows}


MEASURES = ["q_bench_cube", "q_ratio", "q_ratio_summary", "q_recall"]


@pytest.mark.parametrize("name", MEASURES)
def test_measures_against_scans_over_cells(spark, sf, duck, large, name):
    same_rows(queries.QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df())


def test_truth_of_measures_has_no_loop(spark, sf, large):
    approx, truth = queries._both(spark, sf)
    assert not looped(truth) and not looped(approx)


def test_counts_of_all_levels_take_one_scan_and_equal_bisection(spark, large, monkeypatch):
    written, settle = [], cells.settle
    monkeypatch.setattr(cells, "settle", lambda df, name="step": written.append(name) or settle(df, name))
    want = brute(cloud(), QS, 5)
    assert found(baseline.scan_knn_join(asked(spark, QS), frame(spark, cloud()), SPEC, 5)) == want
    assert "levels" in written and "bisected" not in written
    monkeypatch.setattr(cells, "AT_ONCE", 0)
    assert found(baseline.scan_knn_join(asked(spark, QS), frame(spark, cloud()), SPEC, 5)) == want
    assert "bisected" in written


def test_bench_cube_builds_one_index(spark, sf, monkeypatch):
    built, build = [], CurveIndex.build
    monkeypatch.setattr(queries, "_HELD", {})
    monkeypatch.setattr(CurveIndex, "build", lambda *a, **kw: built.append(a) or build(*a, **kw))
    queries.QUERIES["q_bench_cube"](spark, sf)
    assert len(built) == 1


@pytest.mark.parametrize("metric", ["l2", "l1"])
def test_bounded_scan_is_exact_whatever_the_answers(spark, metric):
    """Answers that are near, far, too few, repeated or missing bound the scan; none changes what it finds."""
    pts, k = cloud(), 5
    every = brute(pts, QS, len(pts), metric=metric)
    near = {0: every[0][:k], 1: every[1][3 : 3 + k], 2: every[2][-k:], 3: every[3][: k - 1], 4: [every[4][0]] * k, 5: every[5][:: len(pts) // k]}
    given = spark.createDataFrame([(j, i, x) for j, rows in near.items() for i, x in rows], "qid long, pid long, dist2 long")
    got = baseline.bounded_scan_join(asked(spark, QS), frame(spark, pts), SPEC, given, k, metric)
    assert found(got) == brute(pts, QS, k, metric=metric)


@pytest.mark.parametrize("n", [0, 4, 5])
def test_bounded_scan_of_few_rows(spark, n):
    pts = [(3, 900)] * n
    near = knn.curve_knn(asked(spark, QS), CurveIndex.build(frame(spark, pts), SPEC, alpha=1, buckets=2), 5)
    assert found(baseline.bounded_scan_join(asked(spark, QS), frame(spark, pts), SPEC, near, 5)) == brute(pts, QS, 5)


def once(spark, sf, duck, monkeypatch, name):
    """The query on a fresh session's terms: what it builds, with no search for radii allowed."""
    built, build = [], CurveIndex.build
    monkeypatch.setattr(queries, "_HELD", {})
    monkeypatch.setattr(CurveIndex, "build", lambda points, spec, *a, **kw: built.append(spec) or build(points, spec, *a, **kw))
    monkeypatch.setattr(cells, "radii", lambda *a, **kw: pytest.fail("radii were searched beside answers that bound the scan"))
    same_rows(queries.QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df())
    return built


def test_ratio_summary_scans_within_its_answers(spark, sf, duck, large, monkeypatch):
    assert [spec.attrs for spec in once(spark, sf, duck, monkeypatch, "q_ratio_summary")] == [()]


def test_index_rows_are_sorted_once(spark, sf):
    """Beyond the order of the runs the writer asks for no sort of its own; rows, directory and keys agree."""
    idx = CurveIndex.build(frame(spark, cloud()), SPEC, alpha=2, buckets=4)
    spark.catalog.clearCache()
    ran = [e.physicalPlanDescription() for e in map(spark._jsparkSession.sharedState().statusStore().executionsList().apply, range(spark._jsparkSession.sharedState().statusStore().executionsList().size()))]
    writes = [p for p in ran if "monotonically_increasing_id" in p and idx.path.split("/")[-1] in p]
    assert len(writes) == 1 and writes[0].split("== Initial Plan ==")[-1].split("\n\n")[0].count("Sort (") == 1
    want = sorted(map(tuple, summarize(idx.all_rows()).collect()))
    assert sorted(map(tuple, idx.directory.select("version", "run", "bucket", "z_min", "z_max", "n", "ord_min").collect())) == want


def test_recall_scans_within_its_answers(spark, sf, duck, large, monkeypatch):
    assert [spec.attrs for spec in once(spark, sf, duck, monkeypatch, "q_recall")] == [()]


@pytest.mark.parametrize("n", [1, 2, 3, 8, 9, 10, 511, 512])
def test_places_in_sorted_arrays_take_two_short_scans(spark, n):
    """Keys that repeat, probes below, at, between and above them; about two roots of the entries are compared, not all."""
    zs = sorted(3 * (i // 2) for i in range(n))
    probes = sorted({p for z in zs[:: max(1, n // 40)] + [zs[-1]] for p in (z - 1, z, z + 1)})
    rows = spark.createDataFrame([(p, zs, [(i, z) for i, z in enumerate(zs)]) for p in probes], "key long, zs array<long>, fences array<struct<blk:bigint,z_max:bigint>>").repartition(2)
    below, upto = (lambda z: z < F.col("key")), (lambda z: z <= F.col("key"))
    got = rows.select("key", rank.leading_of("zs", lambda z: z, below).alias("a"), rank.leading_of("fences", lambda f: f["z_max"], upto).alias("b")).collect()
    assert {r.key: (r.a, r.b) for r in got} == {p: (sum(z < p for z in zs), sum(z <= p for z in zs)) for p in probes}


def test_written_queries_are_dealt_over_all_cores(spark):
    one = spark.range(100).coalesce(1)
    dealt, plan = knn.held(one, "auto", 10)
    assert plan == "shuffle" and dealt.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism and dealt.count() == 100
