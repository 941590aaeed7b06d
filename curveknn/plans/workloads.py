"""The experiments W1 to W17: sweeps over shifts, neighbourhoods, sizes, dimensions, joins, radii, updates and predicates.

Each returns a DataFrame of measurements, one row for each method, parameter value and query:
(workload, method, dataset, n, d, k, alpha, gamma, param, qid, ratio, candidates, seconds).  ``seconds`` is the job's wall clock
shared equally by its queries.  `summary` gives means, percentiles and worst cases by method and parameter.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import PointSpec
from ..operators import baseline, exact, join, knn, measure, rank, theory, update
from ..operators.index import CurveIndex, settle
from ..sources import fixtures as fx
from ..sources import gen

SCHEMA = "workload string, method string, dataset string, n long, d int, k int, alpha int, gamma int, param string, qid long, ratio double, candidates long, seconds double"
#: Pairs that a nested-loop method may compare in a workload; beyond, it is skipped with a null ratio and the reason as its method.
MAX_PAIRS = 10**9


class Bed:
    """A point set with its indexes, ready for sweeps. ``alpha``: shifts unless a sweep sets them; None: min(4, d)."""

    def __init__(self, spark: SparkSession, name: str, points: DataFrame, spec: PointSpec, queries: list[tuple[int, ...]], alpha: int | None = None):
        self.spark, self.name, self.spec = spark, name, spec
        self.alpha = min(4, spec.d) if alpha is None else alpha
        self.points = settle(points.repartition(spark.sparkContext.defaultParallelism), "bed")  # all methods read files
        self.n = self.points.count()
        self.q = fx.frame(spark, queries, spec.d).coalesce(1)
        self.m = len(queries)
        self.made: dict[tuple, object] = {}

    def once(self, key: tuple, make: Callable[[], object]):
        """Indexes and truths are made once, outside the clock."""
        if key not in self.made:
            self.made[key] = make()
        return self.made[key]

    def index(self, alpha: int | None = None) -> CurveIndex:
        alpha = self.alpha if alpha is None else alpha
        return self.once(("curve", alpha), lambda: CurveIndex.build(self.points, self.spec, alpha))

    def rings(self) -> baseline.RingIndex:
        return self.once(("rings",), lambda: baseline.build_rings(self.points, self.spec, baseline.kmeans_pivots(self.points, self.spec)))

    def lists(self, n: int | None = None) -> CurveIndex:
        return self.once(("lists", n), lambda: baseline.build_projections(self.points, self.spec, n))

    def exact(self, k: int) -> DataFrame:
        return self.once(("truth", k), lambda: settle(baseline.scan_knn_join(self.q, self.points, self.spec, k), "truth"))

    def method(self, name: str, k: int, alpha: int, gamma: int, lists: int | None) -> Callable[[], DataFrame]:
        if name == "curve":
            idx = self.index(alpha)
            return lambda: knn.curve_knn(self.q, idx, k, gamma)
        if name == "exact":
            idx = self.index(alpha)
            return lambda: exact.exact_knn(self.q, idx, k, gamma).drop("certified")
        if name == "scan":
            return lambda: baseline.scan_knn_join(self.q, self.points, self.spec, k)
        if name == "ring":
            rings = self.rings()
            return lambda: baseline.ring_knn(self.q, rings, k)
        if name == "rankagg":
            lists_ = self.lists(lists)
            return lambda: baseline.rankagg_knn(self.q, lists_, k)
        raise ValueError(name)

    def run(self, workload: str, name: str, k: int = 10, alpha: int | None = None, gamma: int | None = None, param: str = "", lists: int | None = None) -> DataFrame:
        alpha = self.alpha if alpha is None else alpha
        gamma = 2 * k if gamma is None else gamma
        const = (workload, name, self.name, self.n, self.spec.d, k, alpha, gamma, param)
        if name == "scan" and self.n * self.m > MAX_PAIRS:
            return self.spark.createDataFrame([(const[0], f"{name}: skipped, over {MAX_PAIRS} pairs", *const[2:], None, None, None, None)], SCHEMA)
        made = self.method(name, k, alpha, gamma, lists)
        began = time.perf_counter()
        got = settle(made(), "answer")
        each = (time.perf_counter() - began) / self.m
        ratios = measure.ratio(got, self.exact(k), min(k, self.n))
        counts = got.groupBy("qid").agg(F.count("*").alias("candidates"))
        if name == "curve":
            counts = knn.candidates(self.q, self.index(alpha), gamma).groupBy("qid").agg(F.count("*").alias("candidates"))
        rows = ratios.join(counts, "qid", "left")
        named = [F.lit(v).alias(c.split()[0]) for v, c in zip(const, SCHEMA.split(", "))]
        return rows.select(*named, "qid", "ratio", "candidates", F.lit(each).alias("seconds"))


def both(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def summary(rows: DataFrame) -> DataFrame:
    keys = ["workload", "method", "dataset", "n", "d", "k", "alpha", "gamma", "param"]
    return rows.groupBy(*keys).agg(F.avg("ratio").alias("mean_ratio"), F.percentile("ratio", F.lit(0.05)).alias("p5"), F.percentile("ratio", F.lit(0.95)).alias("p95"), F.max("ratio").alias("worst"), F.avg("candidates").alias("candidates"), F.avg("seconds").alias("seconds"))


def report(rows: DataFrame) -> DataFrame:
    return rows.cube("method", "dataset", "param").agg(F.count("ratio").alias("n"), F.avg("ratio").alias("mean_ratio"), F.avg("seconds").alias("seconds"))


def bed(spark: SparkSession, sf_dir: str, ps: fx.PointSet, m: int = 100) -> Bed:
    return Bed(spark, ps.name, ps.load(spark, sf_dir), ps.spec, fx.uniform_queries(ps, m))


def made_bed(spark: SparkSession, kind: str, n: int, d: int, m: int = 100) -> Bed:
    pts = gen.uniform(spark, n, d) if kind == "uniform" else gen.clustered(spark, n, d)
    return Bed(spark, f"{kind}{d}d", pts, gen.spec(d), gen.uniform_queries(m, d), 2 if kind == "uniform" else None)


def _planar(spark, sf_dir, sets=None):
    return [bed(spark, sf_dir, ps) for ps in (sets or (fx.ORDERS, fx.EVENTS, fx.LINEITEM))]


def w01(spark, sf_dir, alphas=(0, 1, 2, 4, 6, 8), sets=None):
    """Shifts against time."""
    return both([b.run("W1", m, alpha=a, param=f"alpha={a}") for b in _planar(spark, sf_dir, sets) for a in alphas for m in ("curve", "exact")])


def w02(spark, sf_dir, ks=(1, 10, 50, 100), sets=None):
    """Neighbours against accuracy."""
    return both([b.run("W2", m, k=k, param=f"k={k}") for b in _planar(spark, sf_dir, sets or (fx.ORDERS, fx.EVENTS, fx.embeddings(2))) for k in ks for m in ("curve", "rankagg")])


def w03(spark, sf_dir, sizes=(10_000, 100_000, 1_000_000)):
    """Size against accuracy, on generated points."""
    return both([made_bed(spark, kind, n, 2).run("W3", m, param=f"n={n}") for kind in ("uniform", "clustered") for n in sizes for m in ("curve", "rankagg")])


def w04(spark, sf_dir, alphas=(0, 1, 2, 4, 6, 8), sets=None):
    """Shifts against accuracy; rank aggregation with as many lists."""
    out = []
    for b in [*_planar(spark, sf_dir, sets), *([] if sets else [made_bed(spark, "uniform", 100_000, 2)])]:
        for a in alphas:
            out.append(b.run("W4", "curve", alpha=a, param=f"alpha={a}"))
            out += [b.run("W4", "rankagg", alpha=a, param=f"alpha={a}", lists=a)] if a else []
    return both(out)


def w05(spark, sf_dir, factors=(1, 2, 4, 8), k=10, sets=None):
    """Neighbourhood size against accuracy."""
    return both([b.run("W5", "curve", k=k, gamma=f * k, param=f"gamma={f}k") for b in _planar(spark, sf_dir, sets) for f in factors])


def w06(spark, sf_dir, ks=(1, 10, 50, 100), methods=("curve", "exact", "scan", "ring", "rankagg"), sets=None):
    """Neighbours against time, all methods."""
    return both([b.run("W6", m, k=k, param=f"k={k}") for b in _planar(spark, sf_dir, sets or (fx.ORDERS, fx.EVENTS)) for k in ks for m in methods])


def w07(spark, sf_dir, sizes=(100_000, 1_000_000, 7_000_000), methods=("curve", "exact", "scan", "ring", "rankagg")):
    """Size against time, on generated points."""
    out = []
    for kind in ("uniform", "clustered"):
        for n in sizes:
            b = made_bed(spark, kind, n, 2)
            out += [b.run("W7", m, param=f"n={n}") for m in methods]
    return both(out)


def w08(spark, sf_dir, dims=(2, 4, 6, 8, 10), n=100_000, methods=("curve", "exact", "scan", "ring", "rankagg")):
    """Dimensions against time and accuracy."""
    out = []
    for d in dims:
        for b in (bed(spark, sf_dir, fx.embeddings(d)), made_bed(spark, "uniform", n, d), made_bed(spark, "clustered", n, d)):
            out += [b.run("W8", m, param=f"d={d}") for m in methods]
    return both(out)


def w09(spark, sf_dir, dims=(2, 4, 6, 8, 10), n=100_000):
    """Dimensions against accuracy."""
    return both([b.run("W9", m, param=f"d={d}") for d in dims for b in (bed(spark, sf_dir, fx.embeddings(d)), made_bed(spark, "clustered", n, d)) for m in ("curve", "rankagg")])


def _joins(b: Bed, workload: str, param: str, k: int = 10):
    return [b.run(workload, m, k=k, param=param) for m in ("curve", "exact", "scan")]


def w10(spark, sf_dir, sizes=(100_000, 1_000_000, 7_000_000), m=100):
    """Join time against size."""
    return both([r for kind in ("uniform", "clustered") for n in sizes for r in _joins(made_bed(spark, kind, n, 2, m), "W10", f"n={n}")])


def w11(spark, sf_dir, dims=(2, 4, 6, 8, 10), m=100, n=100_000):
    """Join time against dimensions."""
    beds = lambda d: (bed(spark, sf_dir, fx.embeddings(d), m), made_bed(spark, "uniform", n, d, m), made_bed(spark, "clustered", n, d, m))
    return both([r for d in dims for b in beds(d) for r in _joins(b, "W11", f"d={d}")])


def w12(spark, sf_dir, ks=(1, 10, 50, 100), m=100):
    """Join time against neighbours."""
    b = bed(spark, sf_dir, fx.ORDERS, m)
    return both([r for k in ks for r in _joins(b, "W12", f"k={k}", k)])


def w13(spark, sf_dir, factors=(0.5, 1.0, 2.0), sets=None):
    """Radius joins around the median 10th distance; ratio holds pairs found over pairs true."""
    out = []
    for b in _planar(spark, sf_dir, sets or (fx.ORDERS, fx.EVENTS)):
        idx = b.index(2)
        typical = b.exact(10).where("rank = 10").agg(F.percentile("dist", F.lit(0.5))).first()[0] or 1.0
        for f in factors:
            theta = max(1, int(typical * f))
            far = (F.col("x1") - F.col("y1")) * (F.col("x1") - F.col("y1")) + (F.col("x2") - F.col("y2")) * (F.col("x2") - F.col("y2"))
            met = {}
            for name, make in (("scan", lambda t=theta, b=b: b.points.crossJoin(F.broadcast(b.q)).withColumn("dist2", far).where(F.col("dist2") <= t * t)), ("within", lambda t=theta, b=b, idx=idx: join.within_join(b.q, idx, t, plan="broadcast"))):
                began = time.perf_counter()
                met[name] = make().count()
                ratio = met[name] / met["scan"] if met["scan"] else None
                out.append(("W13", name, b.name, b.n, 2, 10, 2, 20, f"theta={f}", None, ratio, met[name], (time.perf_counter() - began) / b.m))
    return spark.createDataFrame(out, SCHEMA)


def w14(spark, sf_dir, k=10):
    """All methods before and after inserts and deletes, with the updates' own time; rings keep the pivots of the first rows."""
    ps, cut, out = fx.EVENTS, 20 * 86_400, []
    ev, q = settle(ps.load(spark, sf_dir), "events"), fx.frame(spark, fx.uniform_queries(ps, 100), 2)
    base, rest, gone = ev.where(F.col("y2") < cut), ev.where(F.col("y2") >= cut), ev.where("pid % 10 = 0").select("pid")

    def clock(what: str, act):
        began = time.perf_counter()
        got = act()
        if isinstance(got, DataFrame):
            got.count()
        out.append(("W14", what, ps.name, None, 2, k, 2, 2 * k, "", None, None, None, time.perf_counter() - began))
        return got

    pivots = baseline.kmeans_pivots(base, ps.spec)
    idx = clock("build: curve", lambda: CurveIndex.build(base, ps.spec))
    lists = clock("build: rankagg", lambda: baseline.build_projections(base, ps.spec))
    rings = clock("build: ring", lambda: baseline.build_rings(base, ps.spec, pivots))
    for when, change in (("before", None), ("after insert", lambda i: update.insert(i, rest)), ("after delete", lambda i: update.delete(i, gone))):
        if change:
            idx, lists = clock(f"{when}: change curve", lambda: change(idx)), clock(f"{when}: change rankagg", lambda: change(lists))
            now = ev if when == "after insert" else ev.join(gone, "pid", "left_anti")
            rings = clock(f"{when}: change ring", lambda: baseline.build_rings(now, ps.spec, pivots))
        clock(f"{when}: curve", lambda: knn.curve_knn(q, idx, k))
        clock(f"{when}: exact", lambda: exact.exact_knn(q, idx, k))
        clock(f"{when}: ring", lambda: baseline.ring_knn(q, rings, k))
        clock(f"{when}: rankagg", lambda: baseline.rankagg_knn(q, lists, k))
    return spark.createDataFrame(out, SCHEMA)


def w15(spark, sf_dir, k=10, cases=None):
    """Predicates of falling selectivity: both searches on the index as it is against a filtered scan, and what the plan made of them."""
    cases = cases or [(fx.EVENTS, "user_id >= 0"), (fx.EVENTS, "event_type = 'click'"), (fx.ORDERS, "o_orderpriority = '1-URGENT'"), (fx.LINEITEM, "l_returnflag = 'R'"), (fx.EVENTS, "user_id = 7"), (fx.ORDERS, "o_orderstatus = 'none'")]
    out, made = [], {}
    for ps, condition in cases:
        if ps.name not in made:
            pts = settle(ps.load(spark, sf_dir).repartition(spark.sparkContext.defaultParallelism), "points")
            made[ps.name] = pts, CurveIndex.build(pts, ps.spec)
        (pts, idx), q = made[ps.name], fx.frame(spark, fx.uniform_queries(ps, 20), 2)
        share = pts.where(condition).count() / max(1, pts.count())
        for name, make in (("curve", lambda: knn.curve_knn(q, idx, k, where=condition)), ("exact", lambda: exact.exact_knn(q, idx, k, where=condition)), ("scan", lambda: baseline.scan_knn_join(q, pts, ps.spec, k, where_p=condition))):
            began = time.perf_counter()
            n = make().count()
            out.append(("W15", name, ps.name, None, 2, k, 2, 2 * k, f"{condition}: {share:.5f}", None, None, n, (time.perf_counter() - began) / 20))
        spans = rank.scan(knn.windows(q, idx, 2 * k).select("qid", "run", F.col("a").alias("p_from"), (F.col("b") + 1).alias("p_to")), idx.where(condition))
        out.append(("W15", "plan: " + measure.plan_facts(spans), ps.name, None, 2, k, 2, 2 * k, f"{condition}: {share:.5f}", None, None, None, None))
    return spark.createDataFrame(out, SCHEMA)


def w16(spark, sf_dir, k=10, dims=(2, 4, 6), n=50_000):
    """Theory: interval sizes, false positives and certificate rates, and the covering-box law, as (name, dataset, d, value)."""
    out = []
    for b in [bed(spark, sf_dir, fx.ORDERS)] + [made_bed(spark, kind, n, d) for d in dims for kind in ("uniform", "clustered")]:
        idx, d = b.index(2), b.spec.d
        flags = settle(exact.certificates(settle(knn.candidates(b.q, idx, 2 * k)), idx, k), "flags")
        fp = measure.false_positives(flags, idx).agg(F.avg("in_box").alias("box"), F.avg("false_positives").alias("fp")).first()
        best = exact.best_run(flags).agg(F.avg("l").alias("l")).first()
        rate = measure.certificate_rate(flags.select("qid", F.col("by_count").alias("certified"))).first()
        lo, hi = ([F.col(f"{s}{j}") for j in range(1, d + 1)] for s in ("lo", "hi"))
        level = flags.select("run", theory.observed_level(lo, hi).alias("level")).agg(F.avg("level").alias("v")).first()
        out += [("false positives", b.name, d, float(fp.fp)), ("rows in box", b.name, d, float(fp.box)), ("shortest interval", b.name, d, float(best.l)), ("certificate rate", b.name, d, float(rate.rate)), ("mean level", b.name, d, float(level.v))]
        typical = int(b.exact(k).where(F.col("rank") == k).agg(F.percentile("dist", F.lit(0.5))).first()[0] or 1)
        out.append(("doubling constant", b.name, d, float(measure.doubling_constant(b.points, b.spec, b.q, max(1, typical)))))
    out += [("expected inflation", "closed form", d, theory.expected_inflation(d)) for d in (1, 2, 3, 4, 6, 8, 10)]
    return spark.createDataFrame(out, "name string, dataset string, d int, value double")


def w17(spark, sf_dir, k=3):
    """The opening example: for each place the nearest addresses that meet two conditions."""
    cust, sup = fx.CUSTOMER.load(spark, sf_dir), fx.SUPPLIER.load(spark, sf_dir)
    q = sup.select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), "s_nationkey")
    condition = "c_mktsegment = 'BUILDING' AND c_nationkey < 10"
    out = []
    idx = CurveIndex.build(cust, fx.CUSTOMER.spec)
    for name, make in (("exact", lambda: join.exact_knn_join(q.drop("s_nationkey"), idx, k, where_p=condition)), ("scan", lambda: baseline.scan_knn_join(q, cust, fx.CUSTOMER.spec, k, where_p=condition))):
        began = time.perf_counter()
        n = make().count()
        out.append(("W17", name, "customer1d", None, 1, k, 1, 2 * k, condition, None, None, n, time.perf_counter() - began))
    return spark.createDataFrame(out, SCHEMA)


WORKLOADS = {f"W{i}": f for i, f in enumerate((w01, w02, w03, w04, w05, w06, w07, w08, w09, w10, w11, w12, w13, w14, w15, w16, w17), 1)}
