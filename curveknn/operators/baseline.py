"""The methods that curve search is compared with, each in its own terms on DataFrames."""

from __future__ import annotations

import random
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, replace
from functools import reduce
from math import comb

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import metric as metrics
from ..functions import shifts
from ..functions.grid import PointSpec
from . import cells, topk
from .index import BLOCK_BITS, CurveIndex, settle
from .knn import answer, curve_knn, held, queries, with_runs
from .rank import MAX_BROADCAST, key_bounds, query_blocks, ranks, scan, small


def _measure(spec: PointSpec, metric: str = "l2") -> Column:
    return metrics.MEASURES[metric]([F.col(x) for x in spec.queries], [F.col(y) for y in spec.coords])


#: Pairs up to which a scan join compares all: each is a row to rank.
PAIRS = 1 << 24


# -- full scans -----------------------------------------------------------------------------------------------------------
def scan_knn(point: Sequence[int], points: DataFrame, spec: PointSpec, k: int, where: Column | str | None = None, metric: str = "l2") -> DataFrame:
    """Distance to every row, then top k: one scan, k rows a task."""
    rows = points if where is None else points.where(where)
    literal = rows.withColumns({x: F.lit(int(v)).cast("long") for x, v in zip(spec.queries, point, strict=True)}).withColumn("qid", F.lit(0).cast("long"))
    near = literal.select("qid", "pid", _measure(spec, metric).alias("dist2")).orderBy("dist2", "pid").limit(k)
    return near.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist2", "pid"))).select("qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank")


def scan_knn_udf(point: Sequence[int], points: DataFrame, spec: PointSpec, k: int) -> DataFrame:
    """The same through a Python function that the optimizer can't look into; for comparison alone."""
    at = [int(v) for v in point]

    @F.udf("long")
    def far(*ys: int) -> int:
        return sum((y - x) ** 2 for y, x in zip(ys, at))

    near = points.select(F.lit(0).cast("long").alias("qid"), "pid", far(*spec.coords).alias("dist2")).orderBy("dist2", "pid").limit(k)
    return near.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist2", "pid"))).select("qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank")


def scan_knn_join(q: DataFrame, points: DataFrame, spec: PointSpec, k: int, where_p: Column | str | None = None, where_pq: Column | str | None = None, exclude_self: bool = False, ties: str = "row_number", metric: str = "l2") -> DataFrame:
    """Every query against every row, by scans alone: the join that the others are measured by.

    Up to ``PAIRS`` pairs are all compared, as are all under a condition on pairs. Beyond, a query is compared with the rows of its cells (see
    `cells`), which hold the k nearest. The query side is broadcast, in blocks if it is large.
    """
    rows = points if where_p is None else points.where(where_p)
    want, parts = k + int(exclude_self), []
    if where_pq is None and q.count() * rows.count() > PAIRS:
        parts = [cells.nearest_pairs(part, rows, spec, want, metric) for part in query_blocks(q, cells.MOST)]
        parts = [answer(pairs.where("pid <> qid") if exclude_self else pairs, k, ties) for pairs in parts]
        return reduce(DataFrame.unionByName, parts)
    for part in query_blocks(q):
        pairs = rows.crossJoin(F.broadcast(part)).withColumn("dist2", _measure(spec, metric))
        if where_pq is not None:
            pairs = pairs.where(where_pq)
        if exclude_self:
            pairs = pairs.where("pid <> qid")
        parts.append(answer(pairs.select("qid", "pid", "dist2"), k, ties))
    return reduce(DataFrame.unionByName, parts)


def bounded_scan_join(q: DataFrame, points: DataFrame, spec: PointSpec, near: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The rows of `scan_knn_join` by one scan that looks as far as each query's answers in ``near`` (qid, pid, dist2; written), by whatever method.

    Those are rows of the points, so k of them hold the k-th nearest row within their reach. Queries with fewer are scanned without a bound.
    """
    far = near.groupBy("qid").agg(F.when(F.size(F.collect_set("pid")) >= k, metrics.radius_of(F.max("dist2"), metric)).alias("r"))
    bounded, _ = held(q.select("qid", *spec.queries).join(far, "qid", "left"), "auto")
    parts = [answer(cells.pairs_within(part, points, spec, metric), k) for part in query_blocks(bounded, cells.MOST)]
    open_ = bounded.where("r is null").drop("r")
    if not open_.isEmpty():
        parts.append(scan_knn_join(open_, points, spec, k, metric=metric))
    return reduce(DataFrame.unionByName, parts)


# -- rings around pivots --------------------------------------------------------------------------------------------------
#: Keys of one pivot's rings lie within a stride; distances must stay below it.
STRIDE = 1 << 40


@dataclass
class RingIndex:
    """Rows sorted by (nearest pivot, ring), ring being the floor of the distance to it; reach holds each pivot's largest ring.

    Pivot and ring make up one key of an ordered index like a curve run, so a range of rings is a range of positions.
    """

    spec: PointSpec
    pivots: list[tuple[int, ...]]
    index: CurveIndex
    reach: dict[int, int]
    step: int


def kmeans_pivots(points: DataFrame, spec: PointSpec, n: int = 120, seed: int = 42, sample: int = 100_000) -> list[tuple[int, ...]]:
    """Centres of k-means on a bounded sample; any pivots give exact answers, good ones give short rings."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    total = points.count()
    some = points.sample(min(1.0, sample / max(1, total)), seed)
    vectors = VectorAssembler(inputCols=spec.coords, outputCol="v").transform(some)
    model = KMeans(k=min(n, max(2, total)), seed=seed, featuresCol="v", maxIter=10).fit(vectors)
    return [tuple(int(c) for c in centre) for centre in model.clusterCenters()]


def lattice_pivots(spec: PointSpec, extent: Sequence[int], n: int = 120, seed: int = 42) -> list[tuple[int, ...]]:
    """Seeded pivots over the data space, without a look at the data."""
    r = random.Random(seed)
    return [tuple(r.randrange(e) for e in extent) for _ in range(n)]


def build_rings(points: DataFrame, spec: PointSpec, pivots: list[tuple[int, ...]], k: int = 10) -> RingIndex:
    """The first radius is about half of what holds k rows of an even spread."""
    far = [metrics.dist2([F.col(y) for y in spec.coords], [F.lit(c).cast("long") for c in p]) for p in pivots]
    nearest = F.array_min(F.array(*[F.struct(d.alias("d2"), F.lit(i).alias("pivot")) for i, d in enumerate(far)]))
    placed = points.withColumn("n", nearest).withColumn("z", F.col("n.pivot") * F.lit(STRIDE) + F.floor(F.sqrt(F.col("n.d2").cast("double"))).cast("long"))
    index = CurveIndex.build(points, spec, vectors=[(0,) * spec.d], curve="ring", rows=placed.withColumn("run", F.lit(0)))
    rows = index.rows
    reach = {r.p: r.m for r in rows.groupBy(F.floor(F.col("z") / STRIDE).cast("int").alias("p")).agg(F.max(F.col("z") % STRIDE).alias("m")).collect()}  # a row for each pivot
    spread = rows.agg(*[(F.max(c) - F.min(c)).alias(c) for c in spec.coords]).first()
    volume = 1.0
    for c in spec.coords:
        volume *= max(1, spread[c] or 1)
    return RingIndex(spec, pivots, index, reach, max(1, int((volume * k / max(1, index.size()[0])) ** (1 / spec.d) / 2)))


def _ring_hits(asked: DataFrame, rings: RingIndex, plan: str) -> DataFrame:
    """asked(qid, x.., r, done) -> rows (qid, pid, dist2) whose ring meets the sphere of radius r, but not that of radius ``done`` (negative: none).

    The ranges are widened by one for rounding. At most two ranges of keys a query and pivot are looked up and read.
    """
    spec, idx = rings.spec, rings.index
    own = [(i, *p, rings.reach[i]) for i, p in enumerate(rings.pivots) if i in rings.reach]
    centres = idx.spark.createDataFrame(own, "pivot long, " + ", ".join(f"o{j} long" for j in range(1, spec.d + 1)) + ", reach long")  # as many rows as pivots
    c = F.sqrt(metrics.dist2([F.col(x) for x in spec.queries], [F.col(f"o{j}") for j in range(1, spec.d + 1)]).cast("double"))
    met = asked.join(F.broadcast(centres)).withColumn("c", c)
    low = lambda r: F.greatest(F.floor(F.col("c") - F.col(r)).cast("long") - 1, F.lit(0).cast("long"))
    high = lambda r: F.least(F.col("reach"), F.ceil(F.col("c") + F.col(r)).cast("long") + 1)
    met = met.withColumns({"f": low("r"), "t": high("r"), "f0": low("done"), "t0": high("done")}).where("f <= t")
    ranges = F.when((F.col("done") >= 0) & (F.col("f0") <= F.col("t0")), F.array(F.struct("f", (F.col("f0") - 1).alias("t")), F.struct((F.col("t0") + 1).alias("f"), "t"))).otherwise(F.array(F.struct("f", "t")))
    spans = met.select("qid", *spec.queries, F.lit(0).alias("run"), "pivot", F.explode(ranges).alias("e")).where("e.f <= e.t")
    ends = F.explode(F.array(F.struct(F.lit(False).alias("closed"), (F.col("pivot") * STRIDE + F.col("e.f")).alias("key")), F.struct(F.lit(True).alias("closed"), (F.col("pivot") * STRIDE + F.col("e.t")).alias("key"))))
    probes = spans.select("qid", *spec.queries, "run", "pivot", F.col("e.f").alias("f"), ends.alias("p")).select("qid", *spec.queries, "run", "pivot", "f", "p.*")
    ranked = ranks(probes, idx, plan)
    keys = ["qid", *spec.queries, "run", "pivot", "f"]
    found = ranked.groupBy(*keys).agg(F.max(F.when(~F.col("closed"), F.col("rank"))).alias("p_from"), F.max(F.when(F.col("closed"), F.col("rank"))).alias("p_to"))
    return scan(found, idx, plan).select("qid", "pid", _measure(spec).alias("dist2"))


def _ring_plan(q: DataFrame, rings: RingIndex, plan: str = "auto") -> tuple[DataFrame, str]:
    return held(q, plan, max(1, MAX_BROADCAST // (4 * len(rings.pivots))))


def ring_knn(q: DataFrame | Iterable[Sequence[int]], rings: RingIndex, k: int, delta_r: int | None = None, max_rounds: int = 64) -> DataFrame:
    """Grow every query's sphere by ``delta_r`` until k rows lie within it (or it covers all); exact by the triangle inequality.

    One round is one job for all open queries and reads the rings that the sphere newly meets; the step doubles every fourth round,
    which bounds the rounds. Adds ``rounds``.
    """
    spec = rings.spec
    open_, plan = _ring_plan(queries(rings.index.spark, q, spec).select("qid", *spec.queries), rings)
    limit = min(k, rings.index.size()[0])
    out, pool, done = None, None, -1
    r = step = delta_r or rings.step
    for turn in range(1, max_rounds + 1):
        fresh = _ring_hits(open_.withColumns({"r": F.lit(r).cast("long"), "done": F.lit(done).cast("long")}), rings, plan)
        pool = settle(fresh if pool is None else fresh.unionByName(pool.join(small(open_.select("qid"), plan), "qid", "left_semi")), "pool")
        best = settle(topk.per_group(pool.where(F.col("dist2") <= r * r), k, ["qid"]))
        full = best.groupBy("qid").agg(F.count("*").alias("n")).where(F.col("n") >= limit).select("qid")
        ready = best.join(full, "qid", "left_semi").withColumn("rounds", F.lit(turn))
        out = ready if out is None else out.unionByName(ready)
        open_, plan = _ring_plan(open_.join(full, "qid", "left_anti"), rings, plan)
        if limit == 0 or open_.isEmpty():
            break
        step = step * 2 if turn % 4 == 0 else step
        done, r = r, r + step
    else:
        raise RuntimeError(f"spheres still open after {max_rounds} rounds")
    return out.select("qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank", "rounds")


def ring_knn_join(q: DataFrame, rings: RingIndex, k: int, radii: DataFrame) -> DataFrame:
    """Set form: with a radius for each query that is known to hold k rows, one pass over the rings."""
    asked, plan = _ring_plan(q.select("qid", *rings.spec.queries).join(radii, "qid").withColumn("done", F.lit(-1).cast("long")), rings)
    hits = _ring_hits(asked, rings, plan).join(small(asked.select("qid", "r"), plan), "qid")
    return answer(hits.where(F.col("dist2") <= F.col("r") * F.col("r")).select("qid", "pid", "dist2"), k)


# -- rank aggregation over projections ------------------------------------------------------------------------------------
def projection_vectors(d: int, n: int | None = None, seed: int = 42, scale: int = 1000) -> list[tuple[int, ...]]:
    """Random integer directions; two in the plane, four above, unless told."""
    r = random.Random(f"p{seed}:{d}")
    n = n or (2 if d == 2 else 4)
    return [tuple(r.randrange(-scale, scale + 1) or 1 for _ in range(d)) for _ in range(n)]


def build_projections(points: DataFrame, spec: PointSpec, n: int | None = None, seed: int = 42) -> CurveIndex:
    """One list for each direction: the points sorted by their projection, once. Lists hold ids and coordinates alone, which is all that answers show."""
    return CurveIndex.build(points, replace(spec, attrs=()), vectors=projection_vectors(spec.d, n, seed), curve="line")


def _first_depth(total: int, k: int, n: int, need: int) -> int:
    """How deep ``need`` of n lists must be read to meet about 2k rows in all of them, if lists are in no common order."""
    return min(total, int(total * (2 * k / (max(1, total) * comb(n, need))) ** (1 / need)) + 1)


def contenders(met: DataFrame, k: int) -> DataFrame:
    """met(qid, pid, dist2, least, most) without rows that k others of their query precede in every list, whatever the turns.

    least, most: of a row's distances from the query in the lists, each over a length that is the list's own. If k rows have no such share above
    t, rows with all shares above t come after them in all lists, so their turns need not be found.
    """
    first = topk.per_group(met.select("qid", F.col("most").alias("dist2"), "pid"), k, ["qid"])
    bound = first.groupBy("qid").agg(F.max("dist2").alias("t"), F.count("*").alias("n"))
    return met.join(bound, "qid").where((F.col("n") < k) | (F.col("least") <= F.col("t"))).select("qid", "pid", "dist2")


def rankagg_knn(q: DataFrame | Iterable[Sequence[int]], lists: CurveIndex, k: int, stop: str = "majority", minfreq: float = 0.5) -> DataFrame:
    """Two cursors in each list start at the query's place and move apart, the nearer row first (ties: the lower side, then by distance in the list).

    majority: rows in the order in which they have been met in more than ``minfreq`` of the lists (approximate).
    threshold: the cursors move on until the k-th distance met is below what an unmet row must have (exact).
    Cursors of all open queries move in steps. What they have passed is known from the lists' fences as a range of keys, so only as many lists are
    read as it takes to meet every row that enough cursors passed, and a row is kept if it lies in enough of the ranges. A kept row's turn
    in a list follows from its position and that of the key as far on the other side of the query; it is found for rows that k others do not
    precede in every list.
    """
    spec, n = lists.spec, lists.n_runs
    need = min(int(n * minfreq) + 1, n) if stop == "majority" else n
    total = lists.size()[0]
    q, plan = held(queries(lists.spark, q, spec).select("qid", *spec.queries), "auto", MAX_BROADCAST // n)
    place = ranks(with_runs(q, lists).withColumn("closed", F.lit(False)), lists, plan)
    place, plan = held(place.select("qid", *spec.queries, "run", F.col("key").alias("u"), F.col("rank").alias("s"), F.col("total").alias("size")), plan)
    norms = [sum(x * x for x in v) ** 0.5 for v in lists.vectors]
    along = [sum((F.col(y) * v for y, v in zip(spec.coords, vec)), F.lit(0).cast("long")) for vec in lists.vectors]
    depth, out, open_, guess = min(total, max(4 * k, 64)), None, place, _first_depth(total, k, n, need)
    while True:
        # half of the depth on each side holds as many rows as the cursors pass; for a bound on unmet rows each side counts alone
        side = (depth + 1) // 2 if stop == "majority" else depth
        far = depth if stop == "majority" else depth + (1 << BLOCK_BITS)
        passed = key_bounds(open_.withColumns({"p_from": F.greatest(F.col("s") - side, F.lit(0)), "p_to": F.least(F.col("s") + side, F.col("size"))}), lists, plan)
        below, above = F.col("u") - F.col("lo"), F.col("hi") - F.col("u")
        gap = F.when(F.col("lo").isNotNull() & F.col("hi").isNotNull(), F.greatest(below, above)) if stop == "majority" else F.least(below, above)
        kept = {"u": F.col("u"), "g": gap} | ({"w": F.greatest(below, above, F.lit(1))} if stop == "majority" else {})
        ranges = passed.groupBy("qid").agg(*[F.max(F.when(F.col("run") == i, c)).alias(f"{name}{i}") for i in range(n) for name, c in kept.items()])
        ranges, plan = held(ranges, plan)
        spans = open_.where(F.col("run") <= n - need).select("qid", *spec.queries, "run", F.greatest(F.col("s") - far, F.lit(0)).alias("p_from"), F.least(F.col("s") + far, F.col("size")).alias("p_to"))
        blocks = spans.join(small(ranges, plan), "qid")
        how = plan if open_.count() * (far * 2 >> BLOCK_BITS) <= MAX_BROADCAST else "shuffle"
        inside = [F.col(f"g{i}").isNull() | ((F.abs(z - F.col(f"u{i}")) <= F.col(f"g{i}")) if stop == "majority" else (F.abs(z - F.col(f"u{i}")) < F.col(f"g{i}"))) for i, z in enumerate(along)]
        enough = reduce(lambda a, b: a + b, [c.cast("int") for c in inside]) >= need
        away = [F.abs(z - F.col(f"u{i}")) / F.col(f"w{i}") for i, z in enumerate(along)] if stop == "majority" else []
        shares = [F.array_min(F.array(*away)).alias("least"), F.array_max(F.array(*away)).alias("most")] if away else []
        met = scan(blocks, lists, how, by_block=True).where(enough).select("qid", "pid", _measure(spec).alias("dist2"), *shares)
        met = met if need == n else met.distinct()
        if stop == "majority":
            met = contenders(settle(met, "met"), k)
            turns = met.join(lists.positions().select("run", "pid", "z", "pos"), "pid").join(small(open_.select("qid", "run", "u"), plan), ["qid", "run"])
            turns = settle(turns.withColumn("key", 2 * F.col("u") - F.col("z")), "turns")
            other = ranks(turns.select("qid", "run", "key").distinct().withColumn("closed", F.lit(False)), lists, "shuffle").select("qid", "run", "key", F.col("rank").alias("across"))
            rho = F.when(F.col("z") < F.col("u"), F.col("across") - F.col("pos")).otherwise(F.col("pos") - F.col("across") + 1).cast("int")
            met = turns.join(other, ["qid", "run", "key"]).withColumn("rho", rho).groupBy("qid", "pid", "dist2").agg(*[F.max(F.when(F.col("run") == i, F.col("rho"))).alias(f"rho{i}") for i in range(n)])
            met = met.select("qid", "pid", "dist2", F.element_at(F.sort_array(F.array(*[f"rho{i}" for i in range(n)])), need).alias("score")).where(F.col("score") <= depth)
            best = settle(met.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("score", "pid"))).where(F.col("rank") <= k), "best")
            ready = best.groupBy("qid").agg(F.count("*").alias("n")).where(F.lit(depth >= total) | (F.col("n") >= min(k, total))).select("qid")
        else:
            best = settle(topk.per_group(met, k, ["qid"]), "best")
            tau = reduce(F.least, [F.coalesce(F.col(f"g{i}") / norms[i], F.lit(float("inf"))) for i in range(n)])
            reached = best.groupBy("qid").agg(F.max("dist2").alias("far"), F.count("*").alias("n")).join(small(ranges.select("qid", tau.alias("tau")), plan), "qid")
            ready = reached.where(F.lit(depth >= total) | ((F.col("n") >= k) & (F.sqrt(F.col("far").cast("double")) < F.col("tau") * (1 - 1e-9)))).select("qid")
        ready, _ = held(ready, plan)
        done = best.join(small(ready, plan), "qid", "left_semi")
        out = done if out is None else out.unionByName(done)
        open_, plan = held(open_.join(small(ready, plan), "qid", "left_anti"), plan)
        if depth >= total or open_.isEmpty():
            break
        # few queries read little more by a long step; it spares them rounds
        depth = min(total, guess if depth < guess else (2 if open_.count() > 1000 * n else 8) * depth)
    cols = ["qid", "pid", "dist2", F.sqrt("dist2").alias("dist"), "rank"]
    return out.select(*cols, "score") if stop == "majority" else out.select(*cols)


# -- other curves and hashing ---------------------------------------------------------------------------------------------
def build_hilbert(points: DataFrame, spec: PointSpec, **kw) -> CurveIndex:
    return CurveIndex.build(points, spec, vectors=shifts.diagonal(spec.d, spec.bits), curve="hilbert", **kw)


def hilbert_knn(q: DataFrame | Iterable[Sequence[int]], idx: CurveIndex, k: int, gamma: int | None = None) -> DataFrame:
    """d+1 fixed diagonal shifts on Hilbert keys, else as curve search."""
    return curve_knn(q, idx, k, gamma)


def build_diagonal(points: DataFrame, spec: PointSpec, **kw) -> CurveIndex:
    return CurveIndex.build(points, spec, vectors=shifts.diagonal(spec.d, spec.bits), **kw)


def lsh_knn(q: DataFrame, points: DataFrame, spec: PointSpec, k: int, width: float, tables: int = 4, seed: int = 42) -> DataFrame:
    """Random-projection hashing of pyspark.ml for many dimensions: candidates share a bucket in some table, then exact distances."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH, VectorAssembler

    left = VectorAssembler(inputCols=spec.queries, outputCol="v").transform(q.select("qid", *spec.queries))
    right = VectorAssembler(inputCols=spec.coords, outputCol="v").transform(points.select("pid", *spec.coords))
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=width, numHashTables=tables, seed=seed).fit(right)

    def keys(df: DataFrame, own: list[str]) -> DataFrame:
        return model.transform(df).select(*own, F.posexplode("h").alias("table", "cell"))

    pairs = keys(right, ["pid", *spec.coords]).join(keys(left, ["qid", *spec.queries]), ["table", "cell"])
    return answer(pairs.select("qid", "pid", _measure(spec).alias("dist2")).distinct(), k)

