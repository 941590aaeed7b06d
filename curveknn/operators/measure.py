"""Accuracy and cost of answers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.grid import PointSpec
from .index import CurveIndex


def ratio(approx: DataFrame, exact: DataFrame, k: int | None = None) -> DataFrame:
    """(qid, ratio): the k-th distance found over the true one; 1 where both are 0, null where the truth has fewer than k rows.

    k None: each query's last rank. An approximate answer that is too short gives null as well.
    """
    def last(df: DataFrame, name: str) -> DataFrame:
        use = df if k is None else df.where(F.col("rank") == k)
        return use.groupBy("qid").agg(F.max("dist2").alias(name))

    both = last(exact, "true2").join(last(approx, "found2"), "qid", "left")
    value = F.when((F.col("true2") == 0) & (F.col("found2") == 0), 1.0).otherwise(F.sqrt("found2") / F.sqrt(F.nullif(F.col("true2"), F.lit(0))))
    return both.select("qid", value.alias("ratio"))


def ratio_summary(ratios: DataFrame, by: list[str] | None = None) -> DataFrame:
    return ratios.groupBy(*(by or [])).agg(
        F.count("ratio").alias("n"), F.round(F.avg("ratio"), 6).alias("mean"), F.round(F.percentile("ratio", F.lit(0.05)), 6).alias("p5"), F.round(F.percentile("ratio", F.lit(0.95)), 6).alias("p95"), F.round(F.max("ratio"), 6).alias("worst")
    )


def within_factor(ratios: DataFrame, c: float) -> DataFrame:
    return ratios.select("qid", (F.col("ratio") <= c).alias("within"))


def recall(approx: DataFrame, exact: DataFrame) -> DataFrame:
    hit = exact.select("qid", "pid").join(approx.select("qid", "pid").withColumn("hit", F.lit(1)), ["qid", "pid"], "left")
    return hit.groupBy("qid").agg((F.count("hit") / F.count("*")).alias("recall"))


def touched(spans: DataFrame, idx: CurveIndex) -> DataFrame:
    """spans(qid, run, p_from, p_to) -> buckets (files), blocks and rows that a scan of them reads, by query: the observed counterpart of page reads."""
    from .rank import blocks_read, located

    met = located(spans, idx).withColumn("blocks", blocks_read())
    return met.groupBy("qid").agg(F.countDistinct("run", "bucket").alias("buckets"), F.sum("blocks").alias("blocks"), F.sum(F.col("o2") - F.col("o1") + 1).alias("rows_read"))


def certificate_rate(verdicts: DataFrame) -> DataFrame:
    """verdicts(qid, certified) with a row or more for each query."""
    return verdicts.groupBy("qid").agg(F.max("certified").alias("c")).agg(F.round(F.avg(F.col("c").cast("int")), 6).alias("rate"), F.count("*").alias("n"))


def false_positives(flags: DataFrame, idx: CurveIndex) -> DataFrame:
    """For each query and run: rows of the key interval, those inside the box, and those outside it."""
    from .rank import scan

    spec = idx.spec
    keep = flags.select("qid", "run", F.col("p_lo").alias("p_from"), F.col("p_hi").alias("p_to"), *[f"{s}{j}" for s in ("lo", "hi") for j in range(1, spec.d + 1)])
    rows = scan(keep, idx)
    inside = F.lit(True)
    for j, (c, v) in enumerate(zip(spec.coords, idx.shift_of_run()), 1):
        inside &= (F.col(c) + v).between(F.col(f"lo{j}"), F.col(f"hi{j}"))
    return rows.groupBy("qid", "run").agg(F.count("*").alias("l"), F.count_if(inside).alias("in_box"), F.count_if(~inside).alias("false_positives"))


def plan_facts(df: DataFrame) -> str:
    """What the optimizer made of a statement: predicates in the scan, pruning by partitions, and how sides are joined."""
    text = df._jdf.queryExecution().executedPlan().toString()
    pushed = sorted({p for line in text.split("PushedFilters: [")[1:] for p in line.split("]")[0].split(", ") if p and "IsNotNull" not in p and "ord" not in p})
    facts = [f"pushed {', '.join(pushed) or 'nothing'}"]
    facts += [what for what, mark in (("partitions pruned", "dynamicpruning"), ("nested loop", "NestedLoop"), ("broadcast join", "BroadcastHashJoin"), ("merge join", "SortMergeJoin")) if mark in text]
    return "; ".join(facts)


def candidate_counts(c: DataFrame) -> DataFrame:
    """Rows met by each query, and distinct points among them."""
    return c.groupBy("qid").agg(F.count("*").alias("met"), F.countDistinct("pid").alias("points"))


def space(idx: CurveIndex) -> DataFrame:
    """Rows and key range of each run; the copies grow linearly in the number of runs."""
    return idx.directory.groupBy("run").agg(F.sum("n").alias("n_rows"), F.count("*").alias("buckets"))


def stored_bytes(idx: CurveIndex) -> int:
    """Bytes of the index's files, by Hadoop's own summary."""
    path = idx.spark._jvm.org.apache.hadoop.fs.Path(f"{idx.path}/rows")
    return int(path.getFileSystem(idx.spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength())


def doubling_constant(points: DataFrame, spec: PointSpec, centres: DataFrame, radius: int) -> float:
    """Largest ratio of rows within twice a radius to rows within it, over sample centres(qid, x..)."""
    from ..functions import metric
    from .rank import query_blocks

    d2 = metric.dist2([F.col(x) for x in spec.queries], [F.col(y) for y in spec.coords])
    parts = []
    for part in query_blocks(centres):
        near = points.crossJoin(F.broadcast(part)).withColumn("d2", d2).where(F.col("d2") <= 4 * radius * radius)
        parts.append(near.groupBy("qid").agg(F.count("*").alias("wide"), F.count_if(F.col("d2") <= radius * radius).alias("narrow")))
    return reduce(DataFrame.unionByName, parts).where("narrow > 0").agg(F.max(F.col("wide") / F.col("narrow")).alias("v")).first().v or 0.0
