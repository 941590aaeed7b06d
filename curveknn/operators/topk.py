"""The k first rows of each group."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def per_group(df: DataFrame, k: int, by: list[str], ties: str = "row_number") -> DataFrame:
    """By (dist2, pid); ties='rank' keeps rows as far as the k-th too. Spark cuts each task's rows to k a group before it shuffles."""
    if ties == "rank":
        place = F.rank().over(Window.partitionBy(*by).orderBy("dist2"))
    else:
        place = F.row_number().over(Window.partitionBy(*by).orderBy("dist2", "pid"))
    return df.withColumn("rank", place).where(F.col("rank") <= k)


def by_aggregate(df: DataFrame, k: int, by: list[str]) -> DataFrame:
    """The same rows through an aggregate: each task cuts to k a group first, then the short lists are merged and cut.

    One row for each group reaches the last step, with a list of at most k entries a task.
    """
    task = df.withColumn("_task", F.spark_partition_id())
    local = per_group(task, k, [*by, "_task"])
    lists = local.groupBy(*by).agg(F.slice(F.array_sort(F.collect_list(F.struct("dist2", "pid"))), 1, k).alias("best"))
    return lists.select(*by, F.posexplode("best").alias("at", "e")).select(*by, "e.pid", "e.dist2", (F.col("at") + 1).alias("rank"))
