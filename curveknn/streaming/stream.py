"""Streams of points into an index and of query points against one."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import update
from ..operators.index import CurveIndex
from ..operators.knn import curve_knn


class IndexHolder:
    """The current generation of an index that a stream updates.

    Each batch ends with a mark beside the index: batch number and generation.  A holder starts from the last mark, and batches up to it are
    skipped, so neither a retry nor a restart of the driver applies a batch twice; a generation without its mark is never read.
    ``name`` tells apart several streams into one index.
    """

    def __init__(self, index: CurveIndex, name: str = "stream"):
        self.index, self.marks, self.done = index, f"{index.path}/marks/{name}", -1
        spark = index.spark
        at = spark._jvm.org.apache.hadoop.fs.Path(self.marks)
        if at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at):
            last = spark.read.schema("generation int, batch long").parquet(self.marks).orderBy(F.desc("batch")).first()
            if last:
                self.done = last.batch
                self.index = CurveIndex.load(spark, index.path, index.spec, index.vectors, last.generation, index.curve)

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        """batch: points with op 'insert' (default), 'upsert' or 'delete'."""
        if batch_id <= self.done:
            return
        index, cols = self.index, ["pid", *self.index.spec.coords, *self.index.spec.attrs]
        batch = batch.persist()
        try:
            if not batch.isEmpty():
                if "op" not in batch.columns:
                    index = update.insert(index, batch.select(*cols))
                else:
                    ops = {r.op for r in batch.select("op").distinct().limit(3).collect()}
                    for op, act in (("delete", update.delete), ("upsert", update.upsert), ("insert", update.insert)):
                        if op in ops:
                            rows = batch.where(F.col("op") == op)
                            index = act(index, rows.select("pid") if op == "delete" else rows.select(*cols))
        finally:
            batch.unpersist()
        if index is not self.index:
            mark = index.spark.createDataFrame([(index.generation,)], "generation int").coalesce(1)
            mark.write.mode("overwrite").parquet(f"{self.marks}/batch={batch_id}")
        self.index, self.done = index, batch_id


def apply_updates(stream: DataFrame, holder: IndexHolder, checkpoint: str, once: bool = True):
    """Start a query that applies each micro-batch to the holder's index."""
    writer = stream.writeStream.option("checkpointLocation", checkpoint).foreachBatch(holder.apply)
    return writer.trigger(availableNow=True).start() if once else writer.start()


def knn(stream: DataFrame, index: CurveIndex | IndexHolder, k: int, sink: Callable[[DataFrame, int], None], checkpoint: str, once: bool = True):
    """Nearest neighbours of each arriving query point (qid, x..); ranks need no state beyond their batch."""
    def each(batch: DataFrame, batch_id: int) -> None:
        now = index.index if isinstance(index, IndexHolder) else index
        sink(curve_knn(batch, now, k), batch_id)

    writer = stream.writeStream.option("checkpointLocation", checkpoint).foreachBatch(each)
    return writer.trigger(availableNow=True).start() if once else writer.start()


def windowed_nearest(stream: DataFrame, point: tuple[int, ...], coords: list[str], time: str, window: str = "1 day", watermark: str = "2 hours", slide: str | None = None) -> DataFrame:
    """The nearest row to a point in each event-time window; rows later than the watermark are dropped."""
    d2 = sum(((F.col(c) - F.lit(int(v))) * (F.col(c) - F.lit(int(v))) for c, v in zip(coords, point, strict=True)), F.lit(0).cast("long"))
    span = F.window(time, window, slide) if slide else F.window(time, window)
    got = stream.withWatermark(time, watermark).groupBy(span.alias("w")).agg(F.min(F.struct(d2.alias("dist2"), "pid")).alias("m"), F.count("*").alias("n"))
    return got.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.col("m.pid").alias("pid"), F.col("m.dist2").alias("dist2"), "n")


def session_nearest(stream: DataFrame, point: tuple[int, ...], coords: list[str], time: str, user: str, gap: str = "30 minutes", watermark: str = "2 hours") -> DataFrame:
    """The same for each session of each user."""
    d2 = sum(((F.col(c) - F.lit(int(v))) * (F.col(c) - F.lit(int(v))) for c, v in zip(coords, point, strict=True)), F.lit(0).cast("long"))
    got = stream.withWatermark(time, watermark).groupBy(user, F.session_window(time, gap).alias("w")).agg(F.min(F.struct(d2.alias("dist2"), "pid")).alias("m"), F.count("*").alias("n"))
    return got.select(user, F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.col("m.pid").alias("pid"), F.col("m.dist2").alias("dist2"), "n")


def dedup_events(stream: DataFrame, key: str, time: str, watermark: str = "2 hours") -> DataFrame:
    return stream.withWatermark(time, watermark).dropDuplicatesWithinWatermark([key])


def best_so_far(stream: DataFrame, point: tuple[int, ...], coords: list[str], user: str) -> DataFrame:
    """Each user's nearest row so far, kept as state: (user, pid, dist2), a row whenever it improves."""
    d2 = sum(((F.col(c) - F.lit(int(v))) * (F.col(c) - F.lit(int(v))) for c, v in zip(coords, point, strict=True)), F.lit(0).cast("long"))
    rows = stream.select(F.col(user).cast("long").alias("user"), F.col("pid").cast("long").alias("pid"), d2.alias("dist2"))

    def step(key, batches, state):
        best = state.get if state.exists else None
        before = best
        for b in batches:
            for pid, d in zip(b["pid"].tolist(), b["dist2"].tolist()):
                if best is None or (d, pid) < (best[1], best[0]):
                    best = (pid, d)
        state.update(best)
        if best != before:
            yield pd.DataFrame({"user": [key[0]], "pid": [best[0]], "dist2": [best[1]]})

    return rows.groupBy("user").applyInPandasWithState(step, "user long, pid long, dist2 long", "pid long, dist2 long", "update", "NoTimeout")
