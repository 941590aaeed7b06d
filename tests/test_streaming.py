"""Streams over small files."""

import pytest
from pyspark.sql import functions as F

from curveknn.functions.grid import PointSpec
from curveknn.operators.index import CurveIndex
from curveknn.streaming import stream

SPEC = PointSpec(2, 10)
SCHEMA = "pid long, y1 long, y2 long, op string"


@pytest.fixture
def folder(spark, tmp_path):
    spark.createDataFrame([(i, i * 13 % 1000, i * 29 % 1000, "insert") for i in range(100, 160)], SCHEMA).write.parquet(str(tmp_path / "in"))
    return tmp_path


def test_updates_and_queries(spark, folder):
    base = spark.createDataFrame([(i, i * 13 % 1000, i * 29 % 1000) for i in range(100)], "pid long, y1 long, y2 long")
    holder = stream.IndexHolder(CurveIndex.build(base, SPEC, alpha=1, buckets=3))
    arriving = spark.readStream.schema(SCHEMA).parquet(str(folder / "in"))
    stream.apply_updates(arriving, holder, str(folder / "c1")).awaitTermination()
    assert holder.index.base().count() == 160
    before = holder.index
    holder.apply(arriving.sparkSession.read.parquet(str(folder / "in")), holder.done)  # a repeated batch
    assert holder.index is before
    again = stream.IndexHolder(CurveIndex.load(spark, before.path, SPEC, before.vectors))  # a restarted driver
    assert again.done == holder.done and again.index.base().count() == 160
    again.apply(spark.read.parquet(str(folder / "in")), again.done)
    assert again.index.base().count() == 160
    holder.apply(spark.createDataFrame([(5, 0, 0, "delete"), (6, 1, 1, "upsert")], SCHEMA), 99)
    assert holder.index.base().where("pid = 5").count() == 0 and holder.index.base().where("pid = 6 and y1 = 1").count() == 1
    got = []
    asked = arriving.select(F.col("pid").alias("qid"), F.col("y1").alias("x1"), F.col("y2").alias("x2"))
    stream.knn(asked, holder, 2, lambda df, i: got.append(df.count()), str(folder / "c2")).awaitTermination()
    assert sum(got) == 120


def test_windows_and_state(spark, folder):
    rows = spark.createDataFrame([(1, 10, 10, "2024-01-01 00:00:00", 7), (2, 1, 1, "2024-01-01 05:00:00", 7), (3, 5, 5, "2024-01-02 01:00:00", 8), (3, 5, 5, "2024-01-02 01:00:00", 8)], "pid long, y1 long, y2 long, at string, user long").withColumn("ts", F.to_timestamp("at")).drop("at")
    rows.write.parquet(str(folder / "ev"))

    def src():
        return spark.readStream.schema(rows.schema).parquet(str(folder / "ev"))

    def drain(df, name, mode):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", str(folder / name)).start()
        q.awaitTermination()
        return spark.table(name)

    w = drain(stream.windowed_nearest(src(), (0, 0), ["y1", "y2"], "ts"), "w", "complete")
    assert {(r.pid, r.dist2, r.n) for r in w.collect()} == {(2, 2, 2), (3, 50, 2)}
    s = drain(stream.session_nearest(src(), (0, 0), ["y1", "y2"], "ts", "user"), "s", "complete")
    assert s.count() == 3
    assert drain(stream.dedup_events(src(), "pid", "ts"), "u", "append").count() == 3
    b = drain(stream.best_so_far(src(), (0, 0), ["y1", "y2"], "user"), "b", "update")
    assert {r.user: r.pid for r in b.collect()} == {7: 2, 8: 3}
