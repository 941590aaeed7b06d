"""Inserts, deletes and upserts: touched buckets are written anew, then a new directory takes over.

Readers that hold an older handle keep seeing the older directory's buckets.  A bucket that outgrows ``MAX_GROWTH`` times the mean
calls for `compact`, which builds the runs again.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import _LOCAL, CurveIndex, keyed, settle, shared_folder, summarize_keys, write_keys
from .rank import leading

MAX_GROWTH = 4.0


def _keyed_rows(points: DataFrame, idx: CurveIndex) -> DataFrame:
    """Points with their keys in every run and their run's bucket table, null where the run has no bucket yet."""
    return keyed(points, idx.spec, idx.vectors, idx.curve).join(F.broadcast(idx.guide()), "run", "left")


def _placed(points: DataFrame, idx: CurveIndex) -> DataFrame:
    """Points -> a row for each run with its bucket: the first whose greatest key is not below the row's, else the last; 0 if there is none."""
    before = leading(lambda b: b["z_max"] < F.col("z"))
    at = _keyed_rows(points, idx).withColumn("_b", F.get("buckets", F.least(before, F.size("buckets") - 1)))
    return at.select("run", "z", "pid", *idx.spec.coords, *idx.spec.attrs, F.coalesce("_b.bucket", F.lit(0)).alias("bucket"))


def _homes(points: DataFrame, idx: CurveIndex) -> DataFrame:
    """(run, bucket) of all buckets that may hold these points: equal keys may lie in several."""
    from_, to = leading(lambda b: b["z_max"] < F.col("z")), leading(lambda b: b["z_min"] <= F.col("z"))
    held = _keyed_rows(points, idx).where("size(buckets) > 0")
    return held.select("run", F.explode(F.slice("buckets", from_ + 1, F.greatest(to - from_, F.lit(0)))).alias("_b")).select("run", F.col("_b.bucket").alias("bucket"))


def _of(ids: DataFrame, idx: CurveIndex) -> DataFrame:
    """The points of these pids, read from one run."""
    return idx.base().join(ids, "pid", "left_semi")


def _rewrite(idx: CurveIndex, touched: DataFrame, rows: DataFrame) -> CurveIndex:
    """rows: all rows of the touched (run, bucket)s as they should be. One shuffle of those buckets alone."""
    # a fresh number, not the next: two updates of one handle give two generations beside each other
    spark, spec, turn = idx.spark, idx.spec, 1 + uuid.uuid4().int % (2**31 - 2)
    cols = ["run", "bucket", "z", "pid", *spec.coords, *spec.attrs]
    sorted_ = rows.select(*cols).repartition("run", "bucket").sortWithinPartitions("run", "bucket", "z", "pid")
    numbered = sorted_.withColumn("ord", F.monotonically_increasing_id().bitwiseAND(F.lit(_LOCAL))).withColumn("version", F.lit(turn))
    numbered.write.mode("append").partitionBy("version", "run", "bucket").parquet(f"{idx.path}/rows")
    fresh = summarize_keys(write_keys(idx.all_rows().where(F.col("version") == turn), idx.path, turn))
    kept = idx.directory.join(touched, ["run", "bucket"], "left_anti").select(fresh.columns)
    kept.unionByName(fresh).coalesce(1).write.parquet(f"{idx.path}/directory/{turn:06d}")
    return CurveIndex.load(spark, idx.path, spec, idx.vectors, turn, idx.curve)


def insert(idx: CurveIndex, points: DataFrame) -> CurveIndex:
    """Add points (pid, y.., attrs) to every run, empty ones too; returns the handle of the new generation."""
    fresh = _placed(points, idx)
    touched = settle(fresh.select("run", "bucket").distinct(), "touched")
    old = idx.rows.join(F.broadcast(touched), ["run", "bucket"], "left_semi")
    cols = ["run", "bucket", "z", "pid", *idx.spec.coords, *idx.spec.attrs]
    return _rewrite(idx, touched, old.select(*cols).unionByName(fresh.select(*cols)))


def delete(idx: CurveIndex, ids: DataFrame) -> CurveIndex:
    """Remove the rows whose pid is in ids(pid). Run 0 tells their cells; their keys in the other runs tell which buckets to write anew."""
    gone = ids.select("pid").distinct()
    touched = settle(_homes(_of(gone, idx), idx).distinct(), "touched")
    left = idx.rows.join(F.broadcast(touched), ["run", "bucket"], "left_semi").join(gone, "pid", "left_anti")
    return _rewrite(idx, touched, left)


def upsert(idx: CurveIndex, points: DataFrame) -> CurveIndex:
    """Replace the rows of these pids and add those that are new, in one rewrite."""
    gone = points.select("pid").distinct()
    fresh = _placed(points, idx)
    touched = settle(_homes(_of(gone, idx), idx).union(fresh.select("run", "bucket")).distinct(), "touched")
    left = idx.rows.join(F.broadcast(touched), ["run", "bucket"], "left_semi").join(gone, "pid", "left_anti")
    cols = ["run", "bucket", "z", "pid", *idx.spec.coords, *idx.spec.attrs]
    return _rewrite(idx, touched, left.select(*cols).unionByName(fresh.select(*cols)))


def needs_compaction(idx: CurveIndex) -> bool:
    row = idx.directory.agg(F.max("n").alias("top"), F.avg("n").alias("mean")).first()
    return bool(row.mean) and row.top > MAX_GROWTH * row.mean


def compact(idx: CurveIndex, buckets: int | None = None) -> CurveIndex:
    """Build the runs again from the rows that count now, with even buckets."""
    return CurveIndex.build(idx.base(), idx.spec, vectors=idx.vectors, buckets=buckets, curve=idx.curve, path=f"{shared_folder(idx.spark)}/index-{uuid.uuid4().hex}")
