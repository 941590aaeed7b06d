"""Curve runs: shifted copies of a point table, each sorted by its own key, cut into buckets, with a small directory.

Layout on disk: ``rows/version=v/run=r/bucket=b`` in Parquet, rows (z, pid, y1..yd, attrs, ord) sorted by (z, pid); ``ord`` counts
the rows of a written partition.  ``keys`` holds each block's sorted keys as one array, ``fences`` each bucket's blocks with their last keys; with
them a position is found by two joins that keep one row a probe.  ``directory/NNNNNN`` names for each (run, bucket) the version that counts, its key range, size and
first ord.  Updates write new versions of the touched buckets and then a new directory, so readers of the old one are not disturbed.
"""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterable
from contextlib import contextmanager
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import shifts as shift_vectors
from ..functions import zorder
from ..functions.grid import PointSpec

#: Rows of a block, a power of two; a window of 2*gamma+1 rows touches two or three blocks.
BLOCK_BITS = 9
#: The directory is broadcast with queries; beyond this many buckets build with larger ones.
MAX_BUCKETS = 1_000_000
_LOCAL = (1 << 33) - 1


def shared_folder(spark: SparkSession) -> str:
    """Where the driver and all executors see the same files: spark.checkpoint.dir, or a local folder where it is unset (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    return found.rstrip("/") if found else _local_folder()


@cache
def _local_folder() -> str:
    made = tempfile.mkdtemp(prefix="runs-")
    atexit.register(shutil.rmtree, made, ignore_errors=True)
    return made


def settle(df: DataFrame, name: str = "step") -> DataFrame:
    """Write an intermediate result to the shared folder and read it back: later plans start from files, which keeps them small and
    survives lost executors. The application's folder may be deleted once it has ended."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/steps-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: A statement's shuffle files go when it ends; else they lie there until the driver collects garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_dropped(spark: SparkSession):
    """Statements within leave no shuffle files behind; for those that write what later plans read."""
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)


#: Columns of a run that hardly repeat: a dictionary of them is tried and given up for each file.
DISTINCT = {f"parquet.enable.dictionary#{c}": "false" for c in ("z", "pid", "ord")}

#: Bytes of input a core below which files are cut too coarsely for all cores to read them.
LEAST = 4 << 20


def spread(points: DataFrame) -> DataFrame:
    """A small input dealt over all cores: its files may be a split or two, which would make all keys. A large one as it is."""
    cores = points.sparkSession.sparkContext.defaultParallelism
    known = int(str(points._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return points.repartition(cores) if known <= cores * LEAST else points


def shift_array(vectors: list[tuple[int, ...]]) -> Column:
    """All runs with their shifts as one literal array of structs; exploding it reads the points once for all runs."""
    return F.array(*[F.struct(F.lit(i).alias("run"), *[F.lit(v).cast("long").alias(f"v{j}") for j, v in enumerate(vec, 1)]) for i, vec in enumerate(vectors)])


def keyed(points: DataFrame, spec: PointSpec, vectors: list[tuple[int, ...]], curve: str = "z") -> DataFrame:
    """A row for each point and run, with its key in it; the coordinates stay as they are."""
    out = points.select(F.explode(shift_array(vectors)).alias("s"), "pid", *spec.coords, *spec.attrs)
    return with_key(out, spec, curve, [F.col(c) for c in spec.coords], "z").select(F.col("s.run").alias("run"), "z", "pid", *spec.coords, *spec.attrs)


def with_key(rows: DataFrame, spec: PointSpec, curve: str, cells: list[Column], into: str) -> DataFrame:
    """Add the key of cells in the run of the struct column ``s``: on a curve through the shifted grid, or ('line') along the run's direction."""
    vs = [F.col(f"s.v{j}") for j in range(1, spec.d + 1)]
    if curve == "line":
        return rows.withColumn(into, sum((c * v for c, v in zip(cells, vs)), F.lit(0).cast("long")))
    # shifted cells as columns of their own: the key refers to each many times
    moved = {f"_m{j}": c + v for j, (c, v) in enumerate(zip(cells, vs), 1)}
    return rows.withColumns(moved).withColumn(into, curve_key([F.col(m) for m in moved], spec, curve)).drop(*moved)


def line_key(spec: PointSpec, vectors: list[tuple[int, ...]]) -> Column:
    """Place of a point along the direction of the column ``run``, as `with_key` has it."""
    return sum((F.col(c) * v for c, v in zip(spec.coords, by_run(spec, vectors))), F.lit(0).cast("long"))


def by_run(spec: PointSpec, vectors: list[tuple[int, ...]]) -> list[Column]:
    """The vector of the column ``run``, axis by axis."""
    return [F.element_at(F.array(*[F.lit(v[j]).cast("long") for v in vectors]), F.col("run") + 1) for j in range(spec.d)]


def curve_key(cols: list[Column], spec: PointSpec, curve: str) -> Column:
    if curve == "hilbert":
        from ..functions import hilbert

        return hilbert.column(cols, spec.key_bits)
    return zorder.key(cols, spec.key_bits)


class CurveIndex:
    """Handle of a built index. ``rows`` and ``directory`` are plain DataFrames that any query can use."""

    def __init__(self, spark: SparkSession, spec: PointSpec, vectors: list[tuple[int, ...]], rows: DataFrame, directory: DataFrame, path: str | None = None, curve: str = "z", generation: int = 0, keys: DataFrame | None = None, fences: DataFrame | None = None):
        self.spark, self.spec, self.vectors, self.path, self.curve, self.generation = spark, spec, vectors, path, curve, generation
        self.rows, self.directory, self.keys, self.fences = rows, directory, keys, fences
        #: Set on views that read qualifying rows alone; positions count all rows there.
        self.whole: CurveIndex | None = None
        self._guide: DataFrame | None = None
        self._attrs: list[T.StructField] | None = None
        self._size: tuple[int, int] | None = None
        #: The bucket table as the driver holds it for searches of one point.
        self.held: dict | None = None

    # -- building ---------------------------------------------------------------------------------------------------------
    @classmethod
    def build(cls, points: DataFrame, spec: PointSpec, alpha: int | None = None, seed: int = 42, buckets: int | None = None, vectors: list[tuple[int, ...]] | None = None, path: str | None = None, curve: str = "z", rows: DataFrame | None = None) -> CurveIndex:
        """One range shuffle of narrow rows on (run, z, pid): equal keys may part between buckets, so no key makes a bucket too large.

        ``rows``: the points with a run and a key z of the caller's own, for orders other than the curve's.
        """
        spark = points.sparkSession
        vectors = vectors or shift_vectors.make(spec.d, spec.bits, shift_vectors.default_alpha(spec.d) if alpha is None else alpha, seed)
        n = min(buckets or int(spark.conf.get("spark.sql.shuffle.partitions")), MAX_BUCKETS)
        path = path or f"{shared_folder(spark)}/index-{uuid.uuid4().hex}"
        attrs = T.StructType([points.schema[a] for a in spec.attrs])
        if spec.attrs:
            spark.createDataFrame([(attrs.json(),)], "attrs string").coalesce(1).write.text(f"{path}/meta")
        points = spread(points)
        if rows is None and curve == "line":
            # keys that are a sum of products are cheaper to make again than to shuffle
            dealt = points.select(F.explode(F.array(*map(F.lit, range(len(vectors))))).alias("run"), "pid", *spec.coords, *spec.attrs)
            key = line_key(spec, vectors)
            dealt = dealt.repartitionByRange(n, F.col("run"), key, F.col("pid")).select("run", key.alias("z"), "pid", *spec.coords, *spec.attrs)
        else:
            dealt = keyed(points, spec, vectors, curve) if rows is None else rows.select("run", "z", "pid", *spec.coords, *spec.attrs)
            dealt = dealt.repartitionByRange(n, "run", "z", "pid")
        # the bucket is part of the order: the writer wants its partitions together and would sort all rows again
        sorted_ = dealt.withColumn("bucket", F.spark_partition_id()).sortWithinPartitions("run", "bucket", "z", "pid")
        numbered = sorted_.withColumn("ord", F.monotonically_increasing_id().bitwiseAND(F.lit(_LOCAL)))
        with shuffles_dropped(spark):
            numbered.withColumn("version", F.lit(0)).write.options(**DISTINCT).partitionBy("version", "run", "bucket").parquet(f"{path}/rows")
            out = cls._at(spark, spec, vectors, path, curve, 0, None, attrs.fields)
            keys = write_keys(out.all_rows(), path)
            summarize_keys(keys).coalesce(1).write.parquet(f"{path}/directory/{0:06d}")
        return cls._at(spark, spec, vectors, path, curve, 0, f"{path}/directory/{0:06d}", attrs.fields)

    @classmethod
    def _at(cls, spark, spec, vectors, path, curve, generation, directory, attrs=None) -> CurveIndex:
        out = cls(spark, spec, vectors, None, None, path, curve, generation)
        out._attrs = attrs
        if directory:
            key = out.key_type().simpleString()
            out.directory = spark.read.schema(f"version int, run int, bucket int, z_min {key}, z_max {key}, n long, ord_min long").parquet(directory)
            live = out.directory.select("version", "run", "bucket")
            # after updates, versions that no longer count are left out by the broadcast directory
            alive = lambda df: df if generation == 0 else df.join(F.broadcast(live), ["version", "run", "bucket"], "left_semi")
            out.rows = alive(out.all_rows())
            out.keys, out.fences = (alive(spark.read.schema(f"{kind}, version int, run int, bucket int").parquet(f"{path}/{name}")) for name, kind in (("keys", f"blk long, zs array<{out.key_type().simpleString()}>, o long"), ("fences", f"fences array<struct<blk:bigint,z_max:{out.key_type().simpleString()}>>")))
        return out

    def all_rows(self) -> DataFrame:
        out = self.spark.read.schema(self.row_schema()).parquet(f"{self.path}/rows")
        return out.withColumn("blk", F.shiftright("ord", BLOCK_BITS))

    def row_schema(self) -> T.StructType:
        fields = [T.StructField("z", self.key_type())] + [T.StructField(c, T.LongType()) for c in ("pid", *self.spec.coords)]
        return T.StructType([*fields, *self.attr_fields(), T.StructField("ord", T.LongType()), *[T.StructField(c, T.IntegerType()) for c in ("version", "run", "bucket")]])

    def attr_fields(self) -> list[T.StructField]:
        """As written at build: an index without rows has no file to tell them."""
        if self._attrs is None:
            self._attrs = T.StructType.fromJson(json.loads(self.spark.read.text(f"{self.path}/meta").first()[0])).fields if self.spec.attrs else []
        return self._attrs

    def key_type(self) -> T.DataType:
        if self.curve != "z" or zorder.fits(self.spec.d, self.spec.key_bits):
            return T.LongType()
        words = -(-self.spec.d * self.spec.key_bits // zorder.WORD)
        return T.StructType([T.StructField(f"w{i}", T.LongType()) for i in range(words)])

    @classmethod
    def load(cls, spark: SparkSession, path: str, spec: PointSpec, vectors: list[tuple[int, ...]], generation: int = 0, curve: str = "z") -> CurveIndex:
        return cls._at(spark, spec, vectors, path, curve, generation, f"{path}/directory/{generation:06d}")

    # -- views ------------------------------------------------------------------------------------------------------------
    @property
    def n_runs(self) -> int:
        return len(self.vectors)

    def only(self, runs: Iterable[int]) -> CurveIndex:
        """The same index seen through some of its runs."""
        keep = sorted(set(runs))
        rows, directory, keys, fences = (df.where(F.col("run").isin(keep)) for df in (self.rows, self.directory, self.keys, self.fences))
        out = CurveIndex(self.spark, self.spec, self.vectors, rows, directory, self.path, self.curve, self.generation, keys, fences)
        out.whole = self.whole and self.whole.only(keep)
        return out

    def where(self, condition: Column | str | Callable[[DataFrame], DataFrame]) -> CurveIndex:
        """A view that reads qualifying rows alone; nothing is written. Searches widen their neighbourhoods until enough rows qualify.

        A function of the rows may use more than a condition, such as a semi join with another table.
        """
        keep = condition if callable(condition) and not isinstance(condition, Column) else (lambda rows: rows.where(condition))
        out = CurveIndex(self.spark, self.spec, self.vectors, keep(self.rows), self.directory, self.path, self.curve, self.generation, self.keys, self.fences)
        out.whole = self.whole or self
        return out

    def subset(self, condition: Column | str) -> CurveIndex:
        """An index of the qualifying rows alone, written anew from the sorted runs without a shuffle of their order: for a predicate
        that many searches use."""
        place = Window.partitionBy("run", "bucket").orderBy("z", "pid")
        kept = self.rows.where(condition).drop("ord", "blk").withColumn("ord", (F.row_number().over(place) - 1).cast("long"))
        rows = settle(kept, "filtered").withColumn("blk", F.shiftright("ord", BLOCK_BITS))
        keys = settle(key_blocks(rows), "keys")
        return CurveIndex(self.spark, self.spec, self.vectors, rows, settle(summarize(rows).coalesce(1), "directory"), None, self.curve, self.generation, keys, settle(fence_posts(keys), "fences"))

    def shift_columns(self, axis_names: str = "s") -> list[Column]:
        return [F.col(f"{axis_names}.v{j}") for j in range(1, self.spec.d + 1)]

    def shift_of_run(self) -> list[Column]:
        """The shift of the column ``run`` on each axis."""
        return by_run(self.spec, self.vectors)

    def base(self) -> DataFrame:
        """The points themselves, from run 0 (or the first run there is)."""
        return self.rows.where(F.col("run") == 0).select("pid", *self.spec.coords, *self.spec.attrs)

    def guide(self) -> DataFrame:
        """A row for each run with its bucket table as an array. Written once."""
        if self.whole is not None:
            return self.whole.guide()
        if self._guide is None:
            self._guide = settle(self._make_guide().coalesce(1), "guide").where("run >= 0")
        return self._guide

    def size(self) -> tuple[int, int]:
        """Rows and buckets of a run, from the directory."""
        if self._size is None:
            row = self.directory.groupBy("run").agg(F.sum("n").alias("n"), F.count("*").alias("b")).agg(F.max("n").alias("n"), F.max("b").alias("b")).first()
            self._size = (row.n or 0, row.b or 0)
        return self._size

    def _make_guide(self) -> DataFrame:
        place = Window.partitionBy("run").orderBy("bucket")
        upto = F.sum("n").over(place)
        listed = self.directory.select("run", "bucket", "n", "z_min", "z_max", "ord_min", (upto - F.col("n")).alias("base"), upto.alias("end"))
        return listed.groupBy("run").agg(F.array_sort(F.collect_list(F.struct("bucket", "base", "end", "z_max", "ord_min", "z_min"))).alias("buckets"), F.sum("n").alias("total"))

    def positions(self) -> DataFrame:
        """Every row with its rank in its run."""
        place = Window.partitionBy("run").orderBy("bucket")
        listed = self.directory.select("run", "bucket", (F.sum("n").over(place) - F.col("n") - F.col("ord_min")).alias("_off"))
        return self.rows.join(F.broadcast(listed), ["run", "bucket"]).withColumn("pos", F.col("ord") + F.col("_off")).drop("_off")


def summarize(rows: DataFrame) -> DataFrame:
    out = rows.groupBy("run", "bucket") if "version" not in rows.columns else rows.groupBy("version", "run", "bucket")
    return out.agg(F.min("z").alias("z_min"), F.max("z").alias("z_max"), F.count("*").alias("n"), F.min("ord").alias("ord_min"))


def summarize_keys(keys: DataFrame) -> DataFrame:
    """The same from key blocks, which are a row for each block."""
    return keys.groupBy("version", "run", "bucket").agg(F.min(F.element_at("zs", 1)).alias("z_min"), F.max(F.element_at("zs", -1)).alias("z_max"), F.sum(F.size("zs")).alias("n"), F.min("o").alias("ord_min"))


def _bucket(rows: DataFrame) -> list[str]:
    return [c for c in ("version", "run", "bucket") if c in rows.columns]


def key_blocks(rows: DataFrame) -> DataFrame:
    """A row for each block: its sorted keys and its first ord."""
    return rows.groupBy(*_bucket(rows), "blk").agg(F.sort_array(F.collect_list("z")).alias("zs"), F.min("ord").alias("o"))


def fence_posts(keys: DataFrame) -> DataFrame:
    """A row for each bucket: its blocks in order, with their last keys."""
    return keys.groupBy(*_bucket(keys)).agg(F.sort_array(F.collect_list(F.struct("blk", F.element_at("zs", -1).alias("z_max")))).alias("fences"))


def write_keys(rows: DataFrame, path: str, version: int = 0) -> DataFrame:
    """Key blocks and fences of one version's rows; the written blocks are returned."""
    key_blocks(rows).write.mode("append").partitionBy("version", "run", "bucket").parquet(f"{path}/keys")
    schema = rows.select(F.lit(0).cast("long").alias("blk"), F.array("z").alias("zs"), F.col("ord").alias("o"), "version", "run", "bucket").schema
    written = rows.sparkSession.read.schema(schema).parquet(f"{path}/keys").where(F.col("version") == version)
    fence_posts(written).write.mode("append").partitionBy("version", "run", "bucket").parquet(f"{path}/fences")
    return written
