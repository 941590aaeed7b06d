"""Point sets on the given tables, on integer grids, with the same definitions as SQL text for DuckDB."""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..functions.grid import PointSpec


@dataclass(frozen=True)
class PointSet:
    """``spark`` and ``duck`` are SELECT statements over the table that give pid, y1..yd and the attributes."""

    name: str
    table: str
    spec: PointSpec
    spark: str
    duck: str
    extent: tuple[int, ...]

    def load(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        view = spark.read.parquet(f"{sf_dir}/{self.table}.parquet")
        return spark.sql(self.spark, src=view)


def _same(name: str, table: str, spec: PointSpec, body: str, extent: tuple[int, ...], duck: str | None = None) -> PointSet:
    return PointSet(name, table, spec, body.format(src="{src}"), (duck or body).format(src=table), extent)


ORDERS = _same(
    "orders2d", "orders", PointSpec(2, 26, ("o_custkey", "o_orderstatus", "o_orderpriority")),
    "SELECT CAST(o_orderkey AS BIGINT) AS pid, CAST(round(o_totalprice * 100) AS BIGINT) AS y1, CAST(datediff(CAST(o_orderdate AS DATE), DATE '1995-01-01') AS BIGINT) * 20000 AS y2, o_custkey, o_orderstatus, o_orderpriority FROM {src}",
    (50_000_000, 48_600_000),
    "SELECT CAST(o_orderkey AS BIGINT) AS pid, CAST(round(o_totalprice * 100) AS BIGINT) AS y1, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) * 20000 AS y2, o_custkey, o_orderstatus, o_orderpriority FROM {src}",
)
EVENTS = _same(
    "events2d", "events", PointSpec(2, 23, ("event_type", "user_id", "props")),
    "SELECT CAST(event_id AS BIGINT) AS pid, CAST(round(value * 100) AS BIGINT) * 50 AS y1, CAST(floor(unix_micros(CAST(ts AS TIMESTAMP)) / 1000000) AS BIGINT) - 1704067200 AS y2, event_type, user_id, props FROM {src}",
    (1_200_000, 2_590_000),
    "SELECT CAST(event_id AS BIGINT) AS pid, CAST(round(value * 100) AS BIGINT) * 50 AS y1, CAST(floor(epoch_us(CAST(ts AS TIMESTAMP)) / 1000000) AS BIGINT) - 1704067200 AS y2, event_type, user_id, props FROM {src}",
)
LINEITEM = _same(
    "lineitem2d", "lineitem", PointSpec(2, 24, ("l_returnflag", "l_linestatus")),
    "SELECT ((CAST(l_orderkey AS BIGINT) * 8 + l_linenumber) * 100003 + l_partkey) * 10007 + l_suppkey AS pid, CAST(round(l_extendedprice * 100) AS BIGINT) AS y1, CAST(l_quantity AS BIGINT) * 200000 AS y2, l_returnflag, l_linestatus FROM {src}",
    (10_400_000, 10_000_000),
)
PART = _same("part2d", "part", PointSpec(2, 18, ("p_brand", "p_name")), "SELECT CAST(p_partkey AS BIGINT) AS pid, CAST(round(p_retailprice * 100) AS BIGINT) AS y1, CAST(p_size AS BIGINT) * 200 AS y2, p_brand, p_name FROM {src}", (100_000, 10_000))
CUSTOMER = _same("customer1d", "customer", PointSpec(1, 21, ("c_mktsegment", "c_nationkey")), "SELECT CAST(c_custkey AS BIGINT) AS pid, CAST(round(c_acctbal * 100) AS BIGINT) + 200000 AS y1, c_mktsegment, c_nationkey FROM {src}", (1_200_000,))
SUPPLIER = _same("supplier1d", "supplier", PointSpec(1, 21, ("s_nationkey",)), "SELECT CAST(s_suppkey AS BIGINT) AS pid, CAST(round(s_acctbal * 100) AS BIGINT) + 200000 AS y1, s_nationkey FROM {src}", (1_200_000,))
DOCS = _same("docs2d", "documents", PointSpec(2, 20, ("lang", "source")), "SELECT CAST(doc_id AS BIGINT) AS pid, CAST(n_chars AS BIGINT) AS y1, (length(text) - length(replace(text, ' ', '')) + 1) * 6 AS y2, lang, source FROM {src}", (20_000, 20_000))


def embeddings(d: int) -> PointSet:
    cells = ", ".join(f"CAST(floor((CAST(embedding[{{i{i}}}] AS DOUBLE) + 1) * 32768) AS BIGINT) AS y{i + 1}" for i in range(d))
    spark = cells.format(**{f"i{i}": i for i in range(d)})
    duck = cells.format(**{f"i{i}": i + 1 for i in range(d)})
    head, tail = "SELECT CAST(vec_id AS BIGINT) AS pid, ", ", label FROM {src}"
    return PointSet(f"emb{d}", "embeddings", PointSpec(d, 17, ("label",)), head + spark + tail, head + duck + tail.format(src="embeddings"), (65_536,) * d)


def uniform_queries(ps: PointSet, m: int, seed: int = 1) -> list[tuple[int, ...]]:
    """m points (qid, x1..xd) uniform over the data space, the same integers for both engines."""
    r = random.Random(f"{seed}:{ps.name}")
    lo = 20_000 if ps.name.startswith("emb") else 0
    hi = [45_000] * ps.spec.d if lo else list(ps.extent)
    return [(i, *(r.randrange(lo, h) for h in hi)) for i in range(m)]


def edge_queries(ps: PointSet) -> list[tuple[int, ...]]:
    """Origin, top corner, outside on each side, and the far corner of the grid."""
    d, top = ps.spec.d, ps.spec.top
    return [(900, *(0,) * d), (901, *ps.extent), (902, *(-top,) * d), (903, *(3 * top,) * d), (904, *(top,) * d)]


def frame(spark: SparkSession, rows: list[tuple[int, ...]], d: int) -> DataFrame:
    return spark.createDataFrame(rows, "qid long, " + ", ".join(f"x{i} long" for i in range(1, d + 1)))
