"""Point and query tables from views and files, results to files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession

from ..functions.grid import PointSpec, to_cells


def points_from_view(spark: SparkSession, view: str, pid: str, cells: list[Column], attrs: tuple[str, ...] = (), on_null: str = "error") -> DataFrame:
    return to_cells(spark.table(view), pid, cells, attrs, on_null)


def read_queries(spark: SparkSession, path: str, spec: PointSpec, fmt: str = "parquet") -> DataFrame:
    """Query points (qid, x1..xd) from parquet, csv (with header), json or orc, with the schema given rather than inferred."""
    schema = "qid long, " + ", ".join(f"{x} long" for x in spec.queries)
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_result(result: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None) -> None:
    writer = result.write.format(fmt).mode("overwrite")
    (writer.partitionBy(*by) if by else writer).save(path)
