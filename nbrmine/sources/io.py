"""Reading points in other formats, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

POINT_SCHEMA = "oid long, feature string, x double, y double"


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = POINT_SCHEMA, **options) -> DataFrame:
    """Points from csv, json, orc, parquet or a table, with an explicit schema (nothing is inferred)."""
    if fmt == "table":
        return spark.table(path).select("oid", "feature", "x", "y")
    return spark.read.format(fmt).options(**options).schema(schema).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", *, partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    df.write.format(fmt).mode(mode).partitionBy(*partition_by).save(path)


def write_bucketed(hashed: DataFrame, name: str, buckets: int) -> None:
    """Hashed cells as a table bucketed by cell: joins on the cell need no exchange, for every smaller distance."""
    hashed.write.bucketBy(buckets, "cx", "cy").sortBy("cx", "cy", "x").mode("overwrite").saveAsTable(name)


def force(df: DataFrame) -> None:
    """Runs the whole plan and drops the rows."""
    df.write.format("noop").mode("overwrite").save()
