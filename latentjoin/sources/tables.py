"""Scans with column pruning, and sinks for factor tables, layouts and models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc")


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, kind: str = "parquet", schema=None) -> DataFrame:
    """A table of a folder; only ``columns`` are read. Text formats need a schema, so that no pass is spent on inference."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind!r}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.schema(schema) if schema is not None else spark.read
    if kind == "csv":
        reader = reader.option("header", True)
    df = getattr(reader, kind)(f"{folder}/{name}.{kind}")
    return df.select(*columns) if columns else df


def save(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    """Write a table in one of the formats, partitioned by columns if wished."""
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", True)
    getattr(writer.partitionBy(*by) if by else writer, kind)(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A bucketed and sorted table: joins on the key with another table of as many buckets need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
