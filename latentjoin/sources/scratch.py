"""The folder that driver and executors share, and tables kept there between jobs."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``; on one machine, where none is named, a folder beside the warehouse."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Written as Parquet and read again: later jobs read the files, whichever executor is lost."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def mounted(spark: SparkSession) -> str | None:
    """The shared folder as a path that every machine can map files from, or None where it is an object store or the like."""
    named = shared_dir(spark)
    if named.startswith("file:"):
        return "/" + named.removeprefix("file:").lstrip("/")
    if named.startswith("/") and str(spark._jsc.hadoopConfiguration().get("fs.defaultFS")).startswith("file:"):
        return named
    return None
