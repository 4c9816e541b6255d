"""Joins that Spark has no operator for, as compositions of its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """``left`` with the latest ``value`` of ``right`` at or before ``on``: both sides in one ordered pass by key, no range join."""
    a = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(dict(right.dtypes)[value]))
    b = right.select(by, on, F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    # at equal times the right side comes first; of several right rows the largest value is the last
    upto = W.partitionBy(by).orderBy(on, "_side", F.col("_v").asc_nulls_first()).rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(upto)).where("_side = 1").select(*left.columns, value)


def within(left: DataFrame, right: DataFrame, by: str, on: str, gap: int) -> DataFrame:
    """Pairs of one key with ``right`` at most ``gap`` before ``left`` (whole numbers): buckets of the gap's width make it an equi-join."""
    width = gap + 1
    a = left.select(by, F.col(on).alias("left_at"), F.explode(F.array(F.floor(F.col(on) / width), F.floor(F.col(on) / width) - 1)).alias("_b"))
    b = right.select(by, F.col(on).alias("right_at"), F.floor(F.col(on) / width).alias("_b"))
    return a.join(b, [by, "_b"]).where((F.col("right_at") <= F.col("left_at")) & (F.col("left_at") - F.col("right_at") <= gap)).select(by, "left_at", "right_at")
