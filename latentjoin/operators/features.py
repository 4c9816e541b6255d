"""Features over a user's history."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def decay(age_days: Column, tau: float) -> Column:
    return F.exp(-age_days / tau)


def running(df: DataFrame, by: str, order: list[str], value: str) -> DataFrame:
    """Adds the running sum and count of a user's strengths, the one before, and the position."""
    ordered = W.partitionBy(by).orderBy(*order)
    upto = ordered.rowsBetween(W.unboundedPreceding, 0)
    return df.withColumn("total", F.sum(value).over(upto)).withColumn("seen", F.count("*").over(upto)).withColumn("before", F.lag(value).over(ordered)).withColumn("place", F.row_number().over(ordered))


def history_map(inter: DataFrame) -> DataFrame:
    """``user, history``: a map from item to strength; for bounded histories."""
    return inter.groupBy("user").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("item", "rating")))).alias("history"))
