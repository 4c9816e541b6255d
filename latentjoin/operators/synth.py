"""Generated interactions of any size that keep a base's item popularity and its ratings-per-user distribution."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latentjoin.operators.interactions import prefix_sums
from latentjoin.operators.split import draw

BITS = 32


def _cumulated(counts: DataFrame, value: str, weight: str) -> DataFrame:
    """``value, lo, hi`` with whole-number cumulated weights."""
    return prefix_sums(counts, value, weight).select(value, "lo", "hi")


def item_distribution(inter: DataFrame, factor: int = 6) -> DataFrame:
    """``item, lo, hi``: each item as ``factor`` clones (item * factor + k) of its count, so that probabilities are split evenly."""
    if factor < 1:
        raise ValueError("factor must be at least 1")
    counts = inter.groupBy("item").agg(F.count("*").alias("w"))
    clones = counts.select("item", "w", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))).alias("k")).select((F.col("item") * factor + F.col("k")).alias("item"), "w")
    return _cumulated(clones, "item", "w")


def activity_distribution(inter: DataFrame) -> DataFrame:
    """``cnt, lo, hi``: users by their number of ratings."""
    return _cumulated(inter.groupBy("user").agg(F.count("*").alias("cnt")).groupBy("cnt").agg(F.count("*").alias("w")), "cnt", "w")


def cdf_lookup(draws: DataFrame, at: Column, cdf: DataFrame, value: str, buckets: int = 1024) -> DataFrame:
    """``draws`` with the value whose [lo, hi) holds ``at``: equal buckets of the range make the range join an equi-join.

    ``at`` is a whole number below the total weight. Interval rows are repeated for each bucket they touch, at most
    intervals + buckets rows, and the join side is chosen by size.
    """
    total = cdf.agg(F.max("hi").alias("total"))
    width = F.ceil(F.col("total") / buckets).cast("long")
    ranges = cdf.join(F.broadcast(total)).withColumn("b", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width)))).select("b", "lo", "hi", F.col(value).alias("_v"))
    placed = draws.withColumn("_at", at).join(F.broadcast(total.select(width.alias("_w")))).withColumn("_b", F.floor(F.col("_at") / F.col("_w")))
    found = placed.join(ranges, (F.col("_b") == F.col("b")) & (F.col("_at") >= F.col("lo")) & (F.col("_at") < F.col("hi")))
    return found.select(*draws.columns, F.col("_v").alias(value))


def scaled(bits: Column, total: Column) -> Column:
    """A 32-bit draw as a whole number below ``total``; exact up to totals of two thousand million."""
    return F.shiftright(bits * total, BITS).cast("long")


def draw_counts(users: DataFrame, activity: DataFrame, seed: int) -> DataFrame:
    """``user, cnt``."""
    total = activity.agg(F.max("hi").alias("total_a"))
    rows = users.join(F.broadcast(total))
    return cdf_lookup(rows, scaled(draw(F.lit(seed), F.lit("n"), F.col("user")), F.col("total_a")), activity, "cnt").select("user", "cnt")


def draw_items(counted: DataFrame, items: DataFrame, seed: int) -> DataFrame:
    """``user, k, item``: one draw for each rating; no shuffle besides the lookup's."""
    total = items.agg(F.max("hi").alias("total_i"))
    rows = counted.select("user", F.explode(F.sequence(F.lit(1), F.col("cnt").cast("int"))).alias("k")).join(F.broadcast(total))
    return cdf_lookup(rows, scaled(draw(F.lit(seed), F.lit("i"), F.col("user"), F.col("k")), F.col("total_i")), items, "item").select("user", "k", "item")


def synthesize(inter: DataFrame, users: int, item_factor: int = 6, seed: int = 42, dedupe: bool = True) -> DataFrame:
    """``user, item, rating``: users 0 to users - 1, ratings evenly 1 to 5; of equal pairs the first draw stays."""
    if users < 1:
        raise ValueError("users must be at least 1")
    spark: SparkSession = inter.sparkSession
    counted = draw_counts(spark.range(users).withColumnRenamed("id", "user"), activity_distribution(inter), seed)
    rated = draw_items(counted, item_distribution(inter, item_factor), seed)
    stars = F.floor(draw(F.lit(seed), F.lit("r"), F.col("user"), F.col("k")) * 5 / float(1 << BITS)) + 1
    rows = rated.withColumn("rating", stars.cast("double"))
    if not dedupe:
        return rows.select("user", "item", "rating")
    return rows.groupBy("user", "item").agg(F.min_by("rating", "k").alias("rating"))
