"""Interaction tables: building, checking, counting, indexing and filtering.

The common schema is ``user, item, rating``: one row for each pair that was observed.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.sources.scratch import stored
from latentjoin.sources.tables import load


def to_stars(value: Column, low: float = 1, width: float = 10) -> Column:
    """1 + floor((value - low) / width)."""
    return (F.floor((value - low) / width) + 1).cast("double")


def from_orders(spark: SparkSession, sf_dir: str, item: str = "l_partkey") -> DataFrame:
    """``user, item, rating, n, qty`` from orders and their lines; a rating is the mean quantity as one to five stars.

    The smaller side is left to the size-based choice of the planner: it is broadcast only while it is small.
    """
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", item, "l_quantity"])
    pairs = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("user"), F.col(item).alias("item"))
    return pairs.agg(to_stars(F.avg("l_quantity")).alias("rating"), F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


def from_events(spark: SparkSession, sf_dir: str, item: Column | None = None, how: str = "count") -> DataFrame:
    """Strengths from events: the item is the key of the JSON properties unless given; a count, or an exact sum of values."""
    events = load(spark, sf_dir, "events", ["user_id", "event_type", "value", "props"])
    item = F.get_json_object("props", "$.k").cast("long") if item is None else item
    strength = F.count("*").cast("double") if how == "count" else F.sum(F.col("value").cast("decimal(18,2)")).cast("double")
    return events.groupBy(F.col("user_id").alias("user"), item.alias("item")).agg(strength.alias("rating"))


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as users, terms as items, term frequency as strength: popularity with a long tail."""
    docs = load(spark, sf_dir, "documents", ["doc_id", "text"])
    term = F.explode(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: w != ""))
    return docs.select(F.col("doc_id").alias("user"), term.alias("item")).groupBy("user", "item").agg(F.count("*").cast("double").alias("rating"))


def aggregate_pairs(df: DataFrame, how: str = "sum") -> DataFrame:
    """One row for each pair: sum, mean, count, max or the last by ``ts``."""
    by = {"sum": F.sum("rating"), "mean": F.avg("rating"), "count": F.count("*").cast("double"), "max": F.max("rating")}
    value = F.max_by("rating", "ts") if how == "last" else by[how]
    return df.groupBy("user", "item").agg(value.alias("rating"))


def validate(df: DataFrame, low: float | None = None, high: float | None = None) -> DataFrame:
    """One row of counts: rows, nulls, values that are not finite, values out of range, repeated pairs."""
    bad = F.isnan("rating") | (F.abs("rating") == float("inf"))
    out = F.lit(False)
    if low is not None:
        out = out | (F.col("rating") < low)
    if high is not None:
        out = out | (F.col("rating") > high)
    pairs = df.groupBy("user", "item").agg(
        F.count("*").alias("rows"),
        F.sum(F.when(F.col("user").isNull() | F.col("item").isNull() | F.col("rating").isNull(), 1).otherwise(0)).alias("nulls"),
        F.sum(F.when(bad, 1).otherwise(0)).alias("not_finite"),
        F.sum(F.when(out, 1).otherwise(0)).alias("out_of_range"),
    )
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return pairs.agg(total("rows").alias("n_rows"), total("nulls").alias("n_nulls"), total("not_finite").alias("n_not_finite"), total("out_of_range").alias("n_out_of_range"), total(F.col("rows") - 1).alias("n_repeats"))


def checked(df: DataFrame, keep_zero: bool = False) -> DataFrame:
    """Interactions that models may learn from; rows that are null or not finite raise, explicit zeros go unless kept."""
    good = F.col("user").isNotNull() & F.col("item").isNotNull() & F.col("rating").isNotNull() & ~F.isnan("rating") & (F.abs("rating") < float("inf"))
    held = df.withColumn("rating", F.when(good, F.col("rating").cast("double")).otherwise(F.raise_error(F.lit("interactions must not be null, NaN or infinite")).cast("double")))
    return held if keep_zero else held.where("rating <> 0")


def stats(df: DataFrame, approximate: bool = False) -> DataFrame:
    """``nnz, users, items, density`` in one row."""
    count = (lambda c: F.approx_count_distinct(c, 0.02)) if approximate else F.countDistinct
    one = df.agg(F.count("*").alias("nnz"), count("user").cast("long").alias("users"), count("item").cast("long").alias("items"))
    return one.withColumn("density", F.col("nnz") / (F.col("users") * F.col("items")))


def degree_histogram(df: DataFrame, side: str) -> DataFrame:
    """How many ids of a side have how many interactions."""
    return df.groupBy(side).agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("ids"))


def index_ids(df: DataFrame, col: str, one_task: int = 500_000) -> DataFrame:
    """``id, idx``: contiguous numbers in the order of the ids.

    Up to ``one_task`` ids are sorted by one task. Beyond that, range partitions are counted, and their prefix sums offset row
    numbers within each; only the counts of partitions pass through the driver.
    """
    ids = stored(df.select(F.col(col).alias("id")).where("id is not null").distinct(), "ids")
    if ids.count() <= one_task:
        return ids.coalesce(1).sortWithinPartitions("id").select("id", F.monotonically_increasing_id().cast("int").alias("idx"))
    parts = stored(ids.repartitionByRange(F.col("id")).withColumn("part", F.spark_partition_id()), "ranges")
    bases, total = [], 0
    for part, n in sorted((r.part, r["count"]) for r in parts.groupBy("part").count().collect()):
        bases.append((part, total))
        total += n
    base = df.sparkSession.createDataFrame(bases, "part int, base long")
    place = F.row_number().over(W.partitionBy("part").orderBy("id")) - 1
    return parts.join(base, "part").select("id", (F.col("base") + place).cast("int").alias("idx"))


def prefix_sums(df: DataFrame, order: str, weight: str, one_task: int = 500_000) -> DataFrame:
    """``df`` with ``lo`` and ``hi``: the sums of ``weight`` before and up to each row by ``order`` (distinct values).

    Many rows are summed within range partitions, whose totals offset them.
    """
    df = stored(df, "sums")
    if df.count() <= one_task:
        parts = df.withColumn("_part", F.lit(0))
    else:
        parts = stored(df.repartitionByRange(F.col(order)).withColumn("_part", F.spark_partition_id()), "ranges")
    bases, total = [], 0
    for part, n in sorted((r["_part"], r.n) for r in parts.groupBy("_part").agg(F.sum(weight).alias("n")).collect()):
        bases.append((part, total))
        total += n
    base = df.sparkSession.createDataFrame(bases, "_part int, _base long")
    upto = F.sum(weight).over(W.partitionBy("_part").orderBy(order).rowsBetween(W.unboundedPreceding, 0))
    summed = parts.withColumn("_upto", upto).join(base, "_part")
    return summed.select(*df.columns, (F.col("_base") + F.col("_upto") - F.col(weight)).alias("lo"), (F.col("_base") + F.col("_upto")).alias("hi"))


def filter_active(df: DataFrame, min_user: int, min_item: int, rounds: int = 1) -> DataFrame:
    """Pairs whose user and item have enough interactions; more rounds go on with what is left."""
    for _ in range(rounds):
        for side, least in (("user", min_user), ("item", min_item)):
            enough = df.groupBy(side).agg(F.count("*").alias("_n")).where(F.col("_n") >= least).select(side)
            df = df.join(enough, side, "left_semi")
    return df.select("user", "item", "rating")


def cold(entities: DataFrame, inter: DataFrame, side: str = "user") -> DataFrame:
    """Ids without any interaction."""
    return entities.join(inter, side, "left_anti")


def combine(frames: list[DataFrame], op: str = "union") -> DataFrame:
    """Union, intersection or difference of tables with equal columns, by name."""
    ops = {"union": lambda a, b: a.unionByName(b), "intersect": lambda a, b: a.intersect(b.select(a.columns)), "except": lambda a, b: a.exceptAll(b.select(a.columns))}
    return reduce(ops[op], frames)
