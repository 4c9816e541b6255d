"""Splits that every engine computes alike: hashes of the pair, and a user's last interactions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def draw(*parts) -> Column:
    """32 uniform bits as a whole number, from the first hexadecimal digits of an MD5 of the parts."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def by_hash(df: DataFrame, folds: int, seed: int = 42) -> DataFrame:
    """Adds ``fold``, 0 to folds - 1."""
    return df.withColumn("fold", F.pmod(draw(F.lit(seed), F.col("user"), F.col("item")), F.lit(folds)).cast("int"))


def last_k(df: DataFrame, k: int, order: list[str]) -> DataFrame:
    """Adds ``held_out``: true for the last k interactions of each user."""
    late = W.partitionBy("user").orderBy(*[F.col(c).desc() for c in order])
    return df.withColumn("held_out", F.row_number().over(late) <= k)
