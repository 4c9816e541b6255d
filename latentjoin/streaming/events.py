"""Event streams: late data, repeats, windows of strength, and user vectors kept up to date."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from latentjoin.operators.factors import SharedFactor, columns

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """New Parquet files of a folder as a stream."""
    reader = spark.readStream.schema(SCHEMA)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(path)


def clean(df: DataFrame, delay: str = "1 day") -> DataFrame:
    """Each event once, those later than ``delay`` behind the newest dropped; state is bounded by the watermark."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def strength(df: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", by: str = "user_id") -> DataFrame:
    """``start, end, user_id, n, total`` by window; the same on a table and on a stream."""
    if kind == "session":
        window = F.session_window("ts", size)
    else:
        window = F.window("ts", size) if kind == "tumbling" else F.window("ts", size, slide)
    out = df.groupBy(window.alias("w"), by).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).cast("double").alias("total"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n", "total")


def fold_in(df: DataFrame, items: SharedFactor, rank: int, reg: float = 0.1) -> DataFrame:
    """User vectors from a stream of ``user_id, item`` (an index) and ``value``: the state of a user is its system, r^2 numbers.

    The count-weighted ridge system grows with every event; each batch re-solves the users it touched.
    """
    open_factor, names = items.handle(), columns(rank)
    kind = f"user_id long, n long, {', '.join(f'{c} double' for c in names)}"
    state_kind = "n long, gram array<double>, rhs array<double>"

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        factor = open_factor()
        n, gram, rhs = state.get if state.exists else (0, np.zeros(rank * rank), np.zeros(rank))
        gram, rhs = np.array(gram, float).reshape(rank, rank), np.array(rhs, float)
        for frame in frames:
            x = factor[frame["item"].to_numpy()]
            gram, rhs, n = gram + x.T @ x, rhs + x.T @ frame["value"].to_numpy(), n + len(frame)
        state.update((n, gram.ravel().tolist(), rhs.tolist()))
        u = np.linalg.solve(gram + reg * n * np.eye(rank), rhs)
        yield pd.DataFrame([[key[0], n, *u]], columns=["user_id", "n", *names])

    return df.groupBy("user_id").applyInPandasWithState(update, kind, state_kind, "update", GroupStateTimeout.NoTimeout)


def upsert(path: str):
    """A ``foreachBatch`` sink: each batch's vectors under its number, so a batch that runs twice replaces itself; read with ``latest``."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def latest(spark: SparkSession, path: str, key: str = "user_id") -> DataFrame:
    """The newest row of each key."""
    rows = spark.read.option("basePath", path).parquet(path)
    return rows.groupBy(key).agg(F.max_by(F.struct("*"), "batch").alias("r")).select("r.*").drop("batch")
