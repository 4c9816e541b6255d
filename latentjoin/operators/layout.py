"""Packed layouts of interactions: by row and by column, in chunks, hash-partitioned; built once and read every iteration."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


PACKED = pa.schema([("row", pa.int32()), ("chunk", pa.int32()), ("n", pa.int32()), ("cols", pa.list_(pa.int32())), ("vals", pa.list_(pa.float64()))])


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Entries sorted by row, chunk and column to packed rows; a run that goes on in the next batch is carried over, at most one chunk."""
    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        table = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
        held = table if held is None else [np.concatenate(x) for x in zip(held, table, strict=True)]
        row, chunk = held[0], held[1]
        ends = np.flatnonzero((np.diff(row) != 0) | (np.diff(chunk) != 0)) + 1
        if len(ends):
            yield _packed([x[: ends[-1]] for x in held], np.concatenate([[0], ends]))
            held = [x[ends[-1] :] for x in held]
    if held is not None:
        yield _packed(held, np.array([0, len(held[0])]))


def _packed(entries: list[np.ndarray], at: np.ndarray) -> pa.RecordBatch:
    row, chunk, cols, vals = entries
    offsets = pa.array(at.astype(np.int32))
    lists = [pa.ListArray.from_arrays(offsets, pa.array(x)) for x in (cols, vals)]
    return pa.RecordBatch.from_arrays([pa.array(row[at[:-1]]), pa.array(chunk[at[:-1]]), pa.array(np.diff(at).astype(np.int32)), *lists], schema=PACKED)


def pack(inter: DataFrame, row: str, col: str, n_parts: int | None = None, chunk: int = 65_536, heavy: bool | None = None) -> DataFrame:
    """``row, chunk, n, cols, vals``: what a row holds, ordered by column id, at most about ``chunk`` entries in a packed row.

    Chunks are cut before anything is collected, so a hot row never gathers in one value. The number of chunks of a
    row comes from counts, and its entries are dealt among them by hash, so no sort of a whole hot row is needed either. Where ``heavy``
    is known to be false, no row is counted. One shuffle by row; partitions are sorted and cut into runs.
    """
    spread = inter.withColumn("chunk", F.lit(0))
    if heavy is not False:
        counts = inter.groupBy(row).agg(F.ceil(F.count("*") / chunk).cast("int").alias("_chunks")).where("_chunks > 1")
        spread = inter.join(counts, row, "left").withColumn("chunk", F.when(F.col("_chunks").isNull(), 0).otherwise(F.pmod(F.xxhash64(col), F.col("_chunks"))).cast("int"))
    keys = [row, "chunk"] if heavy is not False else [row]
    dealt = spread.repartition(n_parts, *keys) if n_parts else spread.repartition(*keys)
    entries = dealt.select(F.col(row).cast("int").alias("row"), "chunk", F.col(col).cast("int").alias("col"), F.col("rating").cast("double").alias("val")).sortWithinPartitions("row", "chunk", "col", "val")
    return entries.mapInArrow(_runs, "row int, chunk int, n int, cols array<int>, vals array<double>")


def chunked_in_order(inter: DataFrame, row: str, col: str, chunk: int) -> DataFrame:
    """Chunk numbers by position within the row: for reports and small chunks; sorts each row."""
    place = F.row_number().over(W.partitionBy(row).orderBy(col)) - 1
    return inter.withColumn("chunk", F.floor(place / chunk).cast("int"))


@dataclass
class DualLayout:
    """Two stored copies of the interactions."""

    by_user: DataFrame
    by_item: DataFrame

    def keep(self) -> DualLayout:
        self.by_user, self.by_item = (x.persist(StorageLevel.MEMORY_AND_DISK) for x in (self.by_user, self.by_item))
        return self

    def release(self) -> None:
        self.by_user.unpersist()
        self.by_item.unpersist()

    def write(self, path: str) -> None:
        self.by_user.write.mode("overwrite").parquet(f"{path}/by_user")
        self.by_item.write.mode("overwrite").parquet(f"{path}/by_item")

    @staticmethod
    def read(spark, path: str) -> DualLayout:
        return DualLayout(spark.read.parquet(f"{path}/by_user"), spark.read.parquet(f"{path}/by_item"))


def build_layouts(inter: DataFrame, n_parts: int | None = None, chunk: int = 65_536) -> DualLayout:
    """Both layouts of ``user, item, rating`` with contiguous whole-number ids: one shuffle each, once per fit."""
    return DualLayout(pack(inter, "user", "item", n_parts, chunk), pack(inter, "item", "user", n_parts, chunk))
