"""Factor tables ``id, f1..fr``: initial values, shapes, dense copies for workers."""

from __future__ import annotations

import os
import shutil
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latentjoin.plans.costs import CapacityError
from latentjoin.sources.scratch import mounted


def hash_value(ident, k: int):
    """A number in [0.5, 1.5) from an id and a component, in whole-number arithmetic; columns of different k do not correlate."""
    return ((ident * (7919 + 1226 * k) + k * 104729) % 10007) / 10007.0 + 0.5


def hash_factors(ids: DataFrame, rank: int, col: str = "id") -> DataFrame:
    """``id, f1..fr`` for each id of a column, the same on any cluster."""
    ident = F.col(col).cast("long")
    return ids.select(ident.alias("id"), *[hash_value(ident, k).alias(f"f{k}") for k in range(1, rank + 1)])


def columns(rank: int, prefix: str = "f") -> list[str]:
    return [f"{prefix}{k}" for k in range(1, rank + 1)]


def to_long(df: DataFrame, rank: int) -> DataFrame:
    """``id, k, value``."""
    values = F.array(*columns(rank))
    return df.select("id", F.posexplode(values).alias("k", "value")).select("id", (F.col("k") + 1).alias("k"), "value")


def to_wide(df: DataFrame, rank: int) -> DataFrame:
    wide = df.groupBy("id").pivot("k", list(range(1, rank + 1))).agg(F.first("value"))
    return wide.select("id", *[F.col(str(k)).alias(f"f{k}") for k in range(1, rank + 1)])


def to_arrays(df: DataFrame, rank: int) -> DataFrame:
    return df.select("id", F.array(*columns(rank)).alias("factors"))


def from_arrays(df: DataFrame, rank: int) -> DataFrame:
    return df.select("id", *[F.col("factors")[k - 1].alias(f"f{k}") for k in range(1, rank + 1)])


def renamed(df: DataFrame, rank: int, ident: str, prefix: str) -> DataFrame:
    return df.select(F.col("id").alias(ident), *[F.col(f"f{k}").alias(f"{prefix}{k}") for k in range(1, rank + 1)])


#: A factor of up to so many bytes passes through the driver; larger ones are written by tasks.
DRIVER_BYTES = 64 << 20


class SharedFactor:
    """A dense factor for tasks, sent through the driver: a broadcast value, or a mapped file where it is large.

    Python workers unpickle broadcasts one by one; a mapped file in the shared folder is one copy in a machine's page cache. Ids
    index rows; one more row of zeros serves as padding.
    """

    def __init__(self, spark: SparkSession, dense: np.ndarray, map_from: int = DRIVER_BYTES):
        padded = np.vstack([dense, np.zeros((1, dense.shape[1]))])
        self.spark, self.rank, self.n, self.dense = spark, dense.shape[1], len(dense), dense
        self.gram, self.path, self.value, self.nbytes = dense.T @ dense, None, None, padded.nbytes
        folder = mounted(spark) if padded.nbytes >= map_from else None
        if folder:
            os.makedirs(folder, exist_ok=True)
            self.path = os.path.join(folder, f"factor-{uuid.uuid4().hex}.npy")
            np.save(self.path, padded)
        else:
            self.value = spark.sparkContext.broadcast(padded)

    def handle(self):
        """What a task's closure carries: a function that opens the factor."""
        path, value = self.path, self.value
        return (lambda: np.load(path, mmap_mode="r")) if path else (lambda: value.value)

    def table(self) -> DataFrame:
        """``id, f1..fr``."""
        names = ["id", *columns(self.rank)]
        return self.spark.createDataFrame(pa.table([pa.array(np.arange(self.n)), *[pa.array(self.dense[:, k].copy()) for k in range(self.rank)]], names=names))

    def close(self) -> None:
        if self.value is not None:
            self.value.destroy()
        elif self.path and os.path.exists(self.path):
            os.remove(self.path)


class Slices:
    """Rows of a factor that lies in several mapped files; indexes like an array whose last row is zeros."""

    def __init__(self, folder: str, n: int, rank: int, size: int):
        self.folder, self.n, self.size, self.shape, self.maps = folder, n, size, (n + 1, rank), {}

    def __len__(self) -> int:
        return self.n + 1

    def _slice(self, k: int) -> np.ndarray | None:
        if k not in self.maps:
            path = os.path.join(self.folder, f"slice-{k}.npy")
            self.maps[k] = np.load(path, mmap_mode="r") if os.path.exists(path) else None
        return self.maps[k]

    def __getitem__(self, idx: np.ndarray) -> np.ndarray:
        flat = np.asarray(idx).ravel()
        out, which = np.zeros((len(flat), self.shape[1])), flat // self.size
        which[flat >= self.n] = -1
        for k in np.unique(which[which >= 0]).tolist():
            own = self._slice(k)
            if own is not None:
                at = np.flatnonzero(which == k)
                out[at] = own[flat[at] - k * self.size]
        return out.reshape(*np.shape(idx), self.shape[1])


class SlicedFactor:
    """A dense factor that tasks write to the shared folder in slices of ids and that other tasks map; the driver sees only its Gram matrix.

    One shuffle of the factor by slice; each file is written under another name first and then put in place, so a repeated task does no harm.
    """

    def __init__(self, factors: DataFrame, rank: int, n: int, slice_bytes: int = 32 << 20):
        self.spark, self.rank, self.n, self.nbytes = factors.sparkSession, rank, n, n * rank * 8
        self.size = max(1, slice_bytes // (8 * rank))
        self.folder = os.path.join(mounted(self.spark), f"factor-{uuid.uuid4().hex}")
        folder, size = self.folder, self.size
        os.makedirs(folder)

        def write(table: pa.Table) -> pa.Table:
            k = table["slice"][0].as_py()
            own = np.zeros((min(size, n - k * size), rank))
            own[table["id"].to_numpy() - k * size] = np.stack([table[c].to_numpy() for c in columns(rank)], 1)
            path = os.path.join(folder, f"slice-{k}.npy")
            aside = f"{path}.{uuid.uuid4().hex}.npy"
            np.save(aside, own)
            os.replace(aside, path)
            return pa.table({"gram": [(own.T @ own).ravel().tolist()]})

        cut = factors.select((F.col("id") / size).cast("int").alias("slice"), "id", *columns(rank))
        parts = cut.groupBy("slice").applyInArrow(write, "gram array<double>").select(F.posexplode("gram").alias("at", "x"))
        rows = parts.groupBy("at").agg(F.sum("x").alias("x")).toArrow()  # rank^2 numbers
        self.gram = np.zeros(rank * rank)
        self.gram[rows["at"].to_numpy()] = rows["x"].to_numpy()
        self.gram = self.gram.reshape(rank, rank)

    def handle(self):
        folder, n, rank, size = self.folder, self.n, self.rank, self.size
        return lambda: Slices(folder, n, rank, size)

    def table(self) -> DataFrame:
        """``id, f1..fr``, a task a slice."""
        open_factor, n, rank, size = self.handle(), self.n, self.rank, self.size
        names = columns(rank)

        def read(batches):
            factor = open_factor()
            for batch in batches:
                for k in batch.column(0).to_pylist():
                    ids = np.arange(k * size, min(n, (k + 1) * size))
                    own = factor[ids]
                    yield pa.RecordBatch.from_arrays([pa.array(ids), *[pa.array(own[:, j].copy()) for j in range(rank)]], ["id", *names])

        return self.spark.range(0, -(-n // size), 1, max(1, -(-n // size))).mapInArrow(read, f"id long, {', '.join(f'{c} double' for c in names)}")

    def close(self) -> None:
        shutil.rmtree(self.folder, ignore_errors=True)


def settle(factors: DataFrame, rank: int, n: int, limit: int, driver_bytes: int = DRIVER_BYTES) -> SharedFactor | SlicedFactor:
    """A dense copy of a factor table for tasks: through the driver while it is small, else written by tasks where files can be mapped.

    Without such a folder it has to pass the driver, up to ``limit`` bytes; beyond that ``CapacityError``.
    """
    if n * rank * 8 > driver_bytes and mounted(factors.sparkSession):
        return SlicedFactor(factors, rank, n)
    if n * rank * 8 > limit:
        raise CapacityError(f"a factor of {n} x {rank} takes {n * rank * 8} bytes, the driver takes {limit}; name a mounted spark.checkpoint.dir, or use sliced or routed")
    return SharedFactor(factors.sparkSession, dense(factors, rank, n))


def small(factors: DataFrame, rank: int, n: int | None = None, limit: int = 1 << 30) -> DataFrame:
    """``factors`` marked for a broadcast join, once its size is known to be at most ``limit`` bytes."""
    n = factors.count() if n is None else n
    if n * (rank + 1) * 8 > limit:
        raise CapacityError(f"a broadcast of {n} x {rank} takes {n * (rank + 1) * 8} bytes, over {limit}; use sliced, combine or routed")
    return F.broadcast(factors)


def dense(df: DataFrame, rank: int, n: int) -> np.ndarray:
    """Collect a factor table with ids 0..n-1 into an array; absent ids are zero. The caller has checked that it fits."""
    table = df.select("id", *columns(rank)).toArrow()
    out = np.zeros((n, rank))
    out[table["id"].to_numpy()] = np.stack([table[c].to_numpy() for c in columns(rank)], 1)
    return out


def as_columns(factors: Column, rank: int) -> list[Column]:
    return [factors[k - 1].alias(f"f{k}") for k in range(1, rank + 1)]
