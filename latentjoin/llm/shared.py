"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: ASCII white space that separates words, as a regular-expression class and as text.
WORD = "[^\\x20\\x09-\\x0D]+"
GAP = "[\\x20\\x09-\\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the cluster's ``spark.checkpoint.dir``.

    Only where none is named on one machine (tests), a folder beside the warehouse is set; a cluster that names none is refused.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(named)
    return named


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def cut_lineage(df: DataFrame) -> DataFrame:
    """Materialise into the shared folder; later jobs read the files, whichever executor is lost."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write as Parquet into the shared folder and read again."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def open_store(uri: str):
    """The file system of a folder, and the folder's path in it; works on the driver and in tasks."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


def put_file(uri: str, name: str, data: bytes) -> None:
    """A small file in the shared folder, put in place when it is whole; a repeated task writes the same again."""
    store, root = open_store(uri)
    aside = f"{root}/.{name}-{uuid.uuid4().hex}"
    with store.open_output_stream(aside) as f:
        f.write(data)
    if store.get_file_info(f"{root}/{name}").is_file:  # some stores do not overwrite
        store.delete_file(f"{root}/{name}")
    store.move(aside, f"{root}/{name}")


def get_file(uri: str, name: str) -> bytes:
    store, root = open_store(uri)
    with store.open_input_file(f"{root}/{name}") as f:
        return f.read()


class Salts:
    """Equi-joins of rows with a table of one row a key, where one key may hold any share of the rows.

    Keys of over ``most`` rows are hot: their rows are dealt over so many parts that each has about ``most``, and the other side's row
    comes once a part. ``counts`` holds ``key`` and ``n``. The list of hot keys is broadcast after its length is
    checked; were it longer than ``few`` (16 bytes each), the join goes without salts, left to the skew handling of the planner.
    """

    def __init__(self, counts: DataFrame, key: str, most: int = 512, few: int = 1_000_000):
        hot = stored(counts.where(F.col("n") > most).select(key, F.ceil(F.col("n") / most).cast("int").alias("_salts")), "hot")
        self.key, self.hot = key, hot if 0 < hot.count() <= few else None

    def dealt(self, rows: DataFrame, who: str) -> DataFrame:
        """The side of many rows a key; ``who`` tells them apart."""
        if self.hot is None:
            return rows
        known = rows.join(F.broadcast(self.hot), self.key, "left")
        return known.withColumn("_salt", F.pmod(F.xxhash64(who), F.coalesce("_salts", F.lit(1))).cast("int")).drop("_salts")

    def copied(self, rows: DataFrame) -> DataFrame:
        """The side of one row a key."""
        if self.hot is None:
            return rows
        known = rows.join(F.broadcast(self.hot), self.key, "left")
        return known.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce("_salts", F.lit(1)) - 1))).drop("_salts")

    def join(self, dealt: DataFrame, copied: DataFrame, how: str = "inner") -> DataFrame:
        on = [self.key] if self.hot is None else [self.key, "_salt"]
        return dealt.join(copied, on, how).drop("_salt")


_RESIDENT: dict[str, tuple] = {}


def resident(owner: str, key, build: Callable):
    """What an operator keeps in a worker between tasks, such as an encoder with its cache."""
    held = _RESIDENT.get(owner)
    if held is None or held[0] != key:
        _RESIDENT.pop(owner, None)
        _RESIDENT[owner] = held = (key, build())
    return held[1]


def trim() -> None:
    """Give memory that was freed back to the machine."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except OSError:  # another C library
        pass


def settle(owner: str) -> None:
    """Drop what other operators keep in this worker, and give the memory back: workers outlive a pipeline's stages."""
    others = [k for k in _RESIDENT if k != owner]
    if others:
        for k in others:
            del _RESIDENT[k]
        gc.collect()
        trim()


def map_texts(
    df: DataFrame,
    id_col: str,
    text_col: str,
    fields: list[T.StructField],
    make: Callable[[], Callable[[pa.Array], dict[str, list]]],
    most: int = 12 << 20,
    lean: bool = False,
) -> DataFrame:
    """One output row per input row: the id column and ``fields``, computed from the text by Arrow batch.

    ``make`` runs once per task and returns a function from an Arrow array of texts to columns by name.
    Rows are handled in slices of about ``most`` bytes, so one batch of long texts does not swell a worker; ``lean`` gives memory back after each.
    """
    schema, owner = T.StructType([df.schema[id_col], *fields]), make.__module__

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        settle(owner)
        out, work = to_arrow_schema(schema), make()
        for batch in batches:
            for part in slices(batch, most):
                columns = work(part.column(1))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).cast(out.field(0).type), *(pa.array(columns[f.name], out.field(f.name).type) for f in fields)],
                    schema=out,
                )
                if lean:
                    trim()

    return df.select(id_col, text_col).mapInArrow(run, schema)


def slices(batch: pa.RecordBatch, most: int = 12 << 20) -> Iterator[pa.RecordBatch]:
    """Consecutive parts of about ``most`` bytes each."""
    if not batch.num_rows:
        return
    step = max(1, int(batch.num_rows * most / max(batch.nbytes, 1)))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)
