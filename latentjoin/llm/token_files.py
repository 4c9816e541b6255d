"""Token ids as flat binary files: little-endian unsigned integers, 64-bit document offsets, memory-mapped reading.

Three files a partition, in the order of the id column: ``part-N.bin`` (ids), ``part-N.idx`` (a 16-byte head, then the
position of each document's first id within the file and the end, unsigned 64-bit) and ``part-N.doc`` (the id column,
signed 64-bit, then one byte a document: 1 where it is null). ``bases`` are prefix sums over partitions.
"""

from __future__ import annotations

import os
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latentjoin.llm.byte_bpe import to_letters
from latentjoin.llm.chunks import PLAIN_WORD, Cache, agrees
from latentjoin.llm.shared import open_store, resident, scratch, settle, slices

MAGIC = b"TOKIDX01"
#: Bytes of text encoded at once: larger slices repeat fewer rare words, and take some ten times their size in memory.
SLICE = 18 << 20


class LibraryEncoder:
    """A byte-level tokenizers file, with encodings of context-free pieces kept as packed ids."""

    def __init__(self, path: str, dtype: str = "<u4"):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # tasks are the parallelism
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.dtype = np.dtype(dtype)
        self.specials = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        parts = self.tokenizer.pre_tokenizer
        split = lambda text: [text[a:b] for _, (a, b) in parts.pre_tokenize_str(text)]
        # the shortcuts rest on how texts are split, and on nothing being done to them before or after
        self.plain = parts is not None and self.tokenizer.normalizer is None and agrees(split) and all(self._direct(w) == self._library(w) for w in ("the", " the", " Straße", "ÉCOLE"))
        self.pieces = Cache(self._fill, dtype, tuple(self.specials), cuttable=self.plain)
        self.packers = [struct.Struct(f"<{n}{'H' if self.dtype.itemsize == 2 else 'I'}").pack for n in range(32)]

    def _library(self, text: str) -> list[int]:
        return self.tokenizer.encode(text, add_special_tokens=False).ids

    def _direct(self, word: str) -> list[int]:
        return [t.id for t in self.tokenizer.model.tokenize(to_letters(word.encode()))]

    def _fill(self, pieces: list[str]) -> list[bytes]:
        """A word of plain letters is one pre-token and goes straight to the library's model; the rest takes the library's whole way."""
        if not self.plain:
            return [np.array(x.ids, self.dtype).tobytes() for x in self.tokenizer.encode_batch_fast(pieces, add_special_tokens=False)]
        model, packers, most = self.tokenizer.model.tokenize, self.packers, len(self.packers)
        out, other = [], []
        for piece in pieces:
            if piece.isascii() and piece[1:].isalpha() and (piece[0] == " " or piece[0].isalpha()):
                ids = [t.id for t in model("\u0120" + piece[1:] if piece[0] == " " else piece)]
            elif PLAIN_WORD.fullmatch(piece):
                ids = [t.id for t in model(to_letters(piece.encode()))]
            else:
                other.append(len(out))
                ids = []
            out.append(packers[len(ids)](*ids) if len(ids) < most else np.array(ids, self.dtype).tobytes())
        for k, x in zip(other, self.tokenizer.encode_batch_fast([pieces[k] for k in other], add_special_tokens=False) if other else [], strict=True):
            out[k] = np.array(x.ids, self.dtype).tobytes()
        return out

    def encode(self, texts: pa.Array, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids of whole texts in a row, each followed by ``end_id``, and the number of each; nulls are empty."""
        ids, at = self.pieces.encode(texts)
        if end_id is None:
            return ids, np.diff(at)
        return np.insert(ids, at[1:], end_id), np.diff(at) + 1


def shared_encoder(path: str, dtype: str) -> LibraryEncoder:
    settle(__name__)
    return resident(__name__, (path, dtype), lambda: LibraryEncoder(path, dtype))


def write_tokens(
    df: DataFrame, tokenizer_path: str, end_id: int | None, out: str | None = None, dtype: str = "<u2", id_col: str = "doc_id", text_col: str = "text", partitions: int | None = None
) -> tuple[str, list[tuple[int, int, int, int]]]:
    """Encode every text and write the files; the folder and, for each partition, (number, documents, ids, ids before it).

    Documents follow the id column in ascending order, null ids first; equal ids keep no fixed order among
    themselves. A null text is empty; ``end_id`` is appended to each document. An empty table writes one empty partition.
    Files are written beside their final name and renamed, so a task that runs twice leaves one copy.
    """
    spark = df.sparkSession
    out = out or scratch(spark, "tokens")
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    store, root = open_store(out)
    store.create_dir(root, recursive=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, encoder = TaskContext.get().partitionId(), shared_encoder(tokenizer_path, dtype)
        there, root = open_store(out)
        own, base = f".{uuid.uuid4().hex}", f"{root}/part-{part:06d}"
        ids, lengths = [], []
        with there.open_output_stream(f"{base}.bin{own}") as bin_file:
            for batch in batches:
                for rows in slices(batch, SLICE):
                    packed, sizes_here = encoder.encode(rows.column(1), end_id)
                    lengths += sizes_here.tolist()
                    ids.append(rows.column(0))
                    bin_file.write(packed.tobytes())
        offsets = np.zeros(len(lengths) + 1, "<u8")
        np.cumsum(lengths, out=offsets[1:])
        with there.open_output_stream(f"{base}.idx{own}") as f:
            f.write(MAGIC + struct.pack("<II", encoder.dtype.itemsize, len(lengths)))
            f.write(offsets.tobytes())
        column = pa.chunked_array(ids, pa.int64()) if ids else pa.chunked_array([], pa.int64())
        with there.open_output_stream(f"{base}.doc{own}") as f:
            f.write(column.fill_null(0).to_numpy().astype("<i8").tobytes() + column.is_null().to_numpy().astype("u1").tobytes())
        for kind in ("bin", "idx", "doc"):
            if there.get_file_info(f"{base}.{kind}").is_file:  # of a task that ran before; some stores do not overwrite
                there.delete_file(f"{base}.{kind}")
            there.move(f"{base}.{kind}{own}", f"{base}.{kind}")
        yield pa.RecordBatch.from_pydict({"part": [part], "n_docs": [len(lengths)], "n_ids": [int(offsets[-1])]}, schema=sizes)

    sizes = pa.schema([("part", pa.int32()), ("n_docs", pa.int64()), ("n_ids", pa.int64())])
    ordered = df.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).repartitionByRange(n, "id").sortWithinPartitions(F.col("id").asc_nulls_first())
    written = sorted(ordered.mapInArrow(run, "part int, n_docs long, n_ids long").collect())  # one small row a partition
    bases, total = [], 0
    for part, docs, ids in written:
        bases.append((part, docs, ids, total))
        total += ids
    return out, bases


class Ranged:
    """Numbers of a file in a store that cannot be mapped: slices are read as they are asked for, ahead by up to ``ahead`` bytes."""

    def __init__(self, file: pa.NativeFile, dtype: str, skip: int, size: int, ahead: int = 4 << 20):
        self.file, self.dtype, self.skip, self.size, self.ahead = file, np.dtype(dtype), skip, size, ahead
        self.low, self.held = 0, np.empty(0, self.dtype)

    def __len__(self) -> int:
        return (self.size - self.skip) // self.dtype.itemsize

    def __getitem__(self, some: slice | int):
        if not isinstance(some, slice):
            return self[some : some + 1][0]
        a, b, _ = some.indices(len(self))
        if a < self.low or b > self.low + len(self.held):
            many = max(b - a, self.ahead // self.dtype.itemsize)
            data = self.file.read_at(min(many, len(self) - a) * self.dtype.itemsize, self.skip + a * self.dtype.itemsize) if b > a else b""
            self.low, self.held = a, np.frombuffer(data, self.dtype)
        return self.held[a - self.low : max(a, b) - self.low]


class TokenFile:
    """One partition's files. Local files are memory-mapped; of others, ranges are read."""

    def __init__(self, folder: str, part: int):
        store, root = open_store(folder)
        base = f"{root}/part-{part:06d}"
        self.local = store.type_name == "local"

        def load(kind: str, dtype: str, skip: int = 0):
            path = f"{base}.{kind}"
            if self.local:
                size = (store.get_file_info(path).size - skip) // np.dtype(dtype).itemsize
                return np.memmap(path, dtype, "r", skip, size) if size > 0 else np.empty(0, dtype)
            file = store.open_input_file(path)
            return Ranged(file, dtype, skip, file.size())

        head = load("idx", "u1")[:16].tobytes()
        if head[:8] != MAGIC:
            raise ValueError(f"{base}.idx is no token index")
        width, self.n_docs = struct.unpack("<II", head[8:])
        self.offsets = load("idx", "<u8", 16)
        self.ids = load("bin", f"<u{width}")
        doc, ids = load("doc", "u1", 8 * self.n_docs), load("doc", "<i8")
        self.doc_ids, self.doc_null = ids, doc

    def document(self, k: int) -> np.ndarray:
        return self.ids[int(self.offsets[k]) : int(self.offsets[k + 1])]


def read_documents(spark: SparkSession, folder: str, bases: list[tuple[int, int, int, int]]) -> DataFrame:
    """From the files alone: ``doc_id, start, n_tokens, ids_crc32`` for each document."""
    out = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                file = TokenFile(folder, part)
                for at in range(0, file.n_docs, 10_000):
                    own = range(at, min(at + 10_000, file.n_docs))
                    offsets = file.offsets[at : own.stop + 1].astype("i8")
                    crc = [zlib.crc32(file.document(k).astype("<u4").tobytes()) for k in own]
                    ids = pa.array(np.array(file.doc_ids[at : own.stop]), pa.int64(), mask=np.array(file.doc_null[at : own.stop], bool))
                    yield pa.RecordBatch.from_arrays([ids, pa.array(base + offsets[:-1]), pa.array(np.diff(offsets)), pa.array(crc, pa.int64())], schema=out)

    rows = spark.createDataFrame([(p, b) for p, _, _, b in bases], "part int, base long")
    return rows.repartition(max(1, len(bases))).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
