"""Byte-level BPE through a sentencepiece model that is serialised directly from the vocabulary.

Every byte is written as one printable character, every vocabulary entry becomes a normal piece whose score is its
negative rank, and normalisation is the identity; sentencepiece then joins the adjacent pair of highest score first,
which is the pair of lowest rank. Pre-tokens that are whole entries take their id without merging, as rank-file
encoders do.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import re
import struct
from collections.abc import Iterator
from unicodedata import category

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from latentjoin.llm.chunks import Cache, agrees
from latentjoin.llm.shared import map_texts, resident


#: Pieces that an encoder keeps, and bytes of text that are encoded at once: what a slice took goes back before the next.
KEPT, SLICE = 200_000, 4 << 20


def read_ranks(path: str) -> dict[bytes, int]:
    """The entries of a rank file: base64 of the bytes, a space, the rank."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


@functools.cache
def byte_letters() -> list[str]:
    """For each byte a printable character: itself where it is visible Latin-1, else one from U+0100 on."""
    visible = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    table = {b: chr(b) for b in visible}
    for spare, b in enumerate(x for x in range(256) if x not in table):
        table[b] = chr(0x100 + spare)
    return [table[b] for b in range(256)]


def to_letters(data: bytes) -> str:
    return data.decode("latin-1").translate(_LETTER_OF)


_LETTER_OF = dict(enumerate(byte_letters()))
#: Beyond these, some characters are newer than Python's tables.
_LATER = re.compile("[^\x00-\u0377]")


def _field(number: int, payload: bytes) -> bytes:
    return _varint(number << 3 | 2) + _varint(len(payload)) + payload


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 0x7F:
        out.append(n & 0x7F | 0x80)
        n >>= 7
    out.append(n)
    return bytes(out)


def _number(number: int, value: int) -> bytes:
    return _varint(number << 3) + _varint(value)


def model_bytes(ranks: dict[bytes, int]) -> bytes:
    """A serialised sentencepiece BPE model: pieces in rank order, then the unknown piece that the format asks for.

    Ranks must run from 0 without gaps, so that a piece's id is its rank.
    """
    ordered = sorted(ranks.items(), key=lambda x: x[1])
    if [r for _, r in ordered] != list(range(len(ordered))):
        raise ValueError("ranks must run from 0 without gaps")
    normal, unknown, bpe = 1, 2, 2
    out = bytearray()
    for data, rank in ordered:
        piece = to_letters(data).encode()
        out += _field(1, _field(1, piece) + b"\x15" + struct.pack("<f", -float(rank)) + _number(3, normal))
    out += _field(1, _field(1, b"<unk>") + b"\x15" + struct.pack("<f", 0.0) + _number(3, unknown))
    off = lambda n: b"".join(_number(k, 0) for k in n)
    out += _field(2, _number(3, bpe) + _number(4, len(ordered) + 1) + _number(40, len(ordered)))
    out += _field(3, _field(1, b"identity") + off((3, 4, 5)))  # no prefix, no stripping, no escaping of spaces
    return bytes(out)


@functools.cache
def _probe():
    """An encoder of single bytes, and of "a" or "1" with any first byte of a longer character: a join shows one pre-token."""
    import tiktoken

    ranks = {bytes([b]): b for b in range(256)} | {bytes([head, b]): 256 + 256 * k + b for k, head in enumerate(b"a1") for b in range(0xC2, 0xF5)}
    return tiktoken.Encoding("probe", pat_str=r"\p{L}+|\p{N}+|[^\p{L}\p{N}]", mergeable_ranks=ranks, special_tokens={})


@functools.cache
def _stand_in(c: str) -> str:
    """A long-known letter, digit or private character of the same class as ``c``."""
    joined = [_probe().encode_ordinary(head + c)[0] >= 256 for head in "a1"]
    return "\u0436" if joined[0] else "7" if joined[1] else "\ue000"


class ByteBpe:
    """Encoder and decoder of one rank file and one split pattern.

    Texts are cut and plain words taken whole only where the pattern, asked once, parts texts as ``chunks`` supposes; by another pattern each text
    is split as a whole.
    """

    def __init__(self, path: str, pattern: str):
        import regex
        import sentencepiece

        self.ranks = read_ranks(path)
        self.entries = [data for data, _ in sorted(self.ranks.items(), key=lambda x: x[1])]
        self.pattern = regex.compile(pattern)
        self.model = sentencepiece.SentencePieceProcessor(model_proto=model_bytes(self.ranks))
        self.names = [str(i) for i in range(len(self.entries))]
        self.kind = "H" if len(self.entries) <= 1 << 16 else "I"
        self.plain = agrees(lambda text: [m.group() for m in self.pattern.finditer(text)])
        self.pieces = Cache(self._fill, "<u2" if self.kind == "H" else "<u4", most=KEPT, cuttable=self.plain)

    def split(self, piece: str) -> list[str]:
        """Pre-tokens of a piece, with characters newer than Python's tables classed as the rank-file library classes them."""
        if not _LATER.search(piece) or all(category(c) != "Cn" for c in piece):
            return [m.group() for m in self.pattern.finditer(piece)]
        stand_in = "".join([_stand_in(c) if category(c) == "Cn" else c for c in piece])
        return [piece[m.start() : m.end()] for m in self.pattern.finditer(stand_in)]

    def _fill(self, pieces: list[str]) -> list[bytes]:
        """Packed ids of each piece; all that needs merging goes to sentencepiece in one call."""
        ranks, parts, merge, kind, pack = self.ranks, [], [], self.kind, struct.pack
        for piece in pieces:
            plain = self.plain and piece[1:].isalpha() and piece[0] == " " and not _LATER.search(piece)
            found = []
            for word in [piece] if plain else self.split(piece):
                data = word.encode("utf-8", "surrogatepass")
                if (rank := ranks.get(data)) is None:
                    merge.append(to_letters(data))
                found.append(rank)
            parts.append(found)
        merged = iter(self.model.encode(merge, num_threads=1) if merge else [])
        out = []
        for found in parts:
            ids = (next(merged) if found[0] is None else found) if len(found) == 1 else [i for r in found for i in (next(merged) if r is None else (r,))]
            out.append(pack(f"<{len(ids)}{kind}", *ids))
        return out

    def encode_all(self, texts: pa.Array) -> Iterator[list[int]]:
        """Ids of whole texts; none for null."""
        ids, at = self.pieces.encode(texts)
        return (ids[a:b].tolist() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True))

    def encode(self, text: str | None) -> list[int]:
        return next(self.encode_all(pa.array([text], pa.string())))

    def decode(self, ids: list[int]) -> bytes:
        """Bytes of the ids, by the inverse mapping."""
        entries = self.entries
        return b"".join(map(entries.__getitem__, ids))


def _shared(path: str, pattern: str) -> ByteBpe:
    return resident(__name__, (path, pattern), lambda: ByteBpe(path, pattern))


def encode_documents(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id column and ``ids`` (array of int). Null texts have no ids, as empty ones; rows are independent, so repeated rows repeat."""

    def make():
        bpe = _shared(path, pattern)
        return lambda texts: {"ids": list(bpe.encode_all(texts))}

    return map_texts(df, id_col, text_col, [T.StructField("ids", T.ArrayType(T.IntegerType(), False))], make, SLICE)


def decode_documents(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """The id column and ``text_bytes`` (binary); null ids decode to no bytes."""

    def make():
        bpe = _shared(path, pattern)
        return lambda rows: {"text_bytes": [bpe.decode(ids or []) for ids in rows.to_pylist()]}

    return map_texts(df, id_col, ids_col, [T.StructField("text_bytes", T.BinaryType())], make)


def round_trip_digests(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode, decode the ids, and keep a digest of each: ``n_tokens, ids_sha256, decoded_sha256``.

    A null or empty text has 0 tokens and the digests of no bytes. One map-only pass; nothing depends on other rows.
    """
    fields = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]

    def make():
        bpe, sha = _shared(path, pattern), hashlib.sha256
        name = bpe.names.__getitem__

        def work(texts):
            out = {f.name: [] for f in fields}
            for ids in bpe.encode_all(texts):
                out["n_tokens"].append(len(ids))
                out["ids_sha256"].append(sha(",".join(map(name, ids)).encode()).hexdigest())
                out["decoded_sha256"].append(sha(bpe.decode(ids)).hexdigest())
            return out

        return work

    return map_texts(df, id_col, text_col, fields, make, SLICE, lean=True)
