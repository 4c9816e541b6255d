"""Context-free cuts of texts for byte-level tokenizers, encoded once for each distinct piece of a slice.

A space followed by a visible character always begins a pre-token: no alternative of the split pattern crosses from a
visible character into white space, and a white-space run gives up its last space to the word after it. So each piece
but the first is a space and what follows up to the next such space, and joined encodings are the encoding of the text.
"""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_CUT = re.compile(r" (?=\S)")
#: A space before white space or the end, in the syntax of pyarrow's expressions.
_ODD = r" ([\s\x0b\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]|$)"
#: A Latin word, perhaps with a stop or comma, perhaps a line end and another: always parted so by the split pattern.
_PLAIN = re.compile(r"( ?{w}+)([.,])?(?:(\n)({w}+)([.,])?)?".format(w="[A-Za-zÀ-ÖØ-öø-ɏ]"))
PLAIN_WORD = re.compile(" ?[A-Za-zÀ-ÖØ-öø-ɏ]+")


_WORDS = ("a", "the", "Hello", "aBcD", "ÉCOLE", "naïve", "\u00df", "Straße")


def agrees(split: Callable[[str], list[str]]) -> bool:
    """Whether a split into pre-tokens has what this module rests on: plain words are whole, marks and line ends stand apart, and no pre-token reaches over a cut."""
    for w in _WORDS:
        wanted = [[w], [" " + w], [w, "."], [" " + w, ","], [w, "\n", w], [" " + w, ".", "\n", w, ","]]
        if any(split("".join(x)) != x for x in wanted):
            return False
    heads = ("a", "1", "!", "a.", "é", "\n", "x\n\n", "  a", "\t", "'s", "12 ", "日本", "🙂", " \n")
    tails = (" a", " 1", " !", " é", " 's", " .5", " 日", " A\n", " 🙂")
    return all(split(x + y) == split(x) + split(y) for x in heads for y in tails)


def cut(text: str) -> list[str]:
    """The pieces of one text."""
    head, *rest = _CUT.split(text)
    pieces = [" " + x for x in rest]
    return [head, *pieces] if head else pieces


class Cache(dict):
    """Piece to packed ids, for pieces met more than once in a slice; other ids are made when they are needed.

    A piece that is plainly several pre-tokens gets its ids by joining those of its parts, so that ``fill``, which
    takes a list of pieces, sees each word once, not with every mark behind it. Bounded: at ``most`` entries the cache starts anew.
    ``specials`` are strings that change how a whole text is read: texts that hold one go to ``fill`` as they are; without ``cuttable`` all texts do.
    """

    def __init__(self, fill: Callable[[list[str]], list[bytes]], dtype: str, specials: tuple[str, ...] = (), most: int = 600_000, cuttable: bool = True):
        super().__init__()
        self.fill, self.dtype, self.specials, self.most, self.cuttable = fill, np.dtype(dtype), specials, most, cuttable

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and where each text begins and the last ends. Null texts are empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        if not len(texts):
            return np.empty(0, self.dtype), np.zeros(1, np.int64)
        if not self.cuttable:
            whole = [np.frombuffer(x, self.dtype) for x in self.fill(texts.to_pylist())]
            return np.concatenate(whole), np.concatenate([[0], np.cumsum([len(x) for x in whole])])
        odd = pc.match_substring_regex(texts, _ODD)
        for s in self.specials:
            odd = pc.or_(odd, pc.match_substring(texts, s))
        split = pc.split_pattern(pc.if_else(odd, pa.scalar("", pa.large_string()), texts), " ")
        starts = split.offsets.to_numpy()
        pieces = split.flatten().dictionary_encode()
        code = pieces.indices.to_numpy().copy()
        heads = pieces.dictionary.take(pa.array(code[starts[:-1]])).to_pylist()
        for k in np.flatnonzero(odd.to_numpy(zero_copy_only=False)).tolist():
            heads[k] = texts[k].as_py()
        times = np.bincount(code, minlength=len(pieces.dictionary)) - np.bincount(code[starts[:-1]], minlength=len(pieces.dictionary))
        rest = np.flatnonzero(times)
        spaced = [" " + w for w in pieces.dictionary.take(pa.array(rest)).to_pylist()]
        place = np.zeros(len(pieces.dictionary), np.int32)
        place[rest] = np.arange(len(rest))
        code = place[code]
        code[starts[:-1]] = len(rest) + np.arange(len(heads))
        packed = self.values_of(spaced, (times[rest] > 1).tolist()) + [self._whole(h) for h in heads]
        size = np.fromiter(map(len, packed), np.int32, len(packed)) // self.dtype.itemsize
        pool, begin = np.frombuffer(b"".join(packed), self.dtype), np.cumsum(size, dtype=np.int32) - size
        each = size[code]
        ends = np.cumsum(each, dtype=np.int64)
        at = np.repeat((begin[code] - (ends - each)).astype(np.int32), each)  # a slice has far fewer than 2^31 ids
        at += np.arange(len(at), dtype=np.int32)
        return pool[at], np.concatenate([[0], ends])[starts]

    def _whole(self, text: str) -> bytes:
        if any(s in text for s in self.specials):
            return self.fill([text])[0]
        return b"".join(self.values_of(cut(text))) if text else b""

    def values_of(self, pieces: list[str], often: list[bool] | None = None) -> list[bytes]:
        """Packed ids of each piece; those new and ``often`` met are kept."""
        out = list(map(self.get, pieces))
        if None not in out:
            return out
        missing = [k for k, v in enumerate(out) if v is None]
        new = self._make([pieces[k] for k in missing])
        for k in missing:
            out[k] = new[pieces[k]]
        if often:
            if len(self) > self.most:
                self.clear()
            self.update((pieces[k], out[k]) for k in missing if often[k])
        return out

    def _make(self, missing: list[str]) -> dict[str, bytes]:
        fresh, joined, parts, get = [], [], set(), self.get
        for p in missing:
            if p[1:].isalpha():
                fresh.append(p)
                continue
            if p[-1:] in ".," and p.isascii() and p[1:-1].isalpha():
                xs = (p[:-1], p[-1])
            elif m := _PLAIN.fullmatch(p):
                xs = [x for x in m.groups() if x]
            else:
                fresh.append(p)
                continue
            joined.append((p, xs))
            parts.update(xs)
        parts.difference_update(fresh)
        new = {x: v for x in parts if (v := get(x)) is not None}
        fresh += [x for x in parts if x not in new]
        new.update(zip(fresh, self.fill(fresh) if fresh else [], strict=True))
        for p, xs in joined:
            new[p] = b"".join([new[x] for x in xs])
        return new
