"""Language-model scores by a hierarchical Pitman-Yor model: seating sampled by Gibbs, predictive probabilities averaged.

Each token is a customer of the restaurant of its context, the token before it (by ``CONTEXTS`` hash values), and the
restaurants of all contexts share one parent, whose customers are their tables. The parent's base is uniform over the
known tokens and one unknown. Words are dealt by hash over partitions, each with its occurrences in training and in scored texts, so a
partition holds all customers and tables of its words. What restaurants need to know of other words is their numbers of
customers and tables alone: every sweep writes its sums, and the next one and the scores use the totals over all
partitions, so that each sample's probabilities add up to one.

A sweep draws the number of tables of every pair and of every word anew, which seats all customers at once: with a gamma
variable for each restaurant's tables and with the parent's shares drawn, pairs no longer depend on each other, and
t tables of c customers have the probability S(c, t) * rate^t, where S are the generalised Stirling numbers. Random
numbers are functions of the word, its context and the sweep, so they do not depend on how words are dealt.
"""

from __future__ import annotations

import functools
import math
import pickle
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latentjoin.llm.shared import get_file, open_store, put_file, scratch, settle, slices, stored, trim

CONTEXTS, SAMPLES = 1 << 18, 3
#: Scores are sums of whole numbers of this.
UNIT = 1e-10
#: Bytes of text for each partition of words.
PART_BYTES = 5 << 20
#: Discount and strength of context restaurants and of their parent.
LEAF, ROOT = (0.7, 1.0), (0.8, 1.0)


def _tokens(texts: pa.Array) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Distinct tokens, the codes of all tokens and each text's number of them. The end of a text is the empty token."""
    split = pc.ascii_split_whitespace(pc.fill_null(texts.cast(pa.large_string()), ""))
    pieces = split.flatten().dictionary_encode()
    codes: dict[bytes, int] = {b"": 0}
    lower = np.array([codes.setdefault(w.encode("utf-8", "surrogatepass").lower(), len(codes)) for w in pieces.dictionary.to_pylist()], np.int64)
    at = split.offsets.to_numpy() - split.offsets[0].as_py()
    flat = lower[pieces.indices.to_numpy()] if len(lower) else np.zeros(0, np.int64)
    full = flat > 0
    ends = np.concatenate([[0], np.cumsum(full)])[at[1:]]
    return list(codes), np.insert(flat[full], ends, 0), np.diff(np.concatenate([[0], ends])) + 1


def _planes(values: np.ndarray, kind: str) -> bytes:
    """First all low bytes, then the higher ones: small numbers leave planes of zeros."""
    return values.astype(kind).view("u1").reshape(-1, np.dtype(kind).itemsize).T.tobytes()


def _from_planes(data: np.ndarray, kind: str) -> np.ndarray:
    return np.ascontiguousarray(data.reshape(np.dtype(kind).itemsize, -1).T).view(kind)[:, 0]


def _pack(words: list[bytes], counts: np.ndarray, text: np.ndarray, context: np.ndarray, times: np.ndarray) -> bytes:
    """Occurrences sorted by word, then by text: for each word its bytes and how many entries, then the entries' columns (texts as steps)."""
    import zstandard

    start = np.cumsum(counts) - counts
    step = np.diff(text, prepend=0)
    step[start] = text[start]
    wide = "<u4" if len(text) and text.max() > 65535 else "<u2"
    far = "<u4" if len(context) and context.max() > 65535 else "<u2"
    body = [np.fromiter(map(len, words), "<u4", len(words)).tobytes(), b"".join(words), _planes(counts, "<u4"), _planes(step, wide), _planes(context, far), times.astype("u1").tobytes()]
    return struct.pack("<IIBBI", len(words), len(text), int(wide[-1]), int(far[-1]), len(body[1])) + zstandard.ZstdCompressor(level=3).compress(b"".join(body))


def _unpack(blob: bytes) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    import zstandard

    head = struct.calcsize("<IIBBI")
    n, m, wide, far, size = struct.unpack_from("<IIBBI", blob)
    body, at = zstandard.ZstdDecompressor().decompress(blob[head:]), 0

    def take(count: int, width: int) -> np.ndarray:
        nonlocal at
        out = np.frombuffer(body, "u1", count * width, at)
        at += out.nbytes
        return out

    lengths = take(n, 4).view("<u4")
    ends = (at + np.cumsum(lengths, dtype=np.int64)).tolist()
    words = [body[a:b] for a, b in zip([at, *ends[:-1]], ends, strict=True)]
    at += size
    counts = _from_planes(take(n, 4), "<u4").astype(np.int64)
    upto = np.cumsum(_from_planes(take(m, wide), f"<u{wide}"), dtype=np.int64)
    before = (np.concatenate([[0], upto]))[np.cumsum(counts) - counts]
    text = (upto - np.repeat(before, counts)).astype(np.int32)
    return words, counts, text, _from_planes(take(m, far), f"<u{far}").astype(np.int32), take(m, 1)


def occurrences(df: DataFrame, held: Column, partitions: int, id_col: str, text_col: str, contexts: int = CONTEXTS) -> DataFrame:
    """Rows of texts (``part`` -1: key, id, held out, number of tokens) and rows of packed occurrences by partition of the word."""
    out = pa.schema([("part", pa.int32()), ("key", pa.int64()), ("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("blob", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << 36
        settle(__name__)
        for batch in batches:
            for rows in slices(batch):
                words, code, number = _tokens(rows.column(2))
                n, text = len(number), np.repeat(np.arange(len(number)), number)
                hashed = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
                before = np.concatenate([[0], code[:-1]])
                before[np.concatenate([[0], np.cumsum(number)[:-1]])] = 0  # a text begins after an end
                context = (hashed % np.uint64(contexts)).astype(np.int64)[before]
                part = ((hashed >> np.uint64(32)) % np.uint64(partitions)).astype(np.int64)
                by_part = np.argsort(part, kind="stable")  # words get numbers in the order of their partitions
                words, part = [words[k] for k in by_part.tolist()], part[by_part]
                key = np.argsort(by_part, kind="stable")[code]
                del code, before  # a slice's arrays are the most that a worker holds
                key *= n
                key += text
                key *= contexts
                key += context
                del text, context
                key, times = np.unique(key, return_counts=True)
                more = (times + 254) // 255  # entries hold up to 255 occurrences
                key, times = np.repeat(key, more), np.where(np.arange(more.sum()) == np.repeat(np.cumsum(more) - 1, more), np.repeat(times - 255 * (more - 1), more), 255)
                context, key = key % contexts, key // contexts
                text, code = key % n, key // n
                part = part[code]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, -1, "i4")), pa.array(base + np.arange(n)), rows.column(0).cast(pa.int64()), rows.column(1), pa.array(number.astype("i8")), pa.nulls(n, pa.binary())], schema=out)
                cuts = np.flatnonzero(np.diff(part)) + 1
                here = [slice(a, b) for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(part)], strict=True)]
                packed = []
                for s in here:
                    own, counts = np.unique(code[s], return_counts=True)
                    packed.append(_pack([words[k] for k in own.tolist()], counts, text[s], context[s], times[s]))
                m = len(here)
                # the key of a blob is that of its first text, and n_tokens the number of its texts, for their training flags
                flags = np.packbits(rows.column(1).to_numpy(zero_copy_only=False).astype(bool)).tobytes()
                yield pa.RecordBatch.from_arrays([pa.array(np.array([part[s.start] for s in here], "i4")), pa.array(np.full(m, base)), pa.nulls(m, pa.int64()), pa.nulls(m, pa.bool_()), pa.array(np.full(m, n)), pa.array([struct.pack("<I", len(flags)) + flags + p for p in packed], pa.binary())], schema=out)
                base += n
                del words, hashed, key, times, context, code, part, packed
                trim()

    return df.select(F.col(id_col).cast("long").alias("doc_id"), held.alias("held"), F.col(text_col).alias("text")).mapInArrow(run, "part int, key long, doc_id long, held_out boolean, n_tokens long, blob binary")


#: Up to so many customers the Stirling numbers come from their recursion, beyond it from a contour integral.
LIGHT = 1000


@functools.lru_cache(2)
def _stirling_rows(discount: float) -> list[np.ndarray]:
    """For c up to ``LIGHT`` the logarithms of S(c, 1) to S(c, c); S(c + 1, t) = S(c, t - 1) + (c - discount * t) * S(c, t)."""
    rows = [np.zeros(0), np.zeros(1)]
    for c in range(1, LIGHT):
        stay = np.append(rows[c] + np.log(c - discount * np.arange(1, c + 1)), -np.inf)
        rows.append(np.logaddexp(stay, np.insert(rows[c], 0, -np.inf)))
    return rows


def _log_gamma(x: np.ndarray) -> np.ndarray:
    """For x > 0, by Stirling's series at x + 8."""
    y = x + 8
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - sum(np.log(x + k) for k in range(8))


def _log_coefficient(c: np.ndarray, t: np.ndarray, d: float, nodes: int = 96) -> np.ndarray:
    """log of the coefficient of z^c in (1 - (1 - z)^d)^t, t real: S(c, t) is that times c! / (t! d^t).

    With w = 1 - z the contour is the parabola w = a (1 + iu)^2 around the cut, through the saddle point unless that lies too near the cut.
    """
    low, high = np.full(t.shape, -90.0), np.full(t.shape, -1e-12)
    for _ in range(40):
        x = (low + high) / 2
        above = np.log(t * d / (c + 1)) + (d - 1) * x - np.log(-np.expm1(d * x)) + np.log(-np.expm1(x)) > 0
        low, high = np.where(above, x, low), np.where(above, high, x)
    a = np.maximum(np.exp((low + high) / 2), 1 / (c + 1))
    p = 1 - a**d
    bend = t * (d * (1 - d) * a ** (d - 2) * p - d * d * a ** (2 * d - 2)) / p**2 + (c + 1) / (1 - a) ** 2
    h = np.minimum(0.25 / (2 * a * np.sqrt(np.maximum(bend, 1e-300))), 0.12)[..., None]
    v = 1 + 1j * h * (np.arange(nodes) + 0.5)
    w = a[..., None] * v * v
    phi = t[..., None] * np.log(1 - w**d) - (c[..., None] + 1) * np.log(1 - w)
    top = phi.real.max(-1)
    return top + np.log(((np.exp(phi - top[..., None]) * 2 * a[..., None] * v).real * h).sum(-1) / math.pi)


_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]


def uniforms(key: np.ndarray, *of: int) -> np.ndarray:
    """A number in (0, 1) for each 64-bit key, another one for other numbers ``of``."""
    for x in of:
        key = key + np.uint64((x + 1) * int(_ODD[0]) % (1 << 64))
        key = (key ^ (key >> np.uint64(30))) * _ODD[1]
        key = (key ^ (key >> np.uint64(27))) * _ODD[2]
        key = key ^ (key >> np.uint64(31))
    return ((key >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


def gammas(shape: np.ndarray, key: np.ndarray, *of: int) -> np.ndarray:
    """Gamma variables of these shapes (0 for 0), by squeezed normal draws that are tried anew until they fit."""
    few = shape < 1
    d = np.where(few, shape + 1, shape) - 1 / 3
    out, todo, attempt = np.zeros(len(shape)), np.flatnonzero(shape > 0), 0
    while len(todo):
        u, v, w = (uniforms(key[todo], *of, attempt, k) for k in range(3))
        x, own = np.sqrt(-2 * np.log(u)) * np.cos(2 * np.pi * v), d[todo]
        cube = (1 + x / np.sqrt(9 * own)) ** 3
        fits = (cube > 0) & (np.log(w) < 0.5 * x * x + own - own * cube + own * np.log(np.maximum(cube, 1e-300)))
        out[todo[fits]] = (own * cube)[fits]
        todo, attempt = todo[~fits], attempt + 1
    some = few & (shape > 0)
    out[some] *= uniforms(key[some], *of, 1 << 20) ** (1 / shape[some])
    return out


def draw_tables(customers: np.ndarray, rate: np.ndarray, discount: float, uniform: np.ndarray) -> np.ndarray:
    """For each number c >= 1 of customers a number t of tables by probability S(c, t) * rate^t; 0 for none. ``uniform`` decides."""
    out = np.minimum(customers, 1).astype(np.int64)
    with np.errstate(divide="ignore"):
        log_rate = np.log(rate)
    order = np.argsort(customers, kind="stable")
    ordered = customers[order]
    cuts = [*np.flatnonzero(np.diff(ordered, prepend=-1)).tolist(), len(order)]
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        c = int(ordered[a])
        if c < 2 or c > LIGHT:
            continue
        row, t = _stirling_rows(discount)[c], np.arange(1, c + 1)
        for at in range(a, b, max(1, (1 << 19) // c)):
            some = order[at : min(b, at + max(1, (1 << 19) // c))]
            logs = row + log_rate[some][:, None] * t
            upto = np.cumsum(np.exp(logs - logs.max(1, keepdims=True)), 1)
            out[some] = 1 + (upto < (uniform[some] * upto[:, -1])[:, None]).sum(1)
    heavy = order[np.searchsorted(ordered, LIGHT, "right") :]
    for at in range(0, len(heavy), 64):
        some = heavy[at : at + 64]
        out[some] = _draw_heavy(customers[some].astype(float), log_rate[some], discount, uniform[some])
    return out


def _draw_heavy(c: np.ndarray, log_rate: np.ndarray, d: float, uniform: np.ndarray, degree: int = 16) -> np.ndarray:
    """The same for many customers: the logarithm is a smooth function of t, interpolated over nine deviations about its mode."""
    low, high = np.full(len(c), -300.0), np.full(len(c), -1e-12)
    for _ in range(50):
        x = (low + high) / 2
        above = log_rate + (d - 1) * x + np.log(-np.expm1(x)) > np.log(c + 1)
        low, high = np.where(above, x, low), np.where(above, high, x)
    mode = np.clip(np.exp(log_rate) / d * -np.expm1(d * low), 1, c)
    reach = 9 * np.sqrt(mode) + 12
    first, last = np.floor(np.maximum(1, mode - reach)), np.floor(np.minimum(c, mode + reach))
    angle = np.pi * (np.arange(degree) + 0.5) / degree
    t = (first + last)[:, None] / 2 + (last - first)[:, None] / 2 * np.cos(angle)
    smooth = _log_coefficient(np.repeat(c[:, None], degree, 1), t, d) - np.log(t)  # the coefficient has a zero at t = 0
    weights = 2 / degree * np.cos(np.arange(degree)[:, None] * angle)
    weights[0] /= 2
    series = smooth @ weights.T
    out = np.empty(len(c), np.int64)
    for k, (a, b) in enumerate(zip(first.tolist(), last.tolist(), strict=True)):
        grid = np.arange(a, b + 1)
        x = (2 * grid - a - b) / max(b - a, 1)
        logs = np.polynomial.chebyshev.chebval(x, series[k]) - _log_gamma(grid) + grid * (log_rate[k] - math.log(d))
        upto = np.cumsum(np.exp(logs - logs.max()))
        out[k] = int(a) + np.searchsorted(upto, uniform[k] * upto[-1], "right")
    return out


class Seats:
    """Tables of many restaurants' dishes (numbered 0 to n - 1), as one run of table sizes ordered by dish.

    Moves single customers, with table sizes; ``draw_tables`` gives the same numbers of tables at once (tested).
    """

    def __init__(self, customers: np.ndarray, rng: np.random.Generator):
        """Any seating will do to begin with: about the square root of the customers as tables of near equal size."""
        self.customers, self.rng = customers.astype(np.int64), rng
        tables = np.ceil(np.sqrt(customers)).astype(np.int64)
        self.dish = np.repeat(np.arange(len(customers)), tables)
        place = np.arange(len(self.dish)) - np.repeat(np.cumsum(tables) - tables, tables)
        whole, rest = np.divmod(customers, np.maximum(tables, 1))
        self.size = whole[self.dish] + (place < rest[self.dish])

    def tables(self) -> np.ndarray:
        return np.bincount(self.dish, minlength=len(self.customers))

    def leave(self, dishes: np.ndarray) -> None:
        """One customer of each of these (distinct) dishes, chosen evenly, gets up."""
        start = np.cumsum(self.customers) - self.customers
        seat = start[dishes] + (self.rng.random(len(dishes)) * self.customers[dishes]).astype(np.int64)
        self.size[np.searchsorted(np.cumsum(self.size), seat, "right")] -= 1
        self.customers[dishes] -= 1
        keep = self.size > 0
        self.dish, self.size = self.dish[keep], self.size[keep]

    def enter(self, dishes: np.ndarray, fresh: np.ndarray, discount: float) -> None:
        """One customer of each of these dishes sits down: at a new table by weight ``fresh``, else by size less discount."""
        weight = self.size - discount
        ends = np.cumsum(weight)
        per = np.bincount(self.dish, weight, len(self.customers))
        first = np.searchsorted(self.dish, dishes)
        draw = self.rng.random(len(dishes)) * (per[dishes] + fresh)
        joins = draw < per[dishes]
        at = np.searchsorted(ends, np.where(first > 0, ends[np.maximum(first - 1, 0)], 0)[joins] + draw[joins], "right") if len(ends) else np.zeros(0, np.int64)
        last = np.searchsorted(self.dish, dishes[joins], "right") - 1
        self.size[np.minimum(np.maximum(at, first[joins]), last)] += 1
        new = dishes[~joins]
        self.customers[dishes] += 1
        self.dish = np.concatenate([self.dish, new])
        order = self.dish.argsort(kind="stable")
        self.dish, self.size = self.dish[order], np.concatenate([self.size, np.ones(len(new), np.int64)])[order]

    def follow(self, customers: np.ndarray, fresh: np.ndarray, discount: float, rounds: int = 8) -> None:
        """Customers come and go until the numbers are these; beyond ``rounds`` the rest joins or leaves tables in their order."""
        for _ in range(rounds):
            more, less = np.flatnonzero(customers > self.customers), np.flatnonzero(customers < self.customers)
            if len(less):
                self.leave(less)
            if len(more):
                self.enter(more, fresh[more], discount)
        change = customers - self.customers
        if change.any():
            self.size += np.where(np.diff(self.dish, prepend=-1) > 0, np.maximum(change, 0)[self.dish], 0)
            lose = np.maximum(-change, 0)
            before = np.cumsum(self.size) - self.size
            start = before[np.searchsorted(self.dish, np.arange(len(customers)))[self.dish]]
            self.size = self.size - np.clip(lose[self.dish] - (before - start), 0, self.size)
            keep = self.size > 0
            self.dish, self.size, self.customers = self.dish[keep], self.size[keep], customers.astype(np.int64)


def _squeeze(sums: np.ndarray) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(sums.astype("<i8").tobytes())


def _freeze(words: list[bytes], **arrays: np.ndarray) -> bytes:
    """Words and arrays as one compressed value."""
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(pickle.dumps((np.fromiter(map(len, words), "<u4", len(words)), b"".join(words), arrays), protocol=5))


def _thaw(blob: bytes) -> tuple[list[bytes], dict[str, np.ndarray]]:
    import zstandard

    lengths, joined, arrays = pickle.loads(zstandard.ZstdDecompressor().decompress(blob))
    ends = np.cumsum(lengths, dtype=np.int64).tolist()
    return [joined[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)] if ends else [], arrays


class Entries:
    """Occurrences of some texts' words of one partition."""

    def __init__(self, table: pa.Table):
        self.codes: dict[bytes, int] = {}
        word, text_of, context, times, held = [], [], [], [], []
        self.slices: list[tuple[int, int, int]] = []  # first key, number of texts, where the slice's entries end
        for first, n, blob in sorted(zip(table["key"].to_pylist(), table["n_tokens"].to_pylist(), table["blob"].to_pylist(), strict=True)):
            size = struct.unpack_from("<I", blob)[0]
            flags = np.unpackbits(np.frombuffer(blob, "u1", size, 4), count=n).astype(bool)
            words, counts, text, ctx, number = _unpack(blob[4 + size :])
            codes = self.codes
            own = np.fromiter((codes.setdefault(w, len(codes)) for w in words), np.int32, len(words))
            word.append(np.repeat(own, counts))
            text_of.append(text)
            context.append(ctx)
            times.append(number)
            held.append(flags[text])
            self.slices.append((first, n, len(text) + (self.slices[-1][2] if self.slices else 0)))
        self.word, self.text, self.context, self.times, self.held = map(np.concatenate, (word, text_of, context, times, held))


def _pair_counts(table: pa.Table, contexts: int) -> bytes:
    """Of training texts: how often each word follows each context, by word."""
    own = Entries(table)
    train = ~own.held
    pairs, at = np.unique(own.word[train].astype(np.int64) * contexts + own.context[train], return_inverse=True)
    return _freeze(list(own.codes), pairs=pairs, counts=np.bincount(at, own.times[train], len(pairs)).astype(np.int64))


class Restaurants:
    """All customers of one partition's words in training texts; at most ``contexts`` pairs a word."""

    def __init__(self, frozen: list[bytes], contexts: int = CONTEXTS):
        import xxhash

        codes: dict[bytes, int] = {}
        pairs, counts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for words, arrays in map(_thaw, frozen):
            own = np.fromiter((codes.setdefault(w, len(codes)) for w in words), np.int64, len(words))
            pairs.append(own[arrays["pairs"] // contexts] * contexts + arrays["pairs"] % contexts)
            counts.append(arrays["counts"])
        self.words = sorted(codes)  # the same numbers in whatever order the parts came
        rank = np.zeros(len(codes), np.int64)
        rank[[codes[w] for w in self.words]] = np.arange(len(codes))
        flat = np.concatenate(pairs)
        self.pairs, at = np.unique(rank[flat // contexts] * contexts + flat % contexts, return_inverse=True)
        self.pair_count = np.bincount(at, np.concatenate(counts), len(self.pairs)).astype(np.int64)
        self.count = np.bincount(self.pairs // contexts, self.pair_count, len(codes)).astype(np.int64)
        self.key = np.fromiter(map(xxhash.xxh3_64_intdigest, self.words), np.uint64, len(self.words))


def _sums(pairs: np.ndarray, tables: np.ndarray, customers: np.ndarray, root: np.ndarray, contexts: int = CONTEXTS) -> np.ndarray:
    """Tables by context and the parent's customers and tables, of one partition."""
    return np.concatenate([np.bincount(pairs % contexts, tables, contexts), [customers.sum(), root.sum()]]).astype("<i8")


def sweep(pairs: np.ndarray, pair_count: np.ndarray, customers: np.ndarray, root: np.ndarray, key: np.ndarray, totals: np.ndarray, known: int, seed: tuple[int, int], contexts: int = CONTEXTS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All tables of one partition drawn anew: the pairs', and of the words in the parent the customers and tables.

    ``customers`` and ``root`` are those of the sweep before, ``key`` hash values of the words, ``totals`` the sums over all partitions. Restaurants'
    gamma variables are the same in all partitions. Of the parent's mass, what belongs to no table yet goes to all words alike.
    """
    shared = np.random.default_rng(seed)
    loads = shared.gamma(LEAF[1] / LEAF[0] + totals[:contexts])
    c, t = float(totals[contexts]), float(totals[contexts + 1])
    top, rest = shared.gamma(ROOT[1] / ROOT[0] + t), shared.gamma(ROOT[1] + ROOT[0] * t)
    word = pairs // contexts
    share = (gammas(np.maximum(customers - ROOT[0] * root, 0.0), key, *seed, 0) + rest / (known + 1)) / (ROOT[1] + c)
    tables = np.ones(len(pairs), np.int64)  # a single customer has one table
    many = np.flatnonzero(pair_count > 1)
    of, context = word[many], pairs[many] % contexts
    of_pair = key[of] ^ (context.astype(np.uint64) + np.uint64(1)) * _ODD[2]
    tables[many] = draw_tables(pair_count[many].astype(np.int64), LEAF[0] * loads[context] * share[of], LEAF[0], uniforms(of_pair, *seed, 1))
    customers = np.bincount(word, tables, len(customers)).astype(np.int64)
    return tables, customers, draw_tables(customers, np.full(len(customers), ROOT[0] * top / (known + 1)), ROOT[0], uniforms(key, *seed, 2))


def score_documents(df: DataFrame, held: Column, id_col: str = "doc_id", text_col: str = "text", partitions: int | None = None, slices_at_once: int = 128, seed: int = 11, burn: int = 2, contexts: int = CONTEXTS) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` for every row.

    Tokens are the words of the text, A-Z in lower case, and one end. Learns from rows whose ``held`` is not true. ``base_score`` is
    the add-one unigram's; ``score`` the log10 of the averaged predictive probabilities. A null text counts as empty
    and so has its end alone; a null id may be held out or not, as ``held`` says (null: not); repeated rows count and
    come back as often as they occur; an empty table gives no rows.

    Counting and scoring take a partition's words by groups of about ``slices_at_once`` slices of texts, so that a word
    of every text does not gather in one task; seating takes a partition's word and context counts, which are bounded
    by words times contexts. Of ``burn + SAMPLES`` sweeps the last ones are kept. The number of partitions follows the bytes of text; scores do not depend
    on it. Very long texts are slices of their own; there are no ties; ``df`` may hold other columns of any name.
    """
    n = partitions or max(8, math.ceil((df.agg(F.sum(F.octet_length(text_col))).first()[0] or 0) / PART_BYTES))
    data = stored(occurrences(df, F.coalesce(held, F.lit(False)), n, id_col, text_col, contexts), "occurrences")
    texts = data.where("part < 0").select("key", "doc_id", "held_out", "n_tokens")
    salts = max(1, math.ceil(data.where("part >= 0").select("key").distinct().count() / slices_at_once))
    blobs = data.where("part >= 0").select("part", F.pmod(F.xxhash64("key"), F.lit(salts)).cast("int").alias("salt"), "key", "n_tokens", "blob")

    count_schema = pa.schema([("part", pa.int32()), ("counts", pa.binary())])
    counts = blobs.groupBy("part", "salt").applyInArrow(lambda t: pa.table([[t["part"][0].as_py()], [_pair_counts(t, contexts)]], schema=count_schema), "part int, counts binary")
    folder = scratch(df.sparkSession, "seats")  # what changes from sweep to sweep, a file a partition; what does not is written once
    store, root_path = open_store(folder)
    store.create_dir(root_path, recursive=True)
    base_schema = pa.schema([("part", pa.int32()), ("sums", pa.binary()), ("words", pa.binary()), ("pairs", pa.binary())])
    sums_type = pa.schema([("part", pa.int32()), ("sums", pa.binary())])

    def begin(table: pa.Table) -> pa.Table:
        """About the square root of the customers as tables."""
        own, root_of = Restaurants(table["counts"].to_pylist(), contexts), lambda x: np.ceil(np.sqrt(x)).astype(np.int64)
        part, tables = table["part"][0].as_py(), root_of(own.pair_count)
        customers = np.bincount(own.pairs // contexts, tables, len(own.words)).astype(np.int64)
        root = root_of(customers)
        put_file(folder, f"0-{part}", _freeze([], customers=customers.astype("<u4"), root=root.astype("<u4")))
        sums = [[own.count.sum(), (own.count > 0).sum()], np.bincount(own.pairs % contexts, own.pair_count, contexts), _sums(own.pairs, tables, customers, root, contexts)]
        fixed = _freeze([], pairs=np.frombuffer(_planes(np.diff(own.pairs, prepend=0), "<i8"), "u1"), pair_count=own.pair_count.astype("<u4"))
        return pa.table([[part], [_squeeze(np.concatenate(sums))], [_freeze(own.words)], [fixed]], schema=base_schema)

    def stepper(totals: np.ndarray, known: int, number: int):
        def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            import xxhash

            for batch in batches:
                for part, words, fixed in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                    named, (_, own), (_, now) = _thaw(words.as_py())[0], _thaw(fixed.as_py()), _thaw(get_file(folder, f"{number}-{part}"))
                    key = np.fromiter(map(xxhash.xxh3_64_intdigest, named), np.uint64, len(named))
                    pairs = np.cumsum(_from_planes(own["pairs"], "<i8"))
                    tables, customers, root = sweep(pairs, own["pair_count"], now["customers"].astype(np.int64), now["root"].astype(np.int64), key, totals, known, (seed, number), contexts)
                    kept = {"tables": tables.astype("<u4")} if number >= burn else {}
                    put_file(folder, f"{number + 1}-{part}", _freeze([], customers=customers.astype("<u4"), root=root.astype("<u4"), **kept))
                    yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([_squeeze(_sums(pairs, tables, customers, root, contexts))])], schema=sums_type)

        return step

    def add_up(table: pa.Table) -> pa.Table:
        import zstandard

        total = 0
        for x in table["sums"]:
            total = total + np.frombuffer(zstandard.ZstdDecompressor().decompress(x.as_py()), "<i8")
        return pa.table([[_squeeze(total)]], names=["sums"])

    def total(rows: DataFrame, wide: int) -> np.ndarray:
        """At most 32 rows of as many sums come to the driver, whatever the corpus."""
        import zstandard

        added = rows.select("part", "sums").groupBy(F.pmod("part", F.lit(32)).alias("of")).applyInArrow(add_up, "sums binary").collect()
        out = np.zeros(wide, "i8")
        for r in added:
            out += np.frombuffer(zstandard.ZstdDecompressor().decompress(r.sums), "<i8")
        return out

    base = stored(counts.groupBy("part").applyInArrow(begin, "part int, sums binary, words binary, pairs binary"), "restaurants")
    sums = total(base, 2 + contexts + contexts + 2)
    train_tokens, known, seated, totals = int(sums[0]), int(sums[1]), sums[2 : 2 + contexts].astype(float), sums[2 + contexts :]
    kept_totals = []
    for number in range(burn + SAMPLES):
        swept = stored(base.select("part", "words", "pairs").mapInArrow(stepper(totals, known, number), "part int, sums binary"), "sums")
        totals = total(swept, contexts + 2)
        if number >= burn:
            kept_totals.append(totals)
    each = np.array(kept_totals)
    all_tables, root_sums = each[:, :contexts].astype(float), each[:, contexts:].tolist()
    parts_schema = pa.schema([("slice", pa.int64()), ("n", pa.int64()), ("blob", pa.binary())])
    sums_schema = pa.schema([("key", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def partial(left: pa.Table, right: pa.Table) -> pa.Table:
        """For each slice of texts one row: the texts met here and their partial sums."""
        import zstandard

        if not len(left):
            return parts_schema.empty_table()
        own = Entries(left)
        words, state = [], {}
        for part, named, fixed in zip(right["part"].to_pylist(), right["words"], right["pairs"], strict=True):
            words, (_, arrays) = _thaw(named.as_py())[0], _thaw(fixed.as_py())
            pairs, pair_count = np.cumsum(_from_planes(arrays["pairs"], "<i8")), arrays["pair_count"]
            state = {"pairs": pairs, "pair_count": pair_count, "count": np.bincount(pairs // contexts, pair_count, len(words))}
            for sample in range(SAMPLES):
                _, now = _thaw(get_file(folder, f"{burn + sample + 1}-{part}"))
                state |= {f"tables{sample}": now["tables"], f"parent{sample}": now["customers"] - ROOT[0] * now["root"]}
        code = {w: k for k, w in enumerate(words)}
        of_word = np.fromiter((code.get(w, -1) for w in own.codes), np.int64, len(own.codes))
        number = lambda name: np.append(state.get(name, np.zeros(0)), 0)  # noqa: E731  a last place for what is unknown
        word, pairs, context = of_word[own.word], state.get("pairs", np.zeros(0, np.int64)), own.context
        wanted = word * contexts + context
        at = np.searchsorted(pairs, wanted)
        at[(word < 0) | (np.append(pairs, -1)[at] != wanted)] = len(pairs)
        seen, mean = number("count")[word], 0.0
        for s, (c, t) in enumerate(root_sums):
            parent = (number(f"parent{s}") + (ROOT[1] + ROOT[0] * t) / (known + 1)) / (ROOT[1] + c)
            there = number("pair_count") - LEAF[0] * number(f"tables{s}")
            mean = mean + (there[at] + (LEAF[1] + LEAF[0] * all_tables[s])[context] * parent[word]) / (LEAF[1] + seated)[context]
        # logarithms as whole numbers of 1e-10: their sums are exact in any order and pack well
        columns = [seen > 0, *(np.rint(-np.log10(x) / UNIT) for x in ((seen + 1) / (train_tokens + known + 1), mean / SAMPLES))]
        rows, begin = [], 0
        for first, texts_here, end in own.slices:
            some = slice(begin, end)
            met = np.flatnonzero(np.bincount(own.text[some], minlength=texts_here))
            added = [np.bincount(own.text[some], own.times[some] * v[some], texts_here)[met] for v in columns]
            blob = b"".join([_planes(np.diff(met, prepend=0), "<u4"), _planes(added[0], "<u4"), _planes(added[1], "<i8"), _planes(added[2], "<i8")])
            rows.append((first, texts_here, zstandard.ZstdCompressor(level=1).compress(blob)))
            begin = end
        return pa.table(list(map(list, zip(*rows, strict=True))), schema=parts_schema)

    def whole(table: pa.Table) -> pa.Table:
        """Sums of a slice's texts over all partitions."""
        import zstandard

        texts_here = table["n"][0].as_py()
        total = np.zeros((3, texts_here), np.int64)
        for packed in table["blob"]:
            body = np.frombuffer(zstandard.ZstdDecompressor().decompress(packed.as_py()), "u1")
            m = len(body) // 24
            met = np.cumsum(_from_planes(body[: 4 * m], "<u4"), dtype=np.int64)
            total[0, met] += _from_planes(body[4 * m : 8 * m], "<u4")
            total[1, met] += _from_planes(body[8 * m : 16 * m], "<i8")
            total[2, met] += _from_planes(body[16 * m :], "<i8")
        keys = table["slice"][0].as_py() + np.arange(texts_here)
        return pa.table([keys, total[0], -UNIT * total[1], -UNIT * total[2]], schema=sums_schema)

    restaurants = base.select("part", "words", "pairs").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    parts = blobs.groupBy("part", "salt").cogroup(restaurants.groupBy("part", "salt")).applyInArrow(partial, "slice long, n long, blob binary")
    by_text = parts.groupBy("slice").applyInArrow(whole, "key long, n_known long, base_score double, score double")
    return texts.join(by_text, "key").select("doc_id", "held_out", "n_tokens", "n_known", F.lit(train_tokens).cast("long").alias("train_tokens"), "base_score", "score")


def perplexity(scores: DataFrame, column: str = "score") -> float:
    """Per token, over all rows of ``scores``; 1.0 for none."""
    row = scores.agg(F.sum(column).alias("s"), F.sum("n_tokens").alias("n")).first()
    return 10 ** (-row.s / row.n) if row.n else math.pow(10, 0)
