"""Quality classifier: histogram gradient-boosted trees over document statistics, flattened into arrays."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from latentjoin.llm.quality_rules import STOP_WORDS
from latentjoin.llm.shared import map_texts

FEATURES = (
    "log_words mean_word sd_word longest_word distinct_words common_word next_to_itself repeated_pairs stop_words "
    "upper digits symbols stops calls wide lines_per_word mean_line repeated_lines"
).split()
_STOP = frozenset(w.encode() for w in STOP_WORDS)
_UPPER, _LOWER, _DIGIT = slice(65, 91), slice(97, 123), slice(48, 58)
_SYMBOL, _STOPS, _CALLS = [list(s) for s in (b"#*$%&|<>~^=@_\\{}[]", b".,;:", b"!?")]


def statistics(text: str | None) -> list[float]:
    """The values named by ``FEATURES``; all 0 for a text without words. Language, source and ids play no part."""
    data = (text or "").encode("utf-8", "replace")
    words = data.split()
    n = len(words)
    if not n:
        return [0.0] * len(FEATURES)
    count = np.bincount(np.frombuffer(data, "u1"), minlength=256)
    sizes = np.fromiter(map(len, words), np.float64, n)
    seen = Counter(words)
    pairs = list(zip(words, words[1:], strict=False))
    lines = [x for x in data.split(b"\n") if x.strip()]
    visible, letters = float(sizes.sum()), max(1, int(count[_UPPER].sum() + count[_LOWER].sum()))
    return [
        float(np.log1p(n)), float(sizes.mean()), float(sizes.std()), float(sizes.max()), len(seen) / n, max(seen.values()) / n,
        sum([a == b for a, b in pairs]) / n, (len(pairs) - len(set(pairs))) / n, sum([seen[w] for w in _STOP & seen.keys()]) / n,
        count[_UPPER].sum() / letters, count[_DIGIT].sum() / visible, count[_SYMBOL].sum() / visible, count[_STOPS].sum() / visible,
        count[_CALLS].sum() / visible, count[128:].sum() / visible, len(lines) / n, float(np.log1p(visible / len(lines))), 1 - len(set(lines)) / len(lines),
    ]


@dataclass
class Forest:
    """Complete binary trees of one depth: per tree the inner nodes' features and thresholds, and the leaves' values."""

    start: float
    feature: np.ndarray  # trees x (2^depth - 1)
    threshold: np.ndarray
    leaf: np.ndarray  # trees x 2^depth

    def raw(self, x: np.ndarray) -> np.ndarray:
        """Log odds: all rows go down one level of one tree at a time."""
        total, rows, inner = np.full(len(x), self.start), np.arange(len(x)), self.feature.shape[1]
        for f, t, v in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            while inner and len(node) and node[0] < inner:
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            total += v[node - inner]
        return total

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.raw(x)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, ridge: float = 1.0, least: float = 1.0) -> Forest:
    """Boosted log loss; every level's best splits come from histograms of gradients over quantile bins.

    Splits keep a Hessian of ``least`` on both sides; a node without a useful split sends all its rows to the left. Without rows the
    score is 0.5 everywhere; with one class it is that class's smoothed share.
    """
    inner, width = (1 << depth) - 1, max(1, x.shape[1])
    feature, threshold, leaf = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, inner + 1))
    share = (y.sum() + 0.5) / (len(y) + 1)
    start = float(np.log(share / (1 - share)))
    if not len(y) or y.min() == y.max():
        return Forest(start, feature[:0], threshold[:0], leaf[:0])
    edges = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, bins + 1)[1:-1])) for k in range(width)]
    binned = np.stack([np.searchsorted(e, x[:, k], "left") for k, e in enumerate(edges)], 1)
    raw = np.full(len(y), start)
    for t in range(trees):
        p = 1 / (1 + np.exp(-raw))
        g, h, node = p - y, p * (1 - p), np.zeros(len(y), np.int64)
        for level in range(depth):
            first, n = (1 << level) - 1, 1 << level
            best = np.full(n, 1e-6)
            for k, e in enumerate(edges):
                if not len(e):
                    continue
                at = (node - first) * bins + binned[:, k]
                gs, hs = (np.bincount(at, v, n * bins).reshape(n, bins).cumsum(1) for v in (g, h))
                gl, hl, ga, ha = gs[:, : len(e)], hs[:, : len(e)], gs[:, -1:], hs[:, -1:]
                gain = gl**2 / (hl + ridge) + (ga - gl) ** 2 / (ha - hl + ridge) - ga**2 / (ha + ridge)
                gain = np.where((hl >= least) & (ha - hl >= least), gain, 0)
                top = gain.argmax(1)
                value = gain[np.arange(n), top]
                better = np.flatnonzero(value > best)
                best[better] = value[better]
                feature[t, first + better], threshold[t, first + better] = k, e[top[better]]
            node = 2 * node + 1 + (x[np.arange(len(y)), feature[t, node]] > threshold[t, node])
        gs, hs = (np.bincount(node - inner, v, inner + 1) for v in (g, h))
        leaf[t] = -rate * gs / (hs + ridge)
        raw += leaf[t, node - inner]
    return Forest(start, feature, threshold, leaf)


def _statistics_table(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    def make():
        return lambda texts: {"x": [statistics(t) for t in texts.to_pylist()]}

    return map_texts(df, id_col, text_col, [T.StructField("x", T.ArrayType(T.DoubleType(), False))], make)


def train(docs: DataFrame, labels: DataFrame, allowed, target: str = "quality", id_col: str = "doc_id", text_col: str = "text", sample: int = 20_000, **how) -> Forest:
    """Fit on at most ``sample`` labelled ids that ``allowed`` (a condition on the id) admits, chosen by a hash of the id.

    Null ids and labels teach nothing; an id with several labels has their mean, one with several texts teaches by the least of them, so
    repeated rows weigh nothing. The bounded sample of ids is broadcast; only its texts are measured. Other columns may have any name.
    """
    ids = labels.where(F.col(id_col).isNotNull() & F.col(target).isNotNull()).where(allowed).groupBy(id_col).agg(F.avg(F.col(target).cast("double")).alias("_y"))
    chosen = ids.orderBy(F.xxhash64(id_col), id_col).limit(sample)
    texts = docs.select(F.col(id_col), F.col(text_col).alias("_text")).join(F.broadcast(chosen), id_col).groupBy(id_col, "_y").agg(F.min("_text").alias("_text"))
    packed = texts.select(F.struct(id_col, "_y").alias("_key"), "_text")
    table = _statistics_table(packed, "_key", "_text").select(F.col(f"_key.{id_col}").alias("id"), F.col("_key._y").alias("y"), "x").toArrow()
    x = np.array(table["x"].to_pylist(), np.float64).reshape(-1, len(FEATURES))
    y = table["y"].to_numpy()
    order = np.lexsort((y, *x.T[::-1], table["id"].to_numpy()))  # the same rows in the same order, whichever task came first
    return fit(x[order], y[order], **how)


def score_documents(docs: DataFrame, forest: Forest, cut: float = 0.7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id column, ``score`` (0 to 1) and ``predicted`` (1 from ``cut`` on), for every row.

    Null texts count as empty, very long ones are measured whole; rows are scored one by one, so repeated rows repeat, and an empty table gives none.
    Other columns of ``docs`` may have any name.
    """

    def make():
        def work(texts: pa.Array):
            x = np.array([statistics(t) for t in texts.to_pylist()], np.float64).reshape(-1, len(FEATURES))
            return {"score": forest.score(x)}

        return work

    return map_texts(docs, id_col, text_col, [T.StructField("score", T.DoubleType())], make).withColumn("predicted", (F.col("score") >= cut).cast("int"))


def held_out(id_col: str = "doc_id", parts: int = 4, part: int = 2):
    """The condition that sets an id aside: crc32 of its text modulo ``parts``."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(parts)) == part
