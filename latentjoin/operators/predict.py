"""Scores, recommendations, and what keeps items from being recommended."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.functions.vectors import wide_dot
from latentjoin.operators.als import LatentModel
from latentjoin.operators.factors import columns, renamed, small


def predict(users: DataFrame, items: DataFrame, pairs: DataFrame, rank: int, cold_start: str = "drop", mean: float | None = None) -> DataFrame:
    """``pairs`` with ``score``; pairs with an unknown id go, or get null ("nan") or ``mean``. Join sides are chosen by size."""
    how = "inner" if cold_start == "drop" else "left"
    scored = pairs.join(renamed(users, rank, "user", "u"), "user", how).join(renamed(items, rank, "item", "m"), "item", how)
    score = wide_dot(rank) if cold_start != "mean" else F.coalesce(wide_dot(rank), F.lit(mean))
    return scored.select(*pairs.columns, score.alias("score"))


def score_all(users: DataFrame, items: DataFrame, rank: int) -> DataFrame:
    """Every user with every item: as many rows as the question asks for. The size of the items' side is checked; for the best of them use ``recommend``."""
    return renamed(users, rank, "user", "u").crossJoin(small(renamed(items, rank, "item", "m"), rank)).select("user", "item", wide_dot(rank).alias("score"))


def top_n(scores: DataFrame, n: int, digits: int = 6) -> DataFrame:
    """``user, item, score, rank`` of each user's best; equal rounded scores go by item."""
    best = W.partitionBy("user").orderBy(F.round("score", digits).desc(), "item")
    return scores.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= n)


def unseen(candidates: DataFrame, inter: DataFrame) -> DataFrame:
    """Candidate pairs that were not observed."""
    return candidates.join(inter.select("user", "item"), ["user", "item"], "left_anti")


#: Items of a leaf, users of a block, and scores that a task holds at once (16 MB).
LEAF, USERS, SCORES = 512, 256, 1 << 21


def _near(points: np.ndarray, leaf: int) -> np.ndarray:
    """An order in which every ``leaf`` rows lie near each other: cut in two at the widest component, again and again."""
    order, todo = np.arange(len(points)), [(0, len(points))]
    while todo:
        a, b = todo.pop()
        if b - a > leaf:
            own = points[order[a:b]]
            half = -(-(b - a) // leaf) // 2 * leaf
            order[a:b] = order[a:b][np.argpartition(own[:, np.ptp(own, 0).argmax()], half)]
            todo += [(a, a + half), (a + half, b)]
    return order


class ItemTree:
    """Item vectors in leaves of near ones. No item of a leaf scores above what the leaf's bounds allow, so a block of users passes over
    all leaves below what each has found already; nothing else is left out, and where bounds rule out nothing every item is scored."""

    def __init__(self, m: np.ndarray, order: np.ndarray | None = None, leaf: int = LEAF):
        self.order, self.leaf = _near(m, leaf) if order is None else order, leaf
        self.m, self.at = m[self.order], np.empty(len(m), np.int64)
        self.at[self.order] = np.arange(len(m))
        starts = np.arange(0, len(m), leaf)
        self.low, self.high = (f.reduceat(self.m, starts) if len(m) else self.m for f in (np.minimum, np.maximum))
        self.column = np.full(len(m), -1, np.int32)

    def best(self, u: np.ndarray, n: int, row: np.ndarray, seen: np.ndarray, digits: int = 6) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Row of ``u``, item and score of each row's ``n`` best without the pairs (``row``, ``seen``), best first; scores equal in ``digits`` go by item."""
        bound = np.maximum(u, 0) @ self.high.T + np.minimum(u, 0) @ self.low.T
        slack = 1.1 * 10.0**-digits + 1e-12 * np.abs(bound).max(initial=0)  # a lower score rounds to less
        seen, top, held, step = self.at[seen], np.full((len(u), n), -np.inf), [], 2
        left = np.argsort(-bound.max(0, initial=-np.inf))
        while len(left):
            at = (left[:step, None] * self.leaf + np.arange(self.leaf)).ravel()
            at, left = at[at < len(self.m)], left[step:]
            scores = u @ self.m[at].T
            self.column[at] = np.arange(len(at))
            known = self.column[seen]
            scores[row[known >= 0], known[known >= 0]] = -np.inf
            self.column[at] = -1
            few = np.partition(scores, len(at) - n, 1)[:, -n:] if len(at) > n else scores
            top = np.partition(np.hstack([top, few]), few.shape[1], 1)[:, -n:]
            floor = top.min(1, keepdims=True) - slack
            r, c = np.nonzero((scores >= floor) & (scores > -np.inf))
            held.append((r, at[c]))
            left = left[~(bound[:, left] < floor).all(0)]
            step = min(2 * step, max(1, SCORES // max(1, len(u) * self.leaf)))
        r, at = (np.concatenate([h[k] for h in held] or [np.zeros(0, np.int64)]) for k in (0, 1))
        score = sum((u[r, k] * self.m[at, k] for k in range(u.shape[1])), np.zeros(len(r)))
        some = score >= floor[r, 0] if len(r) else slice(0)
        r, item, score = r[some], self.order[at[some]], score[some]
        order = np.lexsort((item, -_round(score, digits), r))
        r, item, score = r[order], item[order], score[order]
        some = np.arange(len(r)) - np.searchsorted(r, r) < n
        return r[some], item[some], score[some]


def _round(x: np.ndarray, digits: int) -> np.ndarray:
    """Halves go away from zero, as in SQL."""
    x = x * 10.0**digits
    return np.where(np.abs(np.fmod(x, 1)) == 0.5, np.trunc(x) + np.sign(x), np.rint(x)) / 10.0**digits


def _tree(items: DataFrame, rank: int, limit: int):
    """Ids in order, and a broadcast of vectors and leaves. The size of the items is checked."""
    table = items.select("id", *columns(rank))
    size = table.count() * (rank + 1) * 8
    if size > limit:
        raise ValueError(f"{size} bytes of item vectors exceed the limit; filter items or score by blocks with score_all and top_n")
    table = table.orderBy("id").toArrow()
    ids = table["id"].to_numpy() if pa.types.is_integer(table.schema.field("id").type) else np.array(table["id"].to_pylist(), str)
    m = np.stack([table[c].to_numpy() for c in columns(rank)], 1).astype(float) if len(table) else np.zeros((0, rank))
    return items.sparkSession.sparkContext.broadcast((ids, m, _near(m, LEAF)))


def _blocks(batch: pa.RecordBatch, rank: int, block: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Users of a batch and their vectors, those of like direction together."""
    u = np.stack([batch.column(c).to_numpy(zero_copy_only=False) for c in columns(rank)], 1).astype(float)
    order = _near(u / np.maximum(np.linalg.norm(u, axis=1, keepdims=True), 1e-300), block)
    for at in range(0, len(u), block):
        some = order[at : at + block]
        yield batch.take(pa.array(some)), u[some]


def recommend(model: LatentModel, n: int, exclude: DataFrame | None = None, item_filter: DataFrame | None = None, block: int = USERS, limit: int = 1 << 30) -> DataFrame:
    """``user, recs``: the best items of each user as an array of (item, score), those in ``exclude`` left out.

    Item vectors go to every task (their size is checked) in leaves; a task takes its users block by block, and each block the leaves in
    which one of its users may find more. Besides the items, a task holds some 16 MB of scores.
    """
    items = model.item_factors if item_filter is None else model.item_factors.join(item_filter, "id", "left_semi")
    shared, rank = _tree(items, model.rank, limit), model.rank
    user_type, item_type = (dict(t.dtypes)["id"] for t in (model.user_factors, model.item_factors))
    rows = model.user_factors.select("id", *columns(rank))
    if exclude is not None:
        rows = rows.join(exclude.groupBy(F.col("user").alias("id")).agg(F.collect_set("item").alias("_seen")), "id", "left")
    else:
        rows = rows.withColumn("_seen", F.lit(None).cast(f"array<{item_type}>"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, m, order = shared.value
        tree = ItemTree(m, order)
        kind = pa.from_numpy_dtype(ids.dtype) if ids.dtype.kind in "iu" else pa.string()
        for batch in batches:
            for own, u in _blocks(batch, rank, block) if batch.num_rows else ():
                lists = own.column("_seen")
                seen = lists.flatten().to_numpy(zero_copy_only=False).astype(ids.dtype if ids.dtype.kind in "iu" else str)
                row = np.repeat(np.arange(len(u)), lists.value_lengths().fill_null(0).to_numpy())
                place = np.minimum(np.searchsorted(ids, seen), max(0, len(ids) - 1))
                known = ids[place] == seen if len(ids) else np.zeros(len(seen), bool)
                r, item, score = tree.best(u, n, row[known], place[known])
                recs = pa.StructArray.from_arrays([pa.array(ids[item], kind), pa.array(score)], ["item", "score"])
                ends = pa.array(np.searchsorted(r, np.arange(len(u) + 1)).astype(np.int32))
                yield pa.RecordBatch.from_arrays([own.column("id"), pa.ListArray.from_arrays(ends, recs)], ["user", "recs"])

    return rows.mapInArrow(run, f"user {user_type}, recs array<struct<item: {item_type}, score: double>>")


def best_unseen(model: LatentModel, n: int, exclude: DataFrame | None = None) -> DataFrame:
    """What ``top_n`` of all unseen pairs gives, ``user, item, score, rank``, without making these pairs."""
    recs = recommend(model, n, exclude).select("user", F.posexplode("recs").alias("p", "r"))
    return recs.select("user", "r.item", "r.score", (F.col("p") + 1).alias("rank"))


def score_summary(users: DataFrame, items: DataFrame, rank: int, limit: int = 1 << 30) -> DataFrame:
    """``user, n, mean, best`` of every user's scores over all items: the mean is the score of the mean item, the best is found by leaves."""
    shared, kind = _tree(items, rank, limit), dict(users.dtypes)["id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, m, order = shared.value
        tree, none = ItemTree(m, order), np.zeros(0, np.int64)
        for batch in batches if len(ids) else ():  # without items there are no pairs
            for own, u in _blocks(batch, rank, USERS) if batch.num_rows else ():
                _, _, best = tree.best(u, 1, none, none)
                yield pa.RecordBatch.from_arrays([own.column("id"), pa.array(np.full(len(u), len(ids))), pa.array(u @ m.mean(0)), pa.array(best)], ["user", "n", "mean", "best"])

    return users.select("id", *columns(rank)).mapInArrow(run, f"user {kind}, n long, mean double, best double")
