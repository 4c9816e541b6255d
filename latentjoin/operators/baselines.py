"""Comparison methods: means, popularity, item neighbourhoods, gradient descent, the built-in factoriser, one machine."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.functions.solve import solve_systems, systems
from latentjoin.functions.vectors import wide_dot
from latentjoin.operators.factors import columns, hash_factors, hash_value, renamed
from latentjoin.sources.scratch import stored


def mean_predictors(inter: DataFrame) -> DataFrame:
    """In-sample RMSE of the global, user, item and combined means."""
    mu = inter.agg(F.avg("rating").alias("mu"))
    by_user, by_item = (inter.groupBy(s).agg(F.avg("rating").alias(f"{s}_mean")) for s in ("user", "item"))
    rows = inter.join(by_user, "user").join(by_item, "item").join(F.broadcast(mu))
    e = lambda p: F.sqrt(F.avg((F.col("rating") - p) * (F.col("rating") - p)))
    both = F.col("user_mean") + F.col("item_mean") - F.col("mu")
    return rows.agg(e(F.col("mu")).alias("global"), e(F.col("user_mean")).alias("by_user"), e(F.col("item_mean")).alias("by_item"), e(both).alias("combined"))


def centered(inter: DataFrame) -> DataFrame:
    """Ratings less the user's and the item's mean offset: the biased mode factorises what is left."""
    mu = inter.agg(F.avg("rating").alias("mu"))
    by_user, by_item = (inter.groupBy(s).agg(F.avg("rating").alias(f"{s}_mean")) for s in ("user", "item"))
    rows = inter.join(by_user, "user").join(by_item, "item").join(F.broadcast(mu))
    return rows.select("user", "item", (F.col("rating") - F.col("user_mean") - F.col("item_mean") + F.col("mu")).alias("rating"))


def popular_items(inter: DataFrame, n: int) -> DataFrame:
    """The n items with most interactions; equal counts go by item."""
    return inter.groupBy("item").agg(F.count("*").alias("users"), F.avg("rating").alias("mean")).orderBy(F.col("users").desc(), "item").limit(n)


def item_neighbors(inter: DataFrame, k: int, min_common: int = 1, most: int = 4096) -> DataFrame:
    """``item, neighbor, cosine, common, rank``: items most alike by cosine over users of both.

    The self-join is by user, so a pair of items costs as often as users have both. A user of over ``most`` items is dealt over several
    tasks: one side by hash, the other copied.
    """
    norm = inter.groupBy("item").agg(F.sqrt(F.sum(F.col("rating") * F.col("rating"))).alias("norm"))
    a, b = inter.select("user", F.col("item").alias("item"), F.col("rating").alias("x")), inter.select("user", F.col("item").alias("neighbor"), F.col("rating").alias("y"))
    parts = inter.groupBy("user").agg(F.ceil(F.count("*") / most).cast("int").alias("parts"))
    a = a.join(parts, "user").withColumn("part", F.pmod(F.xxhash64("item"), F.col("parts")).cast("int")).drop("parts")
    b = b.join(parts, "user").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    pairs = a.join(b, ["user", "part"]).where("item < neighbor").groupBy("item", "neighbor").agg(F.sum(F.col("x") * F.col("y")).alias("xy"), F.count("*").alias("common"))
    pairs = pairs.where(F.col("common") >= min_common)
    cos = pairs.join(norm, "item").join(norm.select(F.col("item").alias("neighbor"), F.col("norm").alias("norm_b")), "neighbor")
    cos = cos.select("item", "neighbor", (F.col("xy") / (F.col("norm") * F.col("norm_b"))).alias("cosine"), "common")
    both = cos.unionByName(cos.select(F.col("neighbor").alias("item"), F.col("item").alias("neighbor"), "cosine", "common"))
    best = W.partitionBy("item").orderBy(F.round("cosine", 9).desc(), "neighbor")
    return both.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)


def predict_neighbors(inter: DataFrame, neighbors: DataFrame, pairs: DataFrame) -> DataFrame:
    """``user, item, score``: means of the user's ratings of the item's neighbours, weighted by cosine."""
    known = inter.select("user", F.col("item").alias("neighbor"), "rating")
    rows = pairs.select("user", "item").join(neighbors, "item").join(known, ["user", "neighbor"])
    return rows.groupBy("user", "item").agg((F.sum(F.col("cosine") * F.col("rating")) / F.sum("cosine")).alias("score"))


def batch_gradient(inter: DataFrame, rank: int, rate: float, reg: float, steps: int) -> tuple[DataFrame, DataFrame]:
    """Full-batch gradient descent from hashed vectors, both factors in step: a declarative parallel relative of the sequential method."""
    u, m = (hash_factors(inter.select(F.col(s).alias("id")).distinct(), rank) for s in ("user", "item"))
    for _ in range(steps):
        rows = inter.join(renamed(u, rank, "user", "u"), "user").join(renamed(m, rank, "item", "m"), "item").withColumn("e", F.col("rating") - wide_dot(rank))
        sides = []
        for side, p, q, old in (("user", "u", "m", u), ("item", "m", "u", m)):
            slope = rows.groupBy(side).agg(*[F.sum(F.col("e") * F.col(f"{q}{k}") - reg * F.col(f"{p}{k}")).alias(f"d{k}") for k in range(1, rank + 1)], F.count("*").alias("n"))
            sides.append(old.join(slope.withColumnRenamed(side, "id"), "id").select("id", *[(F.col(f"f{k}") + rate * F.col(f"d{k}") / F.col("n")).alias(f"f{k}") for k in range(1, rank + 1)]))
        u, m = sides
    return u, m


def _descend(u: np.ndarray, m: np.ndarray, rows: np.ndarray, cols: np.ndarray, vals: np.ndarray, rate: float, reg: float, order: np.ndarray) -> None:
    for k in order:
        i, j = rows[k], cols[k]
        a, b = u[i].copy(), m[j]
        e = vals[k] - a @ b
        u[i] += rate * (e * b - reg * a)
        m[j] += rate * (e * a - reg * b)


def _descend_together(u: np.ndarray, m: np.ndarray, rows: np.ndarray, cols: np.ndarray, vals: np.ndarray, rate: float, reg: float, first_u: np.ndarray, first_m: np.ndarray) -> None:
    """What ``_descend`` does in the order given: pairs that share no user and no item with an earlier one step together, which changes nothing.

    ``first_u`` and ``first_m`` are whole numbers by row of ``u`` and ``m``, for use here. Where hardly any pair can go, steps are taken singly.
    """
    left = np.arange(len(rows))
    while len(left):
        r, c, place = rows[left], cols[left], np.arange(len(left))
        first_u[r[::-1]], first_m[c[::-1]] = place[::-1], place[::-1]  # of equal indices the last assigned stays
        ready = (first_u[r] == place) & (first_m[c] == place)
        if ready.sum() < 16:
            _descend(u, m, rows, cols, vals, rate, reg, left)
            return
        r, c = r[ready], c[ready]
        a, b = u[r], m[c]
        e = (vals[left[ready]] - np.einsum("ij,ij->i", a, b))[:, None]
        u[r], m[c] = a + rate * (e * b - reg * a), b + rate * (e * a - reg * b)
        left = left[~ready]


def fit_sgd(inter: DataFrame, rank: int = 10, epochs: int = 5, rate: float = 0.02, reg: float = 0.05, seed: int = 42, factor_bytes: int = 1 << 28) -> tuple[DataFrame, DataFrame]:
    """The sequential method: visit pairs in random order and step against each one's gradient, one after the other.

    One task holds both factors (``factor_bytes`` at most) and reads any number of pairs as a stream, which is sorted by another hash in
    each epoch; the order does not depend on partitions.
    """
    spark, names = inter.sparkSession, columns(rank)
    ids = [inter.select(s).distinct().orderBy(s).toArrow()[s].to_numpy().astype(np.int64) for s in ("user", "item")]
    if sum(map(len, ids)) * rank * 8 > factor_bytes:
        raise ValueError(f"sequential descent holds both factors in one task, up to {factor_bytes} bytes; use fit_sgd_blocks")
    shared = spark.sparkContext.broadcast(ids)

    def renumber(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places = [np.searchsorted(known, batch.column(k).to_numpy()).astype(np.int32) for k, known in enumerate(shared.value)]
            yield pa.RecordBatch.from_arrays([*map(pa.array, places), batch.column(2).cast(pa.float64())], ["row", "col", "rating"])

    pairs = stored(inter.select("user", "item", "rating").mapInArrow(renumber, "row int, col int, rating double"), "pairs")
    state = [np.stack([hash_value(x, k) for k in range(1, rank + 1)], 1) / np.sqrt(rank) for x in ids]
    if not epochs:
        return _frame(inter, ids[0], state[0]), _frame(inter, ids[1], state[1])
    for epoch in range(epochs):
        start = spark.sparkContext.broadcast(state)

        def descend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            u, m = (x.copy() for x in start.value)
            firsts = [np.zeros(len(x), np.int64) for x in (u, m)]
            for batch in batches:
                _descend_together(u, m, *(batch.column(k).to_numpy() for k in range(3)), rate, reg, *firsts)
            for side, known, f in zip(("user", "item"), shared.value, (u, m), strict=True):
                for at in range(0, len(f), 65_536):
                    own = f[at : at + 65_536]
                    yield pa.RecordBatch.from_arrays([pa.array([side] * len(own)), pa.array(known[at : at + 65_536]), *[pa.array(own[:, k].copy()) for k in range(rank)]], ["side", "id", *names])

        turn = pairs.withColumn("key", F.xxhash64(F.lit(seed), F.lit(epoch), "row", "col")).repartition(1).sortWithinPartitions("key", "row", "col", "rating")
        factors = stored(turn.select("row", "col", "rating").mapInArrow(descend, f"side string, id long, {', '.join(f'{c} double' for c in names)}"), "factors")
        sides = [factors.where(F.col("side") == s).select("id", *names) for s in ("user", "item")]
        if epoch + 1 < epochs:
            tables = [t.orderBy("id").toArrow() for t in sides]
            state = [np.stack([t[c].to_numpy() for c in names], 1) for t in tables]
    return sides[0], sides[1]


def _frame(like: DataFrame, ids: np.ndarray, f: np.ndarray) -> DataFrame:
    return like.sparkSession.createDataFrame(pa.table([pa.array(ids), *[pa.array(f[:, k].copy()) for k in range(f.shape[1])]], names=["id", *columns(f.shape[1])]))


def fit_sgd_blocks(inter: DataFrame, rank: int = 10, epochs: int = 3, blocks: int = 4, rate: float = 0.02, reg: float = 0.05, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """Stratified: users and items are cut into blocks; in each sub-epoch, blocks that share neither run beside each other.

    Factors travel as rows of block tables and each sub-epoch cogroups a block's pairs with both of its factor blocks.
    """
    names = columns(rank)
    rows = inter.select("user", "item", "rating", F.pmod(F.xxhash64("user"), F.lit(blocks)).cast("int").alias("bu"), F.pmod(F.xxhash64("item"), F.lit(blocks)).cast("int").alias("bi"))
    rows = stored(rows, "pairs")
    start = lambda s, b: hash_factors(rows.select(F.col(s).alias("id"), b).distinct(), rank).join(rows.select(F.col(s).alias("id"), b).distinct(), "id").select(F.lit(s).alias("side"), "id", F.col(b).alias("block"), *[(F.col(c) / np.sqrt(rank)).alias(c) for c in names])
    factors = stored(start("user", "bu").unionByName(start("item", "bi")), "factors")
    kind = f"side string, id long, block int, {', '.join(f'{c} double' for c in names)}"
    out = pa.schema([("side", pa.string()), ("id", pa.int64()), ("block", pa.int32()), *[(c, pa.float64()) for c in names]])

    def descend(left: pa.Table, right: pa.Table) -> pa.Table:
        right = right.select(out.names).sort_by([("side", "ascending"), ("id", "ascending")])
        if not len(left):
            return right.cast(out)
        side, ids = np.array(right["side"].to_pylist()), right["id"].to_numpy()
        f = np.stack([right[c].to_numpy() for c in names], 1)
        is_user = side == "user"
        u, m = f[is_user], f[~is_user]
        left = left.sort_by([("user", "ascending"), ("item", "ascending")])
        r, c = np.searchsorted(ids[is_user], left["user"].to_numpy()), np.searchsorted(ids[~is_user], left["item"].to_numpy())
        _descend(u, m, r, c, left["rating"].to_numpy(), rate, reg, np.random.default_rng(seed).permutation(len(r)))
        f[is_user], f[~is_user] = u, m
        return pa.table([right["side"], right["id"], right["block"], *[f[:, k].copy() for k in range(rank)]], schema=out)

    for _ in range(epochs):
        for shift in range(blocks):
            turn = rows.where(F.pmod(F.col("bi") - F.col("bu"), F.lit(blocks)) == shift).withColumn("g", F.col("bu"))
            own = factors.withColumn("g", F.when(F.col("side") == "user", F.col("block")).otherwise(F.pmod(F.col("block") - shift, F.lit(blocks))))
            factors = stored(turn.groupBy("g").cogroup(own.groupBy("g")).applyInArrow(descend, kind), "factors")  # lineage ends each sub-epoch
    pick = lambda s: factors.where(F.col("side") == s).select("id", *names)
    return pick("user"), pick("item")


def fit_sgd_average(inter: DataFrame, rank: int = 10, epochs: int = 3, parts: int = 4, rate: float = 0.02, reg: float = 0.05, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """Every part descends from the same factors on its own pairs; then a vector is the mean over the parts that have met it."""
    names = columns(rank)
    rows = inter.select("user", "item", "rating", F.pmod(F.xxhash64("user", "item"), F.lit(parts)).cast("int").alias("g"))
    rows = stored(rows, "pairs")
    scaled = lambda s: hash_factors(rows.select(F.col(s).alias("id")).distinct(), rank).select(F.lit(s).alias("side"), "id", *[(F.col(c) / np.sqrt(rank)).alias(c) for c in names])
    factors = scaled("user").unionByName(scaled("item"))
    kind = f"side string, id long, {', '.join(f'{c} double' for c in names)}"
    out = pa.schema([("side", pa.string()), ("id", pa.int64()), *[(c, pa.float64()) for c in names]])

    def descend(left: pa.Table, right: pa.Table) -> pa.Table:
        left = left.sort_by([("user", "ascending"), ("item", "ascending")])
        found = {}
        for s in ("user", "item"):
            own = right.filter(pa.array(np.array(right["side"].to_pylist()) == s)).sort_by("id")
            ids, at = np.unique(left[s].to_numpy(), return_inverse=True)
            f = np.stack([own[c].to_numpy() for c in names], 1)[np.searchsorted(own["id"].to_numpy(), ids)]
            found[s] = (ids, at, f)
        (iu, r, u), (im, c, m) = found["user"], found["item"]
        _descend(u, m, r, c, left["rating"].to_numpy(), rate, reg, np.random.default_rng(seed).permutation(len(r)))
        ids, f = np.concatenate([iu, im]), np.concatenate([u, m])
        return pa.table([["user"] * len(iu) + ["item"] * len(im), ids, *[f[:, k].copy() for k in range(rank)]], schema=out)

    need = rows.select("g", F.explode(F.array(F.struct(F.lit("user").alias("side"), F.col("user").cast("long").alias("id")), F.struct(F.lit("item").alias("side"), F.col("item").cast("long").alias("id")))).alias("x")).select(F.col("g").alias("to"), "x.side", "x.id").distinct()
    for _ in range(epochs):
        sent = need.join(factors, ["side", "id"])
        done = rows.groupBy("g").cogroup(sent.groupBy("to")).applyInArrow(descend, kind)
        mean = done.groupBy("side", "id").agg(*[F.avg(c).alias(c) for c in names])
        factors = stored(mean, "factors")
    pick = lambda s: factors.where(F.col("side") == s).select("id", *names)
    return pick("user"), pick("item")


def fit_builtin(inter: DataFrame, rank: int = 10, iters: int = 10, reg: float = 0.1, seed: int = 42, implicit: bool = False, alpha: float = 1.0) -> tuple[DataFrame, DataFrame]:
    """Spark's own block-routed factoriser; its ridge is scaled by row counts, as our default."""
    from pyspark.ml.recommendation import ALS

    model = ALS(rank=rank, maxIter=iters, regParam=reg, seed=seed, implicitPrefs=implicit, alpha=alpha, userCol="user", itemCol="item", ratingCol="rating").fit(inter.select(F.col("user").cast("int"), F.col("item").cast("int"), F.col("rating").cast("float")))
    wide = lambda t: t.select(F.col("id").cast("long").alias("id"), *[F.col("features")[k].cast("double").alias(c) for k, c in enumerate(columns(rank))])
    return wide(model.userFactors), wide(model.itemFactors)


def fit_als_local(rows: np.ndarray, cols: np.ndarray, vals: np.ndarray, rank: int, iters: int, reg: float, mode: str = "explicit_weighted", alpha: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    """The whole loop on one machine, in memory, with ids as indices; what distributed runs are compared with."""
    n_u, n_m = rows.max() + 1, cols.max() + 1
    m = np.stack([hash_value(np.arange(n_m), k) for k in range(1, rank + 1)], 1)
    u = np.zeros((n_u, rank))

    def solve(rows, cols, vals, n, f):
        order = np.argsort(rows, kind="stable")
        offsets = np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=n))])
        out, padded = np.zeros((n, rank)), np.vstack([f, np.zeros((1, rank))])
        for r, c, g, b in systems(offsets, cols[order], vals[order], padded, alpha if mode == "implicit" else None):
            some = c > 0
            out[r[some]] = solve_systems(c[some], g[some], b[some], reg, mode, f.T @ f)
        return out

    for _ in range(iters):
        u = solve(rows, cols, vals, n_u, m)
        m = solve(cols, rows, vals, n_m, u)
    return u, m
