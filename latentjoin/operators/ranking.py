"""Alternation for a ranking objective: for each user, every observed item against every item.

The loss is the sum over users, their observed items i and all items j of ((score_i - score_j) - (r_i - r_j))^2, with r = 0
where nothing was observed, plus a plain ridge. Expanded, a user's system needs sums over its own items and three sums over all items,
and an item's system sums over its own users and two over all users: so each half-step is one broadcast join with
global sums on the side, as with implicit strengths.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latentjoin.operators.factors import columns, hash_factors, renamed, small
from latentjoin.operators.halfstep import _solve
from latentjoin.sources.scratch import stored


def _triangle(rank: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(1, rank + 1) for j in range(1, i + 1)]


def _dot(rank: int, a: str, b: str):
    return sum((F.col(f"{a}{k}") * F.col(f"{b}{k}") for k in range(2, rank + 1)), F.col(f"{a}1") * F.col(f"{b}1"))


def users_step(inter: DataFrame, items: DataFrame, rank: int, reg: float) -> DataFrame:
    """User vectors from item vectors; ``items`` must hold every item that counts as a rival."""
    tri, ks = _triangle(rank), range(1, rank + 1)
    every = items.agg(F.count("*").alias("p"), *[F.sum(f"f{k}").alias(f"t{k}") for k in ks], *[F.sum(F.col(f"f{i}") * F.col(f"f{j}")).alias(f"a_{i}_{j}") for i, j in tri])
    own = inter.join(small(items, rank).withColumnRenamed("id", "item"), "item").groupBy("user").agg(
        F.count("*").alias("n"), F.sum("rating").alias("r"), *[F.sum(f"f{k}").alias(f"q{k}") for k in ks],
        *[F.sum(F.col("rating") * F.col(f"f{k}")).alias(f"c{k}") for k in ks], *[F.sum(F.col(f"f{i}") * F.col(f"f{j}")).alias(f"o_{i}_{j}") for i, j in tri],
    )
    c = F.col
    g = [(c("p") * c(f"o_{i}_{j}") - c(f"q{i}") * c(f"t{j}") - c(f"t{i}") * c(f"q{j}") + c("n") * c(f"a_{i}_{j}")).alias(f"g_{i}_{j}") for i, j in tri]
    b = [((c("p") + c("n")) * c(f"c{k}") - c(f"q{k}") * c("r") - c("r") * c(f"t{k}")).alias(f"b_{k}") for k in ks]
    return _solve(own.join(F.broadcast(every)).select("user", "n", *g, *b), "user", rank, reg, "explicit")


def items_step(inter: DataFrame, users: DataFrame, items: DataFrame, rank: int, reg: float) -> DataFrame:
    """Every item's best vector given the users and the other items as they were (a proposal, see ``damped``); items without users keep out."""
    tri, ks, c = _triangle(rank), range(1, rank + 1), F.col
    total = items.agg(F.count("*").alias("p"), *[F.sum(f"f{k}").alias(f"t{k}") for k in ks])
    rows = inter.join(renamed(users, rank, "user", "u"), "user").join(renamed(items, rank, "item", "m"), "item")
    per_user = rows.groupBy("user").agg(F.count("*").alias("n_u"), F.sum("rating").alias("r_u"), *[F.sum(f"m{k}").alias(f"q{k}") for k in ks], *[F.first(f"u{k}").alias(f"u{k}") for k in ks])
    lead = _dot(rank, "q", "u") - c("r_u")
    every = per_user.agg(*[F.sum(c(f"u{k}") * lead).alias(f"lead{k}") for k in ks], *[F.sum(c("n_u") * c(f"u{i}") * c(f"u{j}")).alias(f"a_{i}_{j}") for i, j in tri])
    weight = sum(((c(f"t{k}") - 2 * c(f"m{k}")) * c(f"u{k}") for k in ks), (c("p") + c("n_u")) * c("rating") - c("r_u"))
    own = rows.join(per_user.select("user", "n_u", "r_u"), "user").join(F.broadcast(total)).groupBy("item").agg(
        F.count("*").alias("n"), F.first("p").alias("p"), *[F.sum(c(f"u{k}") * weight).alias(f"c{k}") for k in ks], *[F.sum(c(f"u{i}") * c(f"u{j}")).alias(f"o_{i}_{j}") for i, j in tri]
    )
    g = [((c("p") - 2) * c(f"o_{i}_{j}") + c(f"a_{i}_{j}")).alias(f"g_{i}_{j}") for i, j in tri]
    b = [(c(f"c{k}") + c(f"lead{k}")).alias(f"b_{k}") for k in ks]
    return _solve(own.join(F.broadcast(every)).select("item", "n", *g, *b), "item", rank, reg, "explicit")


def loss(inter: DataFrame, users: DataFrame, items: DataFrame, rank: int, reg: float) -> float:
    """The objective. With e = score - r, a user's pairs add up to p * sum e_i^2 - 2 * sum e_i * E1 + n * E2, where E1 and E2 are sums over all items."""
    tri, ks, c = [(i, j) for i in range(1, rank + 1) for j in range(1, rank + 1)], range(1, rank + 1), F.col
    every = items.agg(F.count("*").alias("p"), *[F.sum(f"f{k}").alias(f"t{k}") for k in ks], *[F.sum(c(f"f{i}") * c(f"f{j}")).alias(f"a_{i}_{j}") for i, j in tri])
    rows = inter.join(renamed(users, rank, "user", "u"), "user").join(renamed(items, rank, "item", "m"), "item").withColumn("s", _dot(rank, "u", "m"))
    e = c("s") - c("rating")
    own = rows.groupBy("user").agg(F.count("*").alias("n"), F.sum(e).alias("e"), F.sum(e * e).alias("ee"), F.sum(c("rating") * c("s")).alias("rs"), F.sum(c("rating") * c("rating")).alias("rr"), F.sum("rating").alias("r"), *[F.first(f"u{k}").alias(f"u{k}") for k in ks])
    e1 = sum((c(f"u{k}") * c(f"t{k}") for k in ks), -c("r"))
    e2 = sum((c(f"u{i}") * c(f"u{j}") * c(f"a_{i}_{j}") for i, j in tri), c("rr") - 2 * c("rs"))
    total = own.join(F.broadcast(every)).agg(F.sum(c("p") * c("ee") - 2 * c("e") * e1 + c("n") * e2)).first()[0]  # every: one row
    norms = [t.agg(F.sum(sum((c(f"f{k}") * c(f"f{k}") for k in ks), F.lit(0.0)))).first()[0] or 0.0 for t in (users, items)]
    return (total or 0.0) + reg * sum(norms)


def damped(inter: DataFrame, users: DataFrame, items: DataFrame, proposed: DataFrame, rank: int, reg: float) -> tuple[DataFrame, float]:
    """Items moved towards ``proposed`` as far as lowers the loss most, and the loss there.

    All items propose at once from the old ones, which alone may overshoot. Given the users, the loss is quadratic in all items together and the
    proposal leads downhill (each is its own system's step), so the parabola through three losses has the best length exactly.
    """
    far = proposed.select("id", *[F.col(f"f{k}").alias(f"g{k}") for k in range(1, rank + 1)])
    both = stored(items.join(far, "id", "left"), "proposed")
    at = lambda t: both.select("id", *[(F.col(f"f{k}") + t * (F.coalesce(f"g{k}", f"f{k}") - F.col(f"f{k}"))).alias(f"f{k}") for k in range(1, rank + 1)])
    a, b, c = (loss(inter, users, at(t), rank, reg) for t in (0.0, 0.5, 1.0))
    bend, slope = 2 * (a - 2 * b + c), 4 * b - 3 * a - c
    t = -slope / (2 * bend) if bend > 0 else 1.0
    return at(t), a + slope * t + bend * t * t


def fit(inter: DataFrame, rank: int = 4, iters: int = 2, reg: float = 1.0) -> tuple[DataFrame, DataFrame, list[dict]]:
    """Users are solved exactly, items by a damped step; the loss never rises. Each factor is written out before the next half-step."""
    items = stored(hash_factors(inter.select(F.col("item").alias("id")).distinct(), rank), "items")
    users, history = items, []
    for iteration in range(1, iters + 1):
        for side in ("user", "item"):
            began = time.perf_counter()
            if side == "user":
                users = stored(users_step(inter, items, rank, reg), "users")
                value = loss(inter, users, items, rank, reg)
            else:
                moved, value = damped(inter, users, items, items_step(inter, users, items, rank, reg), rank, reg)
                items = stored(moved, "items")
            history.append({"iteration": iteration, "side": side, "strategy": "sql", "asked": "sql", "seconds": time.perf_counter() - began, "rows": (users if side == "user" else items).count(), "objective": value})
    return users.select("id", *columns(rank)), items.select("id", *columns(rank)), history
