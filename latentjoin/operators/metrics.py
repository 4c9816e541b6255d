"""Accuracy, ranking and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.operators.predict import predict


def errors(users: DataFrame, items: DataFrame, pairs: DataFrame, rank: int) -> DataFrame:
    """``pairs`` with ``score`` and ``err`` = rating - score."""
    return predict(users, items, pairs, rank).withColumn("err", F.col("rating") - F.col("score"))


def rmse(err: DataFrame) -> DataFrame:
    return err.agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.count("*").alias("n"))


def mae(err: DataFrame) -> DataFrame:
    return err.agg(F.avg(F.abs("err")).alias("mae"), F.count("*").alias("n"))


def objective(users: DataFrame, items: DataFrame, inter: DataFrame, rank: int, reg: float, weighted: bool = True) -> DataFrame:
    """Squared errors plus the ridge: of each observed pair's vectors if weighted, else of each vector once."""
    norm = lambda p: sum(F.col(f"{p}{k}") * F.col(f"{p}{k}") for k in range(1, rank + 1))
    from latentjoin.functions.vectors import wide_dot
    from latentjoin.operators.factors import renamed

    rows = inter.join(renamed(users, rank, "user", "u"), "user").join(renamed(items, rank, "item", "m"), "item")
    err = F.col("rating") - wide_dot(rank)
    if weighted:
        return rows.agg(F.sum(err * err + reg * (norm("u") + norm("m"))).alias("objective"), F.sqrt(F.avg(err * err)).alias("rmse"))
    sizes = [t.agg(F.sum(norm("f")).alias(f"s{k}")) for k, t in enumerate((users, items))]
    fit = rows.agg(F.sum(err * err).alias("fit"), F.sqrt(F.avg(err * err)).alias("rmse"))
    return fit.join(sizes[0]).join(sizes[1]).select((F.col("fit") + reg * (F.col("s0") + F.col("s1"))).alias("objective"), "rmse")


def by_groups(err: DataFrame, groups: list[str], how: str = "rollup") -> DataFrame:
    """Errors by every prefix (rollup) or subset (cube) of the groups, or by all (group)."""
    grouped = {"rollup": err.rollup, "cube": err.cube, "group": err.groupBy}[how](*groups)
    return grouped.agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.count("*").alias("n"))


def ranking(recs: DataFrame, truth: DataFrame, n: int) -> DataFrame:
    """``users, precision, recall, map, ndcg`` at n, averaged over users with held-out items (``recs``: user, item, rank)."""
    relevant = truth.select("user", "item").distinct()
    per_user = relevant.groupBy("user").agg(F.count("*").alias("total"))
    hits = recs.where(F.col("rank") <= n).join(relevant, ["user", "item"])
    order = W.partitionBy("user").orderBy("rank")
    ranked = hits.withColumn("k", F.row_number().over(order))
    one = ranked.groupBy("user").agg(F.count("*").alias("found"), F.sum(F.col("k") / F.col("rank")).alias("ap"), F.sum(1 / F.log2(F.col("rank") + 1.0)).alias("dcg"))
    ideal = F.aggregate(F.sequence(F.lit(1), F.least(F.col("total"), F.lit(n)).cast("int")), F.lit(0.0), lambda s, k: s + 1 / F.log2(k + 1.0))
    z = lambda c: F.coalesce(F.col(c), F.lit(0.0))
    all_users = per_user.join(one, "user", "left")
    return all_users.agg(
        F.count("*").alias("users"), F.avg(z("found") / n).alias("precision"), F.avg(z("found") / F.col("total")).alias("recall"),
        F.avg(z("ap") / F.least("total", F.lit(n))).alias("map"), F.avg(z("dcg") / ideal).alias("ndcg"),
    )


def step_report(stats: DataFrame) -> DataFrame:
    """Mean seconds of a half-step by side, and iterations an hour, from ``iteration, side, seconds``."""
    per = stats.groupBy("iteration").agg(F.sum("seconds").alias("s"))
    pace = per.agg(F.avg("s").alias("iteration_seconds"), (3600 / F.avg("s")).alias("iterations_per_hour"))
    sides = stats.groupBy().agg(F.avg(F.when(F.col("side") == "user", F.col("seconds"))).alias("user_seconds"), F.avg(F.when(F.col("side") == "item", F.col("seconds"))).alias("item_seconds"))
    return sides.join(pace)


def scaleout(runs: DataFrame) -> DataFrame:
    """``machines, seconds`` with speedup and efficiency over the smallest cluster."""
    base = runs.agg(F.min_by("seconds", "machines").alias("s0"), F.min("machines").alias("m0"))
    speed = F.col("s0") / F.col("seconds")
    return runs.join(F.broadcast(base)).select("machines", "seconds", speed.alias("speedup"), (speed * F.col("m0") / F.col("machines")).alias("efficiency"))


def overhead_fit(times: dict[int, float]) -> tuple[float, float]:
    """Intercept and slope of time over the square of the rank: a large intercept says that overhead rules."""
    import numpy as np

    slope, start = np.polyfit([r * r for r in times], list(times.values()), 1)
    return float(start), float(slope)


def total_time(history: list[dict], tol: float) -> dict:
    """Iterations, seconds and mean seconds an iteration until the objective falls by less than ``tol`` of itself; all, if it never does."""
    ends = [h for h in history if h["side"] == "item"]
    fall = lambda k: (ends[k - 1]["objective"] - ends[k]["objective"]) / ends[k - 1]["objective"]
    done = next((k for k in range(1, len(ends)) if fall(k) < tol), len(ends) - 1)
    seconds = sum(h["seconds"] for h in history if h["iteration"] <= ends[done]["iteration"])
    return {"iterations": done + 1, "seconds": seconds, "iteration_seconds": seconds / (done + 1), "converged": done > 0 and fall(done) < tol}


def overhead_share(times: dict[int, float]) -> float:
    """Share of the fitted intercept in the mean time over the ranks: near one where time does not depend on the rank."""
    start, _ = overhead_fit(times)
    return float(min(1.0, max(0.0, start / (sum(times.values()) / len(times)))))


def _nodes(plan):
    """Operators of a physical plan, from the top; what a cached table was made by is not part of it."""
    name = plan.getClass().getSimpleName()
    if name == "AdaptiveSparkPlanExec":
        yield from _nodes(plan.executedPlan())
        return
    yield name, plan
    if name.endswith("QueryStageExec"):
        yield from _nodes(plan.plan())
    elif name not in ("InMemoryTableScanExec", "TableCacheQueryStageExec"):
        below = plan.children()
        for k in range(below.size()):
            yield from _nodes(below.apply(k))


def plan_exchanges(df: DataFrame) -> dict[str, int]:
    """How many exchanges and joins of each kind the physical plan holds."""
    names = [name for name, _ in _nodes(df._jdf.queryExecution().executedPlan())]
    count = lambda *wanted: sum(n in wanted for n in names)
    return {
        "broadcast": count("BroadcastExchangeExec"),
        "shuffle": count("ShuffleExchangeExec"),
        "broadcast_join": count("BroadcastHashJoinExec", "BroadcastNestedLoopJoinExec"),
        "merge_join": count("SortMergeJoinExec"),
        "hash_join": count("ShuffledHashJoinExec"),
        "arrow": sum("Arrow" in n and "Eval" not in n for n in names),
    }


def moved_bytes(df: DataFrame) -> dict[str, float]:
    """Execute the plan; ``seconds``, ``rows``, and the bytes that its shuffles wrote and its broadcasts built, from the operators' own metrics."""
    began = time.perf_counter()
    run = df._jdf.queryExecution()
    rows = run.toRdd().count()
    out = {"seconds": time.perf_counter() - began, "rows": rows, "shuffle_bytes": 0, "broadcast_bytes": 0}
    for name, plan in _nodes(run.executedPlan()):
        key, metric = {"ShuffleExchangeExec": ("shuffle_bytes", "shuffleBytesWritten"), "BroadcastExchangeExec": ("broadcast_bytes", "dataSize")}.get(name, (None, None))
        if key:
            out[key] += plan.metrics().apply(metric).value()
    return out
