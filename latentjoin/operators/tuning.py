"""Cross-validation over ranks and ridges with hashed folds."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latentjoin.operators import metrics
from latentjoin.operators.als import alternate_sql, fit_als, prepare
from latentjoin.operators.split import by_hash


def grid_search(inter: DataFrame, ranks: list[int], regs: list[float], folds: int = 3, iters: int = 5, seed: int = 42, **how) -> list[dict]:
    """Held-out RMSE of each setting, best first; folds are hashes of pairs, so every engine and run cuts them alike."""
    parts, scores = by_hash(inter, folds, seed).persist(), {(rank, reg): [] for rank in ranks for reg in regs}
    for fold in range(folds):
        # ids and layouts depend on the fold alone: built once for all settings
        ready, test = prepare(parts.where(F.col("fold") != fold).drop("fold")), parts.where(F.col("fold") == fold)
        for rank, reg in scores:
            model = fit_als(ready, rank, iters, reg, seed=seed, **how)
            scores[rank, reg].append(metrics.rmse(metrics.errors(model.user_factors, model.item_factors, test, rank)).first())
        ready.release()
    parts.unpersist()
    out = []
    for (rank, reg), found in scores.items():
        n = sum(s.n for s in found)
        out.append({"rank": rank, "reg": reg, "rmse": (sum(s.rmse**2 * s.n for s in found if s.n) / n) ** 0.5 if n else None, "n": n})
    return sorted(out, key=lambda x: (x["rmse"] is None, x["rmse"]))


def grid_report(inter: DataFrame, items: DataFrame, ranks: list[int], regs: list[float], folds: int, iters: int = 1, seed: int = 42) -> DataFrame:
    """``rank, reg, fold, rmse, n`` as one declarative plan, for small grids."""
    parts, rows = by_hash(inter, folds, seed), []
    for rank in ranks:
        for reg in regs:
            for fold in range(folds):
                u, m = alternate_sql(parts.where(F.col("fold") != fold).drop("fold"), items, rank, reg, iters)
                err = metrics.errors(u, m, parts.where(F.col("fold") == fold), rank)
                rows.append(metrics.rmse(err).select(F.lit(rank).alias("rank"), F.lit(reg).alias("reg"), F.lit(fold).alias("fold"), "rmse", "n"))
    return reduce(DataFrame.unionByName, rows)
