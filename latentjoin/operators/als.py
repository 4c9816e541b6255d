"""Alternating least squares: the loop, its model, and folding in new rows."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latentjoin.functions.solve import MODES
from latentjoin.operators import halfstep
from latentjoin.operators.factors import SharedFactor, columns, hash_factors, hash_value, settle
from latentjoin.operators.interactions import checked, index_ids
from latentjoin.operators.layout import pack
from latentjoin.plans.costs import ClusterSpec, choose_strategy
from latentjoin.sources.scratch import stored


#: Modes of the loop: those of a half-step, and two that wrap it.
LOOP_MODES = (*MODES, "biased", "ranking")
#: Bytes of interactions that a block of the routed and repartition strategies should hold.
BLOCK_BYTES = 64 << 20
#: Entries of a layout's partition: some 12 MB, a fraction of a second's work at small ranks.
PART_ENTRIES = 1_000_000


@dataclass
class LatentModel:
    """Factor tables by external id (``id, f1..fr``), parameters and the history of half-steps."""

    user_factors: DataFrame
    item_factors: DataFrame
    rank: int
    params: dict = field(default_factory=dict)
    history: list[dict] = field(default_factory=list)
    offsets: tuple[DataFrame, DataFrame, DataFrame] | None = None  # global, user and item means of the biased mode

    def predict(self, pairs: DataFrame) -> DataFrame:
        """``pairs`` with ``score``, with what the biased mode had taken away added again; pairs with an unknown id go."""
        from latentjoin.operators.predict import predict

        scored = predict(self.user_factors, self.item_factors, pairs, self.rank)
        if self.offsets is None:
            return scored
        mu, users, items = self.offsets
        both = scored.join(users, "user").join(items, "item").join(F.broadcast(mu))  # mu is one row
        return both.withColumn("score", F.col("score") + F.col("user_mean") + F.col("item_mean") - F.col("mu")).select(scored.columns)

    def save(self, path: str) -> None:
        """Two Parquet tables and one row of JSON."""
        self.user_factors.write.mode("overwrite").parquet(f"{path}/user_factors")
        self.item_factors.write.mode("overwrite").parquet(f"{path}/item_factors")
        meta = json.dumps({"rank": self.rank, "params": self.params, "history": self.history})
        self.user_factors.sparkSession.createDataFrame([(meta,)], "meta string").write.mode("overwrite").parquet(f"{path}/meta")

    @staticmethod
    def load(spark: SparkSession, path: str) -> LatentModel:
        meta = json.loads(spark.read.parquet(f"{path}/meta").first().meta)
        return LatentModel(spark.read.parquet(f"{path}/user_factors"), spark.read.parquet(f"{path}/item_factors"), meta["rank"], meta["params"], meta["history"])

    def step_stats(self) -> DataFrame:
        """``iteration, side, strategy, seconds, rows, objective``."""
        rows = [(h["iteration"], h["side"], h["strategy"], h["seconds"], h["rows"], h.get("objective")) for h in self.history]
        return self.user_factors.sparkSession.createDataFrame(rows, "iteration int, side string, strategy string, seconds double, rows long, objective double")


def initial(n: int, rank: int, how: str, seed: int, means: np.ndarray | None = None) -> np.ndarray:
    """Start values by index: whole-number hash, normal draws, or item means with small draws beside them."""
    if how == "hash":
        ids = np.arange(n, dtype=np.int64)
        return np.stack([hash_value(ids, k) for k in range(1, rank + 1)], 1)
    draw = np.random.default_rng(seed).standard_normal((n, rank)) / np.sqrt(rank)
    if how == "random":
        return draw
    if how == "mean_first":
        draw *= 0.1
        draw[:, 0] = means
        return draw
    raise ValueError(f"unknown start {how!r}")


class _Factor:
    """One side between half-steps: a table in the shared folder, a dense copy for tasks, or both, each made when it is needed."""

    def __init__(self, rank: int, n: int, limit: int, shared=None, table: DataFrame | None = None):
        self.rank, self.n, self.limit, self._shared, self._table = rank, n, limit, shared, table

    @property
    def is_dense(self) -> bool:
        return self._shared is not None

    def shared(self):
        if self._shared is None:
            self._shared = settle(self._table, self.rank, self.n, self.limit)
        return self._shared

    def table(self) -> DataFrame:
        if self._table is None:
            self._table = self._shared.table()
        return self._table

    def kept(self) -> DataFrame:
        """A table that outlives the fit."""
        return self._table if self._table is not None else self._shared.table() if isinstance(self._shared, SharedFactor) else stored(self._shared.table(), "factor")

    def close(self) -> None:
        if self._shared is not None:
            self._shared.close()


def _sums(packed: DataFrame, open_rows, open_fixed) -> tuple[float, float, int]:
    """Over a layout: squared errors (0 without ``open_fixed``), the square norm of the row factor weighted by entries, and entries; one row a task."""
    from collections.abc import Iterator

    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        u, m, err, norm, n = open_rows(), open_fixed() if open_fixed else None, 0.0, 0.0, 0
        for batch in batches:
            row, _, offsets, cols, vals = halfstep._packed_arrays(batch)
            own = u[row]
            norm += float((np.einsum("ij,ij->i", own, own) * np.diff(offsets)).sum())
            each = np.repeat(np.arange(len(row)), np.diff(offsets))
            for at in range(0, len(vals) if m is not None else 0, 1 << 18):
                s = slice(at, at + (1 << 18))
                err += float(((vals[s] - np.einsum("ij,ij->i", own[each[s]], m[cols[s]])) ** 2).sum())
            n += len(vals)
        yield pa.RecordBatch.from_pydict({"err": [err], "norm": [norm], "n": [n]})

    row = packed.mapInArrow(run, "err double, norm double, n long").agg(F.sum("err").alias("err"), F.sum("norm").alias("norm"), F.sum("n").alias("n")).first()
    return row.err or 0.0, row.norm or 0.0, row.n or 0


class _Data:
    """Indexed triples and the layouts made of them, each built once when it is first asked for (or anew each time, without cache)."""

    def __init__(self, indexed: DataFrame, n_parts: int, chunk: int, cache: bool, base: DataFrame | None = None):
        self.triples, self.n_parts, self.chunk, self.cache, self.layouts, self.many, self.base = indexed, n_parts, chunk, cache, {}, {}, base

    def packed(self, side: str) -> DataFrame:
        if side not in self.layouts or not self.cache:
            rows = pack(self.triples, side, halfstep.other(side), self.n_parts, self.chunk, self.heavy(side))
            self.layouts[side] = rows.persist() if self.cache else rows
        return self.layouts[side]

    def heavy(self, side: str) -> bool:
        """Whether a row has more entries than a chunk holds."""
        if side not in self.many:
            self.many[side] = (self.triples.groupBy(side).count().agg(F.max("count")).first()[0] or 0) > self.chunk
        return self.many[side]

    def release(self) -> None:
        if self.cache:
            for kept in (*self.layouts.values(), self.triples, *([self.base] if self.base is not None else [])):
                kept.unpersist()


@dataclass
class Prepared:
    """Indexed interactions and their layouts, for one fit or for several with other parameters; ``release`` drops what is cached."""

    users: DataFrame
    items: DataFrame
    size: dict[str, int]
    nnz: int
    data: _Data

    def release(self) -> None:
        self.data.release()


def prepare(inter: DataFrame, n_parts: int | None = None, chunk: int = 65_536, keep_zero: bool = False, cache: bool = True) -> Prepared:
    """Index the ids of ``inter`` and renumber it, once."""
    base = checked(inter, keep_zero).select("user", "item", "rating")
    base = base.persist() if cache else base
    users, items = (index_ids(base, s) for s in ("user", "item"))
    size = {"user": users.count(), "item": items.count()}
    if not size["user"]:
        base.unpersist()
        raise ValueError("no interactions")
    renumbered = lambda t, s: t.select(F.col("id").alias(f"_{s}"), F.col("idx").alias(f"{s}_idx"))
    indexed = base.join(renumbered(users, "user"), base["user"] == F.col("_user")).join(renumbered(items, "item"), base["item"] == F.col("_item")).select(F.col("user_idx").alias("user"), F.col("item_idx").alias("item"), "rating")
    indexed = indexed.persist() if cache else indexed
    nnz = indexed.count()
    # cached layouts keep their partitions for the whole fit, so their number follows the data
    n_parts = n_parts or max(min(inter.sparkSession.sparkContext.defaultParallelism, 64), -(-nnz // PART_ENTRIES))
    return Prepared(users, items, size, nnz, _Data(indexed, n_parts, chunk, cache, base))


def fit_als(
    inter: DataFrame | Prepared,
    rank: int = 10,
    iters: int = 15,
    reg: float = 0.1,
    mode: str = "explicit_weighted",
    strategy: str = "auto",
    init: str = "hash",
    tol: float | None = None,
    seed: int = 42,
    n_parts: int | None = None,
    chunk: int = 65_536,
    alpha: float = 1.0,
    steps: int = 3,
    keep_zero: bool = False,
    cluster: ClusterSpec | None = None,
    layout_cache: bool = True,
    collect_stats: bool = False,
    max_factor_bytes: int = 8 << 30,
    slices: int = 4,
) -> LatentModel:
    """Fix one factor, re-compute the other, swap; ``iters`` times or until the objective falls by less than ``tol`` of itself.

    ``inter`` has one row a pair, or is what ``prepare`` made of such a table. Ids are indexed; triples and the layouts that the strategy reads are built once and kept
    for the fit (``layout_cache=False`` re-reads and re-shuffles them every half-step, as separate jobs would). Each half-step is
    materialised before the next begins, so lineage stays short, and nothing stays cached after the fit. A row without interactions has no factor.

    ``strategy`` is "auto" (least bytes among those that fit and know the mode), or one of ``halfstep.SUPPORTS``; one that does not know the mode raises
    ``StrategyError``, and none is replaced by another. The history says what ran. With broadcast and gram_push the fixed factor is a dense copy:
    through the driver while it is small, else written by tasks as slices that others map; without a mounted folder,
    one of over ``max_factor_bytes`` raises ``CapacityError``. With sliced, combine, sql, repartition and routed factors stay tables
    in the shared folder and never pass the driver. Without ``n_parts`` a layout has a partition for each million entries, but
    for as many as there are cores where the data is small.

    Mode "biased" factorises what global, user and item means leave (``LatentModel.predict`` adds them); "ranking" fits item
    order (``operators.ranking``, strategy "auto" or "sql").
    """
    if rank < 1 or reg < 0 or mode not in LOOP_MODES:
        raise ValueError("rank >= 1, reg >= 0 and a known mode are needed")
    if mode == "biased":
        return _fit_biased(inter, rank, iters, reg, strategy=strategy, init=init, tol=tol, seed=seed, n_parts=n_parts, chunk=chunk, cluster=cluster, layout_cache=layout_cache, collect_stats=collect_stats, max_factor_bytes=max_factor_bytes, slices=slices)
    if mode == "ranking":
        return _fit_ranking(checked(inter, keep_zero), rank, iters, reg, strategy)
    if strategy != "auto":
        halfstep.require(strategy, mode, rank)
    held = isinstance(inter, Prepared)
    ready = inter if held else prepare(inter, n_parts, chunk, keep_zero, layout_cache)
    spark, cluster, data, size, nnz = ready.users.sparkSession, cluster or ClusterSpec(), ready.data, ready.size, ready.nnz
    n_users, n_items, indexed, users, items = size["user"], size["item"], ready.data.triples, ready.users, ready.items
    blocks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-nnz * 20 // BLOCK_BYTES))
    if init == "hash":
        fixed = _Factor(rank, n_items, max_factor_bytes, table=hash_factors(spark.range(n_items), rank)) if n_items * rank * 8 > max_factor_bytes else _Factor(rank, n_items, max_factor_bytes, shared=SharedFactor(spark, initial(n_items, rank, init, seed)))
    else:
        means = _item_means(indexed, n_items) if init == "mean_first" else None
        fixed = _Factor(rank, n_items, max_factor_bytes, shared=SharedFactor(spark, initial(n_items, rank, init, seed, means)))
    plan = _planned(nnz, size, rank, mode, cluster)
    history, last, push, now = [], None, None, {"item": fixed}
    try:
        for iteration in range(1, iters + 1):
            for side in ("user", "item"):
                fixed, n = now[halfstep.other(side)], size[side]
                chosen = strategy if strategy != "auto" else plan[side]
                began = time.perf_counter()
                spark.sparkContext.setJobDescription(f"als iteration {iteration}: {side} half-step by {chosen}, rank {rank}")
                if chosen == "gram_push" and side == "user":
                    out, push = halfstep.gram_push(data.packed("user"), fixed.shared(), rank, reg, mode, steps, data.heavy("user"))
                elif chosen == "gram_push":
                    out = halfstep.solve_partials(push, None, rank, reg, mode, steps)
                elif chosen == "broadcast":
                    out = halfstep.broadcast_arrow(data.packed(side), fixed.shared(), rank, reg, mode, alpha, steps, data.heavy(side))
                elif chosen == "sliced":
                    out = halfstep.sliced(data.triples, fixed.table(), side, rank, reg, mode, slices, fixed.n)
                elif chosen == "sql":
                    out = halfstep.implicit_sql(data.triples, fixed.table(), side, rank, reg, alpha, fixed.n) if mode == "implicit" else halfstep.sql(data.triples, fixed.table(), side, rank, reg, mode, n_fixed=fixed.n)
                elif chosen == "combine":
                    out = halfstep.combine(data.triples, fixed.table(), side, rank, reg, mode)
                else:
                    step = halfstep.routed if chosen == "routed" else halfstep.repartition_join
                    out = step(data.triples, fixed.table(), side, rank, reg, mode=mode, alpha=alpha, steps=steps, blocks=blocks, chunk=data.chunk, heavy=data.heavy(side))
                if chosen in ("broadcast", "gram_push"):
                    fresh = _Factor(rank, n, max_factor_bytes, shared=settle(out, rank, n, max_factor_bytes))
                else:
                    fresh = _Factor(rank, n, max_factor_bytes, table=stored(out, "factor"))
                record = {"iteration": iteration, "side": side, "strategy": chosen, "asked": strategy, "seconds": time.perf_counter() - began, "rows": n}
                if collect_stats or tol is not None:
                    record |= _objective(data, side, fresh, fixed, rank, reg)
                history.append(record)
                if side in now:
                    now[side].close()
                now[side] = fresh
            current = history[-1].get("objective")
            if tol is not None and last is not None and last - current < tol * last:
                break
            last = current
        named = {}
        for side, ids in (("user", users), ("item", items)):
            named[side] = ids.join(now[side].kept().withColumnRenamed("id", "idx"), "idx").select("id", *columns(rank))
    finally:
        spark.sparkContext.setJobDescription(None)
        if not held:
            ready.release()
        for factor in now.values():
            factor.close()
    params = {"reg": reg, "mode": mode, "iters": iters, "alpha": alpha, "seed": seed, "nnz": nnz, "users": n_users, "items": n_items}
    return LatentModel(named["user"], named["item"], rank, params, history)


def _planned(nnz: int, size: dict[str, int], rank: int, mode: str, cluster: ClusterSpec) -> dict[str, str]:
    """The strategy of each half-step by bytes moved; pushing systems to the items takes both half-steps in one pass."""
    able = [k for k, modes in halfstep.SUPPORTS.items() if mode in modes and (k not in ("sliced", "combine") or rank <= halfstep.SQL_RANK)]
    apart = [k for k in able if k != "gram_push"]
    item = choose_strategy(nnz, size["item"], size["user"], rank, cluster, allowed=able)[0]
    user = choose_strategy(nnz, size["user"], size["item"], rank, cluster, allowed=apart)[0]
    if item.strategy == "gram_push" and user.strategy != "broadcast":  # the pass needs the items dense
        item = choose_strategy(nnz, size["item"], size["user"], rank, cluster, allowed=apart)[0]
    return {"user": "gram_push" if item.strategy == "gram_push" else user.strategy, "item": item.strategy}


def _objective(data: _Data, side: str, solved: _Factor, fixed: _Factor, rank: int, reg: float) -> dict:
    """Objective and RMSE after a half-step: by the layouts where both factors are dense, else by joins."""
    if solved.is_dense and fixed.is_dense:
        err, norm, count = _sums(data.packed(side), solved.shared().handle(), fixed.shared().handle())
        # the norm of the other side, weighted by its own counts, comes from the other layout's own pass
        rest = _sums(data.packed(halfstep.other(side)), fixed.shared().handle(), None)[1]
        return {"objective": err + reg * (norm + rest), "rmse": float(np.sqrt(err / max(1, count)))}
    from latentjoin.operators.metrics import objective

    u, m = (solved, fixed) if side == "user" else (fixed, solved)
    row = objective(u.table(), m.table(), data.triples, rank, reg).first()
    return {"objective": row.objective, "rmse": row.rmse}


def _item_means(indexed: DataFrame, n: int) -> np.ndarray:
    """A number an item, for a start that the driver makes."""
    table = indexed.groupBy("item").agg(F.avg("rating").alias("m")).toArrow()
    means = np.zeros(n)
    means[table["item"].to_numpy()] = table["m"].to_numpy()
    return means


def _fit_biased(inter: DataFrame, rank: int, iters: int, reg: float, **how) -> LatentModel:
    from latentjoin.operators.baselines import centered

    mu = stored(inter.agg(F.avg("rating").alias("mu")), "mean")
    users, items = (stored(inter.groupBy(s).agg(F.avg("rating").alias(f"{s}_mean")), "means") for s in ("user", "item"))
    model = fit_als(centered(inter), rank, iters, reg, keep_zero=True, **how)
    model.params["mode"], model.offsets = "biased", (mu, users, items)
    return model


def _fit_ranking(inter: DataFrame, rank: int, iters: int, reg: float, strategy: str) -> LatentModel:
    from latentjoin.operators import ranking

    if strategy not in ("auto", "sql"):
        raise halfstep.StrategyError(f"mode 'ranking' is for strategy sql, not {strategy!r}")
    users, items, history = ranking.fit(inter, rank, iters, reg)
    return LatentModel(users, items, rank, {"reg": reg, "mode": "ranking", "iters": iters}, history)


def fold_in(model: LatentModel, inter: DataFrame, reg: float | None = None, mode: str | None = None) -> DataFrame:
    """Vectors of new or changed users, with the items fixed: rows of a factor are independent, so only theirs are solved."""
    reg = model.params.get("reg", 0.1) if reg is None else reg
    mode = mode or model.params.get("mode", "explicit_weighted")
    return halfstep.sql(checked(inter), model.item_factors, "user", model.rank, reg, mode, n_fixed=model.params.get("items"))


def alternate_sql(inter: DataFrame, items: DataFrame, rank: int, reg: float, iters: int, mode: str = "explicit_weighted", alpha: float | None = None, keep: bool = False) -> tuple[DataFrame, DataFrame]:
    """A few iterations as one declarative plan from hashed item vectors; for reports over small factors. With ``keep`` each factor is written once and read again."""
    m = hash_factors(items, rank)
    n = {"item": items.count(), "user": inter.select("user").distinct().count()}  # bounds of what is broadcast
    how = (lambda f, s, k: halfstep.implicit_sql(inter, f, s, rank, reg, alpha, k)) if alpha is not None else (lambda f, s, k: halfstep.sql(inter, f, s, rank, reg, mode, n_fixed=k))
    step = lambda f, s: stored(how(f, s, n[halfstep.other(s)]), "factor") if keep else how(f, s, n[halfstep.other(s)])
    u = m
    for _ in range(iters):
        u = step(m, "user")
        m = step(u, "item")
    return u, m


def pack_and_share(inter: DataFrame, factors: DataFrame, side: str, rank: int, n: int, chunk: int = 65_536) -> tuple[DataFrame, halfstep.Dense]:
    """A layout and a shared factor for single half-steps with ids that are small whole numbers already."""
    return pack(inter, side, halfstep.other(side), None, chunk), halfstep.share(inter.sparkSession, factors, rank, n)
