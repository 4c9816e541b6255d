"""One re-computation of a factor from the other, by each join strategy.

All take interactions (or a packed layout) and the fixed factor and give ``id, f1..fr`` of the solved side, the same
numbers up to rounding. ``side`` is the column that is solved for.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latentjoin.functions.solve import MODES, cholesky_stages, solve_systems, system_sums, systems
from latentjoin.operators.factors import SharedFactor, SlicedFactor, columns, settle, small
from latentjoin.sources.scratch import stored

#: Modes that each strategy can solve; what is not here raises ``StrategyError``, nothing is replaced by something else.
SUPPORTS = {
    "broadcast": MODES,
    "repartition": MODES,
    "routed": MODES,
    "gram_push": ("explicit_weighted", "explicit", "nonnegative", "approximate"),
    "sliced": ("explicit_weighted", "explicit"),
    "combine": ("explicit_weighted", "explicit"),
    "sql": ("explicit_weighted", "explicit", "implicit"),
}
#: Strategies in generated code have r(r + 3)/2 sums a row; beyond this rank array kernels do better.
SQL_RANK = 32
Dense = SharedFactor | SlicedFactor


class StrategyError(ValueError):
    """A strategy that cannot solve the wished mode or rank."""


def require(strategy: str, mode: str, rank: int) -> None:
    if strategy not in SUPPORTS:
        raise StrategyError(f"unknown strategy {strategy!r}; known are {sorted(SUPPORTS)}")
    if mode not in SUPPORTS[strategy]:
        raise StrategyError(f"{strategy} has no mode {mode!r}, only {', '.join(SUPPORTS[strategy])}")
    if strategy in ("sliced", "combine", "sql") and rank > SQL_RANK:
        raise StrategyError(f"{strategy} is for ranks up to {SQL_RANK}; use broadcast, repartition or routed")


def other(side: str) -> str:
    return {"user": "item", "item": "user"}[side]


def _ridge(reg: float, mode: str) -> str:
    if mode not in ("explicit_weighted", "explicit"):
        raise StrategyError(f"this strategy has no mode {mode!r}")
    return f"{reg!r}e0 * n" if mode == "explicit_weighted" else f"{reg!r}e0"


def _solve(sums: DataFrame, side: str, rank: int, reg: float, mode: str) -> DataFrame:
    """Closed form as a projection that builds on itself, in generated code."""
    out = sums.withColumnRenamed(side, "id")
    for stage in cholesky_stages(rank, _ridge(reg, mode)):
        out = out.selectExpr("*", *stage)
    return out.select("id", *columns(rank))


def sql(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, mode: str = "explicit_weighted", join: str = "broadcast", n_fixed: int | None = None) -> DataFrame:
    """Join with a broadcast of the fixed factor, sum up each row's system, solve.

    With interactions partitioned by the solved side, the broadcast is the only exchange. Its size is checked (``n_fixed`` saves the count). ``join`` may name another
    join: "merge" or "shuffle_hash" shuffle both sides by the fixed id and then, pre-summed, by the solved one.
    """
    fixed = other(side)
    f = (small(factors, rank, n_fixed) if join == "broadcast" else factors.hint(join)).withColumnRenamed("id", fixed)
    sums = inter.join(f, fixed).groupBy(side).agg(*[F.expr(x) for x in system_sums(rank)])
    return _solve(sums, side, rank, reg, mode)


def implicit_sql(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, alpha: float, n_fixed: int | None = None) -> DataFrame:
    """Confidence-weighted form: the Gram matrix of all fixed vectors, summed once, plus each row's weighted part."""
    fixed, tri = other(side), [(i, j) for i in range(1, rank + 1) for j in range(1, i + 1)]
    gram = factors.agg(*[F.sum(F.col(f"f{i}") * F.col(f"f{j}")).alias(f"a_{i}_{j}") for i, j in tri])
    rows = inter.join(small(factors, rank, n_fixed).withColumnRenamed("id", fixed), fixed).groupBy(side).agg(
        *[F.sum(F.col("rating") * alpha * F.col(f"f{i}") * F.col(f"f{j}")).alias(f"w_{i}_{j}") for i, j in tri],
        *[F.sum(F.when(F.col("rating") > 0, 1 + alpha * F.col("rating")).otherwise(0.0) * F.col(f"f{i}")).alias(f"b_{i}") for i in range(1, rank + 1)],
        F.count("*").alias("n"),
    )
    # the Gram matrix is one row
    both = rows.join(F.broadcast(gram)).select(side, "n", *[(F.col(f"w_{i}_{j}") + F.col(f"a_{i}_{j}")).alias(f"g_{i}_{j}") for i, j in tri], *[f"b_{i}" for i in range(1, rank + 1)])
    return _solve(both, side, rank, reg, "explicit")


def combine(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, mode: str = "explicit_weighted") -> DataFrame:
    """Repartition join whose second shuffle carries partial systems, not vectors."""
    return sql(inter, factors, side, rank, reg, mode, join="merge")


def gram_of(factors: DataFrame, rank: int) -> np.ndarray:
    """Sum of the outer products of all vectors: each task adds up its own, and rank^2 numbers come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((rank, rank))
        for batch in batches:
            x = np.stack([batch.column(c).to_numpy() for c in columns(rank)], 1)
            total += x.T @ x
        yield pa.RecordBatch.from_pydict({"at": np.arange(rank * rank), "x": total.ravel()})

    rows = factors.select(*columns(rank)).mapInArrow(run, "at long, x double").groupBy("at").agg(F.sum("x").alias("x")).toArrow()
    out = np.zeros(rank * rank)
    out[rows["at"].to_numpy()] = rows["x"].to_numpy()
    return out.reshape(rank, rank)


def _factor_schema(rank: int) -> tuple[str, pa.Schema]:
    return f"id long, {', '.join(f'{c} double' for c in columns(rank))}", pa.schema([("id", pa.int64()), *[(c, pa.float64()) for c in columns(rank)]])


def _with_blocks(inter: DataFrame, side: str, blocks: int, chunk: int, heavy: bool | None = None) -> tuple[DataFrame, bool]:
    """``inter`` with ``block`` and ``heavy``: rows of over ``chunk`` entries are dealt over several blocks by the fixed id. ``heavy`` says whether there are any, if known."""
    fixed, rows = other(side), inter.select(side, other(side), "rating")
    counts = inter.groupBy(side).agg(F.ceil(F.count("*") / chunk).cast("int").alias("_chunks")).where("_chunks > 1")
    if heavy is None:
        counts = stored(counts, "heavy")
        heavy = bool(counts.limit(1).count())
    if not heavy:
        return rows.withColumn("block", F.pmod(F.xxhash64(side), F.lit(blocks)).cast("int")).withColumn("heavy", F.lit(False)), False
    dealt = rows.join(counts, side, "left").withColumn("heavy", F.col("_chunks").isNotNull())
    part = F.when(F.col("heavy"), F.pmod(F.xxhash64(fixed), F.col("_chunks"))).otherwise(0)
    return dealt.withColumn("block", F.pmod(F.xxhash64(F.col(side), part), F.lit(blocks)).cast("int")).drop("_chunks"), True


def _ragged(table: pa.Table, side: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of a block: their ids, where each begins, and the order that brings their entries together."""
    rows, at = np.unique(table[side].to_numpy(), return_inverse=True)
    return rows, np.concatenate([[0], np.cumsum(np.bincount(at, minlength=len(rows)))]), np.argsort(at, kind="stable")


def _solve_blocks(light: DataFrame, heavy: DataFrame | None, rank: int, reg: float, mode: str, gram: np.ndarray | None, steps: int) -> DataFrame:
    """Solved light rows, and heavy ones from the sums of their partial systems."""
    if heavy is None:
        return light
    return light.unionByName(solve_partials(heavy, gram, rank, reg, mode, steps))


def repartition_join(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, mode: str = "explicit_weighted", kind: str = "merge", materialize: str | None = None, alpha: float = 1.0, steps: int = 3, blocks: int | None = None, chunk: int = 65_536, heavy: bool | None = None) -> DataFrame:
    """The comparison method in its two jobs: join by the fixed id (written to ``materialize``, if given), then all
    ratings and vectors of a row travel to it and are solved there.

    In the second job a task solves all rows of a block together, with the same batched kernels as the broadcast form; entries of heavy
    rows are dealt over several blocks.
    """
    fixed, names, spark = other(side), columns(rank), inter.sparkSession
    blocks = blocks or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt, many = _with_blocks(inter, side, blocks, chunk, heavy)
    joined = dealt.join(factors.withColumnRenamed("id", fixed).hint(kind), fixed).select("block", "heavy", side, "rating", *names)
    if materialize:
        joined.write.mode("overwrite").parquet(materialize)
        joined = spark.read.parquet(materialize)
    gram = gram_of(factors, rank) if mode == "implicit" else None
    text, out = _factor_schema(rank)

    def equations(table: pa.Table):
        rows, offsets, order = _ragged(table, side)
        own = np.vstack([np.stack([table[c].to_numpy() for c in names], 1)[order], np.zeros((1, rank))])
        return rows, systems(offsets, np.arange(len(order)), table["rating"].to_numpy()[order], own, alpha if mode == "implicit" else None)

    def solve(table: pa.Table) -> pa.Table:
        rows, found = equations(table)
        x = np.zeros((len(rows), rank))
        for r, n, g, b in found:
            x[r] = solve_systems(n, g, b, reg, mode, gram, steps)
        return pa.table([rows, *[x[:, k].copy() for k in range(rank)]], schema=out)

    def partial(table: pa.Table) -> pa.Table:
        rows, found = equations(table)
        return _partials(rows, found, rank)

    light = joined.where("not heavy").groupBy("block").applyInArrow(solve, text)
    rest = joined.where("heavy").groupBy("block").applyInArrow(partial, _partial_schema()) if many else None
    return _solve_blocks(light, rest, rank, reg, mode, gram, steps)


def sliced(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, mode: str = "explicit_weighted", slices: int = 4, n_fixed: int | None = None, limit: int = 1 << 30) -> DataFrame:
    """Broadcast the fixed factor in slices of its ids; partial systems of a row are added over slices.

    There are at least ``slices``, and so many that each stays below ``limit`` bytes.
    """
    fixed = other(side)
    n_fixed = factors.count() if n_fixed is None else n_fixed
    slices = max(slices, -(-n_fixed * (rank + 1) * 8 * 2 // limit))  # twice for slices that a hash makes larger
    parts = []
    for s in range(slices):
        own = F.pmod(F.xxhash64(F.col(fixed).cast("string")), F.lit(slices)) == s  # ids may be of another width on the other side
        f = small(factors.withColumnRenamed("id", fixed).where(own), rank, -(-n_fixed // slices), limit)
        parts.append(inter.where(own).join(f, fixed).groupBy(side).agg(*[F.expr(x) for x in system_sums(rank)]))
    sums = reduce(DataFrame.unionByName, parts)
    names = [c for c in sums.columns if c != side]
    return _solve(sums.groupBy(side).agg(*[F.sum(c).alias(c) for c in names]), side, rank, reg, mode)


def _packed_arrays(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    cols, vals = batch.column("cols"), batch.column("vals")
    offsets = cols.offsets.to_numpy().astype(np.int64)
    return batch.column("row").to_numpy(), batch.column("chunk").to_numpy(), offsets - offsets[0], cols.flatten().to_numpy(), vals.flatten().to_numpy()


def _partial_schema() -> str:
    return "id int, n long, gram array<double>, rhs array<double>"


PARTIAL = pa.schema([("id", pa.int32()), ("n", pa.int64()), ("gram", pa.list_(pa.float64())), ("rhs", pa.list_(pa.float64()))])


def _partials(ids: np.ndarray, found, rank: int) -> pa.Table:
    """Systems of a block as a table of partial systems; gram is the lower triangle."""
    tri, parts = np.tril_indices(rank), [PARTIAL.empty_table()]
    for rows, n, g, b in found:
        parts.append(pa.Table.from_pydict({"id": ids[rows].astype(np.int32), "n": n.astype(np.int64), "gram": list(g[:, tri[0], tri[1]]), "rhs": list(b)}, schema=PARTIAL))
    return pa.concat_tables(parts)


def broadcast_arrow(packed: DataFrame, fixed: Dense, rank: int, reg: float, mode: str = "explicit_weighted", alpha: float = 1.0, steps: int = 3, heavy: bool = False) -> DataFrame:
    """Map-only: a task reads packed rows, gathers the fixed vectors, builds and solves all systems in batches.

    With ``heavy`` the layout has rows of several chunks: their partial systems are summed by row and solved after, while
    all other rows stay in the map-only pass.
    """
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode!r}")
    if heavy:
        many = packed.where("chunk > 0").select("row").distinct()
        light, dense = packed.join(many, "row", "left_anti"), packed.join(many, "row", "left_semi")
        rest = solve_partials(partial_systems(dense, fixed, rank, alpha if mode == "implicit" else None), fixed.gram, rank, reg, mode, steps)
        return broadcast_arrow(light, fixed, rank, reg, mode, alpha, steps).unionByName(rest)
    open_factor, gram, names = fixed.handle(), fixed.gram, columns(rank)
    out = pa.schema([("id", pa.int64()), *[(c, pa.float64()) for c in names]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        factor = open_factor()
        for batch in batches:
            row, _, offsets, cols, vals = _packed_arrays(batch)
            x = np.zeros((len(row), rank))
            for rows, n, g, b in systems(offsets, cols, vals, factor, alpha if mode == "implicit" else None):
                x[rows] = solve_systems(n, g, b, reg, mode, gram, steps)
            yield pa.RecordBatch.from_arrays([pa.array(row.astype(np.int64)), *[pa.array(x[:, k].copy()) for k in range(rank)]], schema=out)

    return packed.mapInArrow(run, f"id long, {', '.join(f'{c} double' for c in names)}")


def partial_systems(packed: DataFrame, fixed: Dense, rank: int, alpha: float | None = None) -> DataFrame:
    """``id, n, gram, rhs`` of each packed chunk; gram is the lower triangle."""
    open_factor = fixed.handle()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        factor = open_factor()
        for batch in batches:
            row, _, offsets, cols, vals = _packed_arrays(batch)
            for one in systems(offsets, cols, vals, factor, alpha):
                yield from _partials(row, [one], rank).to_batches()

    return packed.mapInArrow(run, _partial_schema())


def sum_partials(parts: DataFrame, rank: int) -> DataFrame:
    """Partial systems added by id, element by element, pre-summed before the shuffle."""
    size = rank * (rank + 1) // 2
    sums = [F.sum(F.col("gram")[k]).alias(f"g{k}") for k in range(size)] + [F.sum(F.col("rhs")[k]).alias(f"r{k}") for k in range(rank)]
    added = parts.groupBy("id").agg(F.sum("n").alias("n"), *sums)
    return added.select("id", "n", F.array(*[f"g{k}" for k in range(size)]).alias("gram"), F.array(*[f"r{k}" for k in range(rank)]).alias("rhs"))


def solve_partials(parts: DataFrame, gram_all: np.ndarray | None, rank: int, reg: float, mode: str, steps: int = 3) -> DataFrame:
    """Sum partial systems and solve them; ``gram_all`` is that of all fixed vectors, for implicit strengths."""
    names = columns(rank)
    tri = np.tril_indices(rank)
    out = pa.schema([("id", pa.int64()), *[(c, pa.float64()) for c in names]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            m = batch.num_rows
            g = np.zeros((m, rank, rank))
            packed = batch.column("gram").flatten().to_numpy().reshape(m, -1)
            g[:, tri[0], tri[1]] = packed
            g[:, tri[1], tri[0]] = packed
            b = batch.column("rhs").flatten().to_numpy().reshape(m, rank)
            x = solve_systems(batch.column("n").to_numpy(), g, b, reg, mode, gram_all, steps)
            yield pa.RecordBatch.from_arrays([batch.column("id").cast(pa.int64()), *[pa.array(x[:, k].copy()) for k in range(rank)]], schema=out)

    return sum_partials(parts, rank).mapInArrow(run, f"id long, {', '.join(f'{c} double' for c in names)}")


def _push(x: np.ndarray, offsets: np.ndarray, cols: np.ndarray, vals: np.ndarray, rank: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """What solved rows add to the systems of the columns they touch: ids, counts, lower triangles and right sides."""
    tri = np.tril_indices(rank)
    order = np.argsort(cols, kind="stable")
    each = np.repeat(x, np.diff(offsets), 0)[order]
    met, first = np.unique(cols[order], return_index=True)
    n = np.diff(np.append(first, len(cols)))
    return met, n, np.add.reduceat(each[:, tri[0]] * each[:, tri[1]], first), np.add.reduceat(each * vals[order][:, None], first)


class _Pushed:
    """Partial systems of a task by column id: parts are merged when they are many and handed on when they hold too much, so memory has a bound."""

    def __init__(self, rank: int, budget: int = 64 << 20):
        self.rank, self.budget, self.parts, self.held = rank, budget, [], 0

    def add(self, ids, n, g, b) -> Iterator[tuple]:
        self.parts.append((ids, n, g, b))
        self.held += g.nbytes + b.nbytes
        if self.held > self.budget:
            self._merge()
            if self.held > self.budget // 2:
                yield from self.rest()

    def _merge(self) -> None:
        ids = np.concatenate([p[0] for p in self.parts])
        order = np.argsort(ids, kind="stable")
        met, first = np.unique(ids[order], return_index=True)
        rest = [np.add.reduceat(np.concatenate([p[k] for p in self.parts])[order], first) for k in (1, 2, 3)]
        self.parts, self.held = [(met, *rest)], rest[1].nbytes + rest[2].nbytes

    def rest(self) -> Iterator[tuple]:
        if self.parts:
            self._merge()
            yield self.parts[0]
        self.parts, self.held = [], 0


def gram_push(packed: DataFrame, fixed: Dense, rank: int, reg: float, mode: str = "explicit_weighted", steps: int = 3, heavy: bool = False, budget: int = 64 << 20) -> tuple[DataFrame, DataFrame]:
    """Solve the rows and, in the same pass, push their vectors into partial systems of the other side.

    A task adds the outer products of each solved row to the columns it touches and emits one partial system a column it has
    met (more where the systems of its columns exceed ``budget`` bytes). So the solved factor never moves, one layout serves both half-steps, and interactions are read
    once an iteration. With ``heavy``, rows of several chunks are solved from their partial systems first, and their chunks are read once
    more to push. Returns the solved rows and the partial systems (sum and solve with ``solve_partials``); the
    tagged pass is written out, since both come from it.
    """
    require("gram_push", mode, rank)
    out = pa.schema([("tag", pa.int32()), *PARTIAL])
    kind = f"tag int, {_partial_schema()}"

    def tagged(tag: int, ids, n, g, b) -> Iterator[pa.RecordBatch]:
        for at in range(0, len(ids), 1 << 14):
            s = slice(at, at + (1 << 14))
            yield pa.RecordBatch.from_pydict({"tag": np.full(len(ids[s]), tag), "id": ids[s].astype(np.int32), "n": n[s].astype(np.int64), "gram": [[]] * len(ids[s]) if g is None else list(g[s]), "rhs": list(b[s])}, schema=out)

    def pushes(pushed: _Pushed, x, offsets, cols, vals) -> Iterator[pa.RecordBatch]:
        step = max(1, (1 << 22) // (rank * (rank + 1) // 2 * 40))  # rows whose outer products are made at once
        for at in range(0, len(x), step):
            ends = offsets[at : at + step + 1]
            if ends[-1] > ends[0]:
                for part in pushed.add(*_push(x[at : at + step], ends - ends[0], cols[ends[0] : ends[-1]], vals[ends[0] : ends[-1]], rank)):
                    yield from tagged(1, *part)

    def solver(open_factor):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            factor, pushed = open_factor(), _Pushed(rank, budget)
            for batch in batches:
                row, _, offsets, cols, vals = _packed_arrays(batch)
                x = np.zeros((len(row), rank))
                for rows, n, g, b in systems(offsets, cols, vals, factor):
                    x[rows] = solve_systems(n, g, b, reg, mode, None, steps)
                yield from pushes(pushed, x, offsets, cols, vals)
                yield from tagged(0, row, np.diff(offsets), None, x)
            for part in pushed.rest():
                yield from tagged(1, *part)

        return run

    def known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pushed = _Pushed(rank, budget)
        for batch in batches:
            _, _, offsets, cols, vals = _packed_arrays(batch)
            x = np.stack([batch.column(c).to_numpy() for c in columns(rank)], 1)
            yield from pushes(pushed, x, offsets, cols, vals)
        for part in pushed.rest():
            yield from tagged(1, *part)

    light, rest = packed, None
    if heavy:
        many = packed.where("chunk > 0").select("row").distinct()
        light, dense = packed.join(many, "row", "left_anti"), packed.join(many, "row", "left_semi")
        rest = stored(solve_partials(partial_systems(dense, fixed, rank), None, rank, reg, mode, steps), "heavy")
    both = light.mapInArrow(solver(fixed.handle()), kind)
    if heavy:
        chunks = dense.join(rest.withColumnRenamed("id", "row"), "row").select("row", "chunk", "cols", "vals", *columns(rank))
        both = both.unionByName(chunks.mapInArrow(known, kind))
    both = stored(both, "pushed")
    solved = both.where("tag = 0").select(F.col("id").cast("long").alias("id"), *[F.col("rhs")[k].alias(c) for k, c in enumerate(columns(rank))])
    return solved.unionByName(rest) if heavy else solved, both.where("tag = 1").drop("tag")


def routed(inter: DataFrame, factors: DataFrame, side: str, rank: int, reg: float, blocks: int, mode: str = "explicit_weighted", alpha: float = 1.0, steps: int = 3, chunk: int = 65_536, heavy: bool | None = None) -> DataFrame:
    """Both sides huge: each fixed vector goes once to every block of solved ids that needs it, and the block solves.

    A block holds its rows' interactions and the vectors they touch, so its size is set by ``blocks``; no side is
    broadcast and no vector is repeated within a block. Entries of a row of over ``chunk`` are dealt over several blocks, which
    give partial systems.
    """
    fixed, names = other(side), columns(rank)
    dealt, many = _with_blocks(inter, side, blocks, chunk, heavy)
    # new names for the right side's columns: both sides come from the same table
    needed = dealt.select("block", fixed).distinct().join(factors.withColumnRenamed("id", fixed).hint("merge"), fixed).select(F.col("block").alias("to"), F.col(fixed).alias("fixed"), *names)
    gram = gram_of(factors, rank) if mode == "implicit" else None
    text, out = _factor_schema(rank)

    def equations(left: pa.Table, right: pa.Table):
        ids, where = np.unique(right["fixed"].to_numpy(), return_inverse=True)
        f = np.zeros((len(ids) + 1, rank))
        f[where] = np.stack([right[c].to_numpy() for c in names], 1)
        rows, offsets, order = _ragged(left, side)
        return rows, systems(offsets, np.searchsorted(ids, left[fixed].to_numpy())[order], left["rating"].to_numpy()[order], f, alpha if mode == "implicit" else None)

    def solve(left: pa.Table, right: pa.Table) -> pa.Table:
        if not len(left):
            return out.empty_table()
        rows, found = equations(left, right)
        x = np.zeros((len(rows), rank))
        for r, n, g, b in found:
            x[r] = solve_systems(n, g, b, reg, mode, gram, steps)
        return pa.table([rows, *[x[:, k].copy() for k in range(rank)]], schema=out)

    def partial(left: pa.Table, right: pa.Table) -> pa.Table:
        return _partials(*equations(left, right), rank) if len(left) else PARTIAL.empty_table()

    send = lambda rows, make, kind: rows.groupBy("block").cogroup(needed.groupBy("to")).applyInArrow(make, kind)
    light = send(dealt.where("not heavy"), solve, text)
    rest = send(dealt.where("heavy"), partial, _partial_schema()) if many else None
    return _solve_blocks(light, rest, rank, reg, mode, gram, steps)


def share(spark: SparkSession, factors: DataFrame, rank: int, n: int, limit: int = 8 << 30) -> Dense:
    """A dense copy of a factor table for tasks; its size is checked against ``limit`` first."""
    return settle(factors, rank, n, limit)
