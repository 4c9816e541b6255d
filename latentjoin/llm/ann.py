"""Approximate nearest neighbours: low-dimensional stable projections, a kd-tree over them, and a chi-square stop.

Vectors are scaled to length one, so that largest cosine is least distance, and projected by a Gaussian matrix. Squared
projected distance over squared distance follows the chi-square law of the projection's dimensions. One tree spans the
whole table: its cells are blocks of rows, and a block has a tree of its own. A search walks cells and leaves by their distance in the projection
and verifies what they hold; it ends when an unseen vector that is nearer than the present k-th would have been
met by now with the wished probability.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.llm.shared import stored

DIMENSIONS = 8
#: Probability of the chi-square test. A box lies nearer than the vectors in it, so far fewer are missed than this leaves.
SURE = 0.5


def chi_square_cdf(x: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """For an even number of dimensions: one minus a Poisson sum."""
    half = np.asarray(x, np.float64) / 2
    with np.errstate(over="ignore", invalid="ignore"):
        terms = sum(half**k / math.factorial(k) for k in range(dimensions // 2))
        return np.where(half > 700, 1.0, 1 - np.exp(-np.minimum(half, 700)) * terms)


def projection(width: int, dimensions: int = DIMENSIONS, seed: int = 7) -> np.ndarray:
    return np.random.default_rng([seed, width]).standard_normal((width, dimensions))


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Rows of ``a`` (n x d) with rows of ``b`` (n x m x d), in double precision; sums go along each row alike, so equal vectors score equally."""
    with np.errstate(over="ignore", invalid="ignore", divide="ignore"):
        dot = (a[:, None, :] * b).sum(-1)
        one, two = (a * a).sum(-1)[:, None], (b * b).sum(-1)
        out = dot / np.sqrt(one * two)
    odd = ~np.isfinite(out) | ~((one > 1e-280) & (two > 1e-280) & (one * two < np.inf) & (one * two > 1e-280))
    if odd.any():  # squares beyond double precision: the same measure of vectors brought to scale
        of, at = np.nonzero(odd)
        out[of, at] = (unit(a[of]) * unit(b[of, at])).sum(-1)
    return out


class Splits:
    """A kd-tree of ``depth`` levels as two arrays: the side and the place of each node's cut, children of i at 2i + 1 and 2i + 2.

    Fitted on a sample of projected points: each node is halved along its widest side. ``cell_of`` then finds any point's cell.
    """

    def __init__(self, points: np.ndarray, depth: int):
        self.depth = depth
        self.side, self.cut = np.zeros((1 << depth) - 1, np.int64), np.zeros((1 << depth) - 1)
        nodes = [points]
        for level in range(depth):
            children = []
            for k, own in enumerate(nodes):
                at = (1 << level) - 1 + k
                if len(own):
                    self.side[at] = int(np.argmax(own.max(0) - own.min(0)))
                    self.cut[at] = np.median(own[:, self.side[at]])
                right = own[:, self.side[at]] > self.cut[at]
                children += [own[~right], own[right]]
            nodes = children

    def cell_of(self, points: np.ndarray) -> np.ndarray:
        node = np.zeros(len(points), np.int64)
        for _ in range(self.depth):
            node = 2 * node + 1 + (points[np.arange(len(points)), self.side[node]] > self.cut[node])
        return node - ((1 << self.depth) - 1)


def box_distances(q: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Squared distance of each query to each box, in the projection."""
    total = np.zeros((len(q), len(low)))
    for k in range(q.shape[1]):
        gap = np.maximum(np.maximum(low[:, k] - q[:, k, None], q[:, k, None] - high[:, k]), 0)
        total += gap * gap
    return total


def goes_on(box: np.ndarray, kth: np.ndarray, sure: float) -> np.ndarray:
    """The chi-square test: false where a nearer vector than the k-th found would, as surely as wished, lie nearer than the box."""
    with np.errstate(divide="ignore", invalid="ignore"):
        reach = np.where(kth > 0, box / np.maximum(kth, 1e-300), np.inf)
    return ~np.isfinite(kth) | (box <= 0) | (chi_square_cdf(reach) < sure)


def unit(x: np.ndarray) -> np.ndarray:
    """Rows at length one; scaled first, so that squares of very large or small numbers stay finite."""
    x = x / np.abs(x).max(1, keepdims=True) if len(x) else x
    return x / np.sqrt((x * x).sum(1))[:, None]


def search(base: np.ndarray, ids: np.ndarray, queries: np.ndarray, bounds: np.ndarray, k: int, sure: float, leaf: int = 128, spare: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """Rows of ``base`` nearest to each query found so: their numbers and cosines, best first, ties to the smaller id; -1 where there are fewer.

    A kd-tree over the projections of this block has leaves of about ``leaf`` rows. All queries take a step together: the next leaf of each, nearest box first,
    is verified by the cosines of all its rows. A query ends by the chi-square test of the box to come against the k-th distance
    found, here or before (``bounds``, squared; infinite for none). ``spare`` more than k are held while products decide, and
    the measure itself orders them in the end.
    """
    matrix, whole = projection(base.shape[1]), unit(base)
    points, asked = whole @ matrix, unit(queries)
    tree = Splits(points, max(0, math.ceil(math.log2(max(1, len(base) / leaf)))))
    cell = tree.cell_of(points)
    order = np.argsort(cell, kind="stable")
    filled, first = np.unique(cell[order], return_index=True)
    ends = np.append(first[1:], len(order))
    low = np.minimum.reduceat(points[order], first) if len(order) else points
    high = np.maximum.reduceat(points[order], first) if len(order) else points
    rows_of = [order[x:y] for x, y in zip(first.tolist(), ends.tolist(), strict=True)]
    held = k + spare
    at_rows, at_scores = np.full((len(queries), k), -1), np.full((len(queries), k), -np.inf)
    for start in range(0, len(queries), 1024):
        q = asked[start : start + 1024]
        near = box_distances(q @ matrix, low, high)
        nearest_first = near.argsort(1, kind="stable")
        best, row = np.full((len(q), held), -np.inf), np.full((len(q), held), -1)
        active = np.arange(len(q))
        for step in range(len(filled)):
            leaves = nearest_first[active, step]
            kth = np.minimum(np.maximum(2 - 2 * best[active, k - 1], 0), bounds[start + active])
            on = goes_on(near[active, leaves], kth, sure)
            active, leaves = active[on], leaves[on]
            if not len(active):
                break
            by_leaf = np.argsort(leaves, kind="stable")
            cuts = np.flatnonzero(np.diff(leaves[by_leaf])) + 1
            for group in np.split(by_leaf, cuts):
                who, rows = active[group], rows_of[leaves[group[0]]]
                scores = np.concatenate([best[who], q[who] @ whole[rows].T], 1)
                names = np.concatenate([row[who], np.broadcast_to(rows, (len(who), len(rows)))], 1)
                top = np.argpartition(-scores, min(held, scores.shape[1]) - 1, 1)[:, :held]
                scores, names = np.take_along_axis(scores, top, 1), np.take_along_axis(names, top, 1)
                down = np.argsort(-scores, 1, kind="stable")
                best[who], row[who] = np.take_along_axis(scores, down, 1), np.take_along_axis(names, down, 1)
        exact = np.where(row >= 0, cosines(queries[start : start + 1024], base[row]), -np.inf)
        found = np.where(row >= 0, ids[row], np.iinfo(np.int64).max)
        pick = np.lexsort((found, -exact), axis=1)[:, :k]
        at_scores[start : start + 1024] = np.take_along_axis(exact, pick, 1)
        at_rows[start : start + 1024] = np.take_along_axis(row, pick, 1)
    return at_rows, at_scores


def usable(vector):
    """Neither null nor zero, nor holding a null or a number that is not finite."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vector.isNotNull() & F.coalesce(fine, F.lit(False)) & F.exists(vector, lambda x: x != 0)


def nearest(df: DataFrame, every: int = 50, k: int = 5, sure: float = SURE, id_col: str = "vec_id", vector_col: str = "embedding", cell_rows: int = 4096, query_rows: int = 4096, sample_rows: int = 65_536) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k nearest found of every row whose id is divisible by ``every``.

    One kd-tree over the projections of the whole table. Its cuts are fitted on a sample of about ``sample_rows`` vectors, chosen by hash
    (the bound of what the driver gathers: their projections); every vector is put into its cell, and cells have bounding boxes from all
    their vectors. The number of cells follows that of vectors, so a cell has about ``cell_rows``, up to a cell for 16
    sampled vectors; beyond that, a cell is dealt by hash into blocks of so many rows. A query goes to the cell nearest to it first, and then to those
    cells alone that the chi-square test does not rule out by what was found; within a block the search is
    incremental (``search``). Queries of a cell are dealt into parts of ``query_rows``, so a task's work is bounded.

    Equal vectors are searched as one: of each vector the k + 1 smallest ids are kept as candidates, which loses
    nothing, since no answer can hold more of them, and queries with equal vectors share one search. Vectors of other
    lengths are not compared. Unusable vectors and rows without an id take no part; an empty table gives no rows;
    a repeated row counts once. Where an id has several vectors, each is a candidate and is searched for, and an id's best score counts; as each
    takes one of the k + 1 places of a search, fewer than k ids may be left. Equal scores go by the smaller id. ``df`` may hold other columns of any name.
    """
    spark = df.sparkSession
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v")).where("vec_id is not null").where(usable(F.col("v")))
    first = rows.withColumn("_n", F.dense_rank().over(W.partitionBy("v").orderBy("vec_id"))).where(F.col("_n") <= k + 1)  # cut before the shuffle, too
    ids = first.groupBy("v").agg(F.sort_array(F.collect_set("vec_id")).alias("ids"))
    vectors = stored(ids.select(F.size("v").alias("width"), "v", "ids", F.xxhash64("v").alias("h")), "vectors")
    total = vectors.count()
    asked = rows.where(F.pmod(F.col("vec_id"), F.lit(every)) == 0)
    queries = stored(asked.groupBy("v").agg(F.count("*")).select(F.size("v").alias("width"), "v", F.monotonically_increasing_id().alias("query")), "queries")

    sample = vectors.where(F.pmod("h", F.lit(max(1, total // sample_rows))) == 0).select("width", "v").mapInArrow(_projected, "width int, p array<double>").toArrow()
    by_width: dict[int, list] = {}
    for width, p in zip(sample["width"].to_pylist(), sample["p"].to_pylist(), strict=True):
        by_width.setdefault(width, []).append(p)
    trees = {}
    for width, points in by_width.items():
        share = total * len(points) / max(1, len(sample)) / cell_rows
        trees[width] = Splits(np.array(points), max(0, math.ceil(math.log2(max(1.0, min(share, len(points) / 16))))))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for some, width, points in _by_width(batch):
                cell = trees[width].cell_of(points) if width in trees else np.zeros(len(points), np.int64)
                yield pa.RecordBatch.from_arrays([some.column("width"), pa.array(cell.astype("i4")), some.column("h"), some.column("ids"), some.column("v"), pa.array(list(points), pa.list_(pa.float64()))], ["width", "cell", "h", "ids", "v", "p"])

    indexed = stored(vectors.mapInArrow(place, "width int, cell int, h long, ids array<bigint>, v array<double>, p array<double>"), "indexed")
    bounds = [f(F.col("p")[j]).alias(f"{n}{j}") for n, f in (("low", F.min), ("high", F.max)) for j in range(DIMENSIONS)]
    cells = indexed.groupBy("width", "cell").agg(F.count("*").alias("n"), *bounds)
    boxes: dict[int, tuple] = {}
    for r in cells.orderBy("width", "cell").collect():  # a row a cell
        boxes.setdefault(r.width, ([], [], []))
        for part, value in zip(boxes[r.width], (r.cell, [r[f"low{j}"] for j in range(DIMENSIONS)], [r[f"high{j}"] for j in range(DIMENSIONS)]), strict=True):
            part.append(value)
    boxes = {w: tuple(map(np.array, b)) for w, b in boxes.items()}
    blocks = cells.select("width", "cell", F.ceil(F.col("n") / (2 * cell_rows)).cast("int").alias("blocks"))
    base = indexed.drop("p")
    ask_type = "width int, cell int, query long, bound double, v array<double>"

    def route(later: bool):
        """Rows of queries to rows of queries and cells: the nearest cell first, all others that the test leaves later."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for some, width, points in _by_width(batch):
                    if width not in boxes:
                        continue
                    cell, low, high = boxes[width]
                    for at in range(0, len(points), 1024):
                        near = box_distances(points[at : at + 1024], low, high)
                        kth = some.column("bound").to_numpy(zero_copy_only=False)[at : at + 1024]
                        closest = near.argmin(1)
                        if later:
                            on = goes_on(near, kth[:, None], sure)
                            on[np.arange(len(near)), closest] = False
                            who, to = np.nonzero(on)
                        else:
                            who, to = np.arange(len(near)), closest
                        took = some.slice(at, 1024).take(pa.array(who))
                        for cut in range(0, len(who), 4096):
                            own = took.slice(cut, 4096)
                            yield pa.RecordBatch.from_arrays([own.column("width"), pa.array(cell[to[cut : cut + 4096]].astype("i4")), own.column("query"), own.column("bound"), own.column("v")], ["width", "cell", "query", "bound", "v"])

        return run

    out = pa.schema([("query", pa.int64()), ("lead", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def work(has: pa.Table, asks: pa.Table) -> pa.Table:
        if not len(asks) or not len(has):
            return out.empty_table()
        lists = has["ids"].to_pylist()
        lead = np.array([x[0] for x in lists])
        width = has["width"][0].as_py()
        found, score = search(_matrix(has["v"], width), lead, _matrix(asks["v"], width), asks["bound"].to_numpy(), k + 1, sure)
        query = asks["query"].to_pylist()
        rows = [(q, lists[f][0], i, s) for q, fs, ss in zip(query, found.tolist(), score.tolist(), strict=True) for f, s in zip(fs, ss, strict=True) if f >= 0 for i in lists[f]]
        return pa.table(list(map(list, zip(*rows, strict=True))) if rows else [[], [], [], []], schema=out)

    def verified(asks: DataFrame, name: str) -> DataFrame:
        """What the blocks of the asked cells hold near each query."""
        asks = stored(asks, "asks")
        plan = asks.groupBy("width", "cell").agg(F.ceil(F.count("*") / query_rows).cast("int").alias("parts")).join(blocks, ["width", "cell"])
        plan = stored(plan, "plan")
        part, block = F.pmod(F.xxhash64("query"), F.col("parts")).cast("int").alias("part"), F.pmod("h", F.col("blocks")).cast("int").alias("block")
        each = lambda n, to: F.explode(F.sequence(F.lit(0), F.col(n) - 1)).alias(to)
        left = base.join(plan, ["width", "cell"]).select("width", "cell", block, each("parts", "part"), "ids", "v")
        right = asks.join(plan, ["width", "cell"]).select("width", "cell", each("blocks", "block"), part, "query", "bound", "v")
        keys = ["width", "cell", "block", "part"]
        return stored(left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(work, "query long, lead long, vec_id long, score double"), name)

    fresh = queries.withColumn("bound", F.lit(float("inf")))
    near = verified(fresh.mapInArrow(route(False), ask_type), "near")
    of_query = W.partitionBy("query").orderBy(F.col("score").desc(), "lead")
    distinct = near.groupBy("query", "lead").agg(F.max("score").alias("score")).withColumn("_n", F.row_number().over(of_query)).where(F.col("_n") == k + 1)
    known = queries.join(distinct.select("query", F.greatest(2 - 2 * F.col("score"), F.lit(0.0)).alias("bound")), "query", "left").select("width", "v", "query", F.coalesce("bound", F.lit(float("inf"))).alias("bound"))
    far = verified(known.mapInArrow(route(True), ask_type), "far")
    best = W.partitionBy("query").orderBy(F.col("score").desc(), "vec_id")
    top = near.unionByName(far).groupBy("query", "vec_id").agg(F.max("score").alias("score")).withColumn("_n", F.row_number().over(best)).where(F.col("_n") <= k + 1).drop("_n")
    every_id = asked.select(F.col("vec_id").alias("query_id"), "v").distinct().join(queries.select("v", "query"), "v").select("query_id", "query")
    paired = every_id.join(top, "query").where("query_id <> vec_id").groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")).cast("int")
    return paired.select("query_id", rank.alias("rank"), "vec_id", "score").where(F.col("rank") <= k)


def _matrix(column: pa.ChunkedArray | pa.Array, width: int) -> np.ndarray:
    chunks = column.chunks if isinstance(column, pa.ChunkedArray) else [column]
    return np.concatenate([c.flatten().to_numpy() for c in chunks]).reshape(-1, width) if len(column) else np.empty((0, width))


def _by_width(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, int, np.ndarray]]:
    """Parts of a batch with vectors of one length, and their projections."""
    widths = batch.column("width").to_numpy()
    for width in np.unique(widths).tolist():
        some = batch.filter(pa.array(widths == width))
        yield some, width, unit(_matrix(some.column("v"), width)) @ projection(width)


def _projected(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for some, _, points in _by_width(batch):
            yield pa.RecordBatch.from_arrays([some.column("width"), pa.array(list(points), pa.list_(pa.float64()))], ["width", "p"])
