"""Mixing sources to target weights by entropy balancing, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from latentjoin.llm.shared import WORD, stored

#: Sums of the dual are exact decimals, so that they do not depend on the order of partitions and reruns agree.
EXACT = "decimal(30,8)"


def word_count(text: Column) -> Column:
    """Words of a text; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def numbered(df: DataFrame, order: Column) -> DataFrame:
    """Adds ``k``, 0 to n - 1 by ``order``: range partitions are counted and their bases added, so no window holds all rows."""
    parts = stored(df.repartitionByRange(order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = sorted((r["_part"], r["count"]) for r in parts.groupBy("_part").count().collect())  # a row a partition
    bases, total = [], 0
    for part, n in counts:
        bases.append((part, total))
        total += n
    base = df.sparkSession.createDataFrame(bases, "_part int, _base long")
    place = F.row_number().over(W.partitionBy("_part").orderBy(order)) - 1
    return parts.join(base, "_part").withColumn("k", F.col("_base") + place).drop("_part", "_base")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """``sizes`` (at least source, source_size) with ``k`` and ``target``: shares by weight, stopped at ``cap`` times the source.

    Weights repeat over sources in code-point order, null last (``k`` is the place). As long as a source lies above its
    stop, it is closed there and what is left is shared anew by weight: one aggregation a round, and each closes a source.
    """
    at = F.array(*[F.lit(float(w)) for w in weights])
    rows = numbered(sizes, F.col("source").asc_nulls_last())
    rows = rows.withColumn("_weight", F.get(at, F.pmod("k", F.lit(len(weights))))).withColumn("_stop", F.col("source_size") * cap)
    rows = stored(rows, "sources")
    total = share * (rows.agg(F.sum("source_size")).first()[0] or 0)
    level, closed = 0.0, -1
    while True:
        shut = F.col("_stop") <= F.col("_weight") * level
        row = rows.agg(F.count_if(shut).alias("n"), F.sum(F.when(shut, F.col("_stop"))).alias("held"), F.sum(F.when(~shut, F.col("_weight"))).alias("open")).first()
        if row.n == closed or row.open is None:
            break
        level, closed = (total - (row.held or 0.0)) / row.open, row.n
    target = F.least("_stop", F.col("_weight") * level) if row.open is not None else F.col("_stop")
    return rows.withColumn("target", target).drop("_weight", "_stop")


def tilt(multiplier: Column, size: Column, mean: Column, cap: float = 2.0) -> Column:
    """Rate of a document: exp(multiplier * size / mean), boxed at ``cap``. A null multiplier is a source at its stop."""
    return F.when(multiplier.isNull(), F.lit(cap)).otherwise(F.least(F.lit(cap), F.exp(multiplier * size / mean)))


def solve_dual(sizes: DataFrame, targets: DataFrame, cap: float = 2.0, near: float = 1e-7, steps: int = 60) -> DataFrame:
    """``k, target, mean, multiplier`` of each source, by Newton's iterations on the dual of entropy balancing.

    Every document has base mass one. Among rates of at most ``cap`` whose words meet a source's target, those of least
    divergence from the base are tilted exponentially: exp(multiplier * size), boxed. The dual is convex with
    gradient sum(size * rate) - target and, as a document lies in one source, a diagonal Hessian, the sum of size^2 * rate over
    the documents below the box. Both are aggregated anew each step, over all sources beside each other, from
    ``sizes`` (k, size, n), the numbers of documents of a size, which give the same sums as the documents. A step that leaves the bracket
    in which the gradient changes its sign is replaced by the middle. Multipliers are per mean size of the source.
    """
    own = sizes.where("size > 0")
    ends = own.groupBy("k").agg((F.sum(F.col("size") * F.col("n")) / F.sum("n")).alias("mean"), F.min("size").alias("least"), F.sum(F.col("size") * F.col("n")).alias("all"))
    least, ratio = F.col("least") / F.col("mean"), F.col("target") / F.col("all")
    state = targets.select("k", "target").join(ends, "k").where((F.col("target") > 0) & (F.col("target") < F.col("all") * cap))
    state = state.select(
        "k", "target", "mean",
        F.least(F.lit(0.0), F.ln(ratio) / least).alias("low"),
        F.when(ratio > 1, F.ln(F.lit(cap)) / least).otherwise(0.0).alias("high"),
        F.lit(0.0).alias("multiplier"),
    )
    state, size = stored(state, "dual"), F.col("size").cast("double")
    for _ in range(steps):
        free = F.exp(F.col("multiplier") * size / F.col("mean"))
        words = F.sum((F.col("n") * size * F.least(free, F.lit(cap))).cast(EXACT)).cast("double")
        bend = F.sum(F.when(free < cap, F.col("n") * size * size / F.col("mean") * free).otherwise(0.0).cast(EXACT)).cast("double")
        sums = own.join(state, "k").groupBy("k", "target", "mean", "low", "high", "multiplier").agg(words.alias("words"), bend.alias("bend"))
        off = F.col("words") - F.col("target")
        cut = sums.withColumn("off", off).withColumn("low", F.when(off < 0, F.col("multiplier")).otherwise(F.col("low"))).withColumn("high", F.when(off > 0, F.col("multiplier")).otherwise(F.col("high")))
        newton = F.col("multiplier") - F.col("off") / F.col("bend")
        inside = (F.col("bend") > 0) & (newton > F.col("low")) & (newton < F.col("high"))
        done = F.abs("off") <= F.col("target") * near
        step = F.when(done, F.col("multiplier")).when(inside, newton).otherwise((F.col("low") + F.col("high")) / 2)
        state = stored(cut.select("k", "target", "mean", "low", "high", step.alias("multiplier"), done.alias("done")), "dual")
        if not state.where("not done").limit(1).count():
            break
    return state.select("k", "target", "mean", "multiplier")


def mix(df: DataFrame, size: Column, id_col: str = "doc_id", source_col: str = "source", group_rows: int = 512, cap: float = 2.0, **how) -> DataFrame:
    """Documents with ``doc_id, source, size, times, source_size, target, rate, copies, taken``.

    Rates become whole copies by error diffusion: documents of a source are dealt by a hash of their id into groups of
    about ``group_rows``, and within a group, largest first, each takes its rate's floor or ceiling, whichever keeps the
    words taken nearest the sum of rate times size so far. What is off in the end is about the size of a group's smallest
    document, and no task holds more than a group. ``taken`` is copies times size.

    Rows with equal id, source and size share one decision (``times`` says how many rows there are). Null ids and
    sources are values of their own; null sizes, null texts and texts without words have size 0 and one copy, of no words.
    Very long texts are counted whole. Ties of size go by id. No rows give no rows; the same rows give the same result.
    ``df`` may hold other columns of any name.
    """
    keys = df.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), F.coalesce(size, F.lit(0)).cast("long").alias("size"))
    keys = stored(keys.groupBy("doc_id", "source", "size").agg(F.count("*").alias("times")), "sizes")
    counts = stored(keys.groupBy("source", "size").agg(F.sum("times").alias("n"), F.count("*").alias("n_keys")), "histogram")
    sources = counts.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n_keys").alias("n_keys"))
    targets = stored(source_targets(sources, cap=cap, **how), "targets")
    same = F.col("a.source").eqNullSafe(F.col("b.source"))
    by_place = stored(counts.alias("a").join(targets.select("source", "k").alias("b"), same).select("k", "size", "n"), "histogram")
    solved = targets.join(solve_dual(by_place, targets, cap).select("k", "mean", "multiplier"), "k", "left")
    joined = keys.alias("a").join(solved.alias("b"), same).select("a.*", "b.k", "source_size", "n_keys", "target", tilt(F.col("multiplier"), F.col("size"), F.col("mean"), cap).alias("tilt"))
    # size 0 keeps the base rate; a target of 0 takes nothing
    rate = F.when(F.col("size") == 0, F.lit(1.0)).when(F.col("target") <= 0, F.lit(0.0)).otherwise(F.col("tilt"))
    group = F.pmod(F.xxhash64("doc_id", "size"), F.ceil(F.col("n_keys") / group_rows))
    rows = F.sort_array(F.collect_list(F.struct((-F.col("size")).alias("less"), "doc_id", "times", rate.alias("rate"))))
    grouped = joined.groupBy("k", "source", "source_size", "target", group.alias("group")).agg(rows.alias("rows"))

    def place(acc: Column, row: Column) -> Column:
        words = -row["less"] * row["times"]
        want, low = acc["off"] + row["rate"] * words, F.floor(row["rate"] + 1e-9)
        high = F.least(low + F.when(row["rate"] - low > 1e-9, 1).otherwise(0), F.lit(int(cap)))
        copies = F.when(words == 0, low).otherwise(F.least(F.greatest(F.round(want / words), low), high)).cast("int")
        return F.struct((want - copies * words).alias("off"), F.concat(acc["copies"], F.array(copies)).alias("copies"))

    start = F.struct(F.lit(0.0).alias("off"), F.array().cast("array<int>").alias("copies"))
    placed = grouped.withColumn("placed", F.aggregate("rows", start, place)["copies"])
    flat = placed.select("source", "source_size", "target", F.explode(F.arrays_zip("rows", F.col("placed").alias("copies"))).alias("row"))
    one = flat.select(F.col("row.rows.doc_id").alias("doc_id"), "source", (-F.col("row.rows.less")).alias("size"), F.col("row.rows.times").alias("times"), "source_size", "target", F.col("row.rows.rate").alias("rate"), F.col("row.copies").alias("copies"))
    return one.withColumn("taken", (F.col("copies") * F.col("size")).cast("long"))


def mixed_documents(df: DataFrame, size: Column | None = None, id_col: str = "doc_id", source_col: str = "source", **how) -> DataFrame:
    """The rows of ``df``, each as often as its copies say; their columns, of whatever names, stay as they were."""
    size = F.coalesce(word_count(F.col("text")) if size is None else size, F.lit(0)).cast("long")
    whole = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row"), F.col(id_col).alias("_a"), F.col(source_col).alias("_b"), size.alias("_c"))
    chosen = mix(df, size, id_col, source_col, **how).where("copies > 0").select(F.col("doc_id").alias("_x"), F.col("source").alias("_y"), F.col("size").alias("_z"), F.explode(F.sequence(F.lit(1), "copies")).alias("_copy"))
    same = whole["_a"].eqNullSafe(chosen["_x"]) & whole["_b"].eqNullSafe(chosen["_y"]) & (whole["_c"] == chosen["_z"])
    return whole.join(chosen, same).select("_row.*")
