"""Near-duplicate classes by probability MinHash over weighted word shingles, banding and exact verification.

Every shingle of a text sends points of a Poisson process, at a rate that is its weight, to random components of the
signature; a component keeps the shingle that arrives first. Two texts agree in a component with their probability
Jaccard similarity. A shingle stops as soon as its next arrival is later than what every component already has.
Bands of components propose pairs; the exact Jaccard similarity of the sets of shingles decides. As that knows no
weights, every text has the bands of its shingles at weight one, and texts that repeat shingles have the weighted ones too.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from latentjoin.llm.shared import Salts, map_texts, stored

WIDTH, COMPONENTS, BANDS = 5, 210, 35
#: Members of a group that one task takes at a time; larger groups are dealt over several.
GROUP = 512
#: Bytes of text that are sketched at once: a shingle takes some twenty times a word's bytes while its points arrive.
SLICE = 3 << 20
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * _ODD[1]
    x = (x ^ (x >> np.uint64(27))) * _ODD[2]
    return x ^ (x >> np.uint64(31))


def shingles(texts: pa.Array, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all windows of ``width`` words (ASCII white space between them), text by text, and where each text's begin.

    A text with fewer words, but one at least, has one shingle of all its words; a null text is empty.
    """
    import xxhash

    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    split = pc.ascii_split_whitespace(texts)
    pieces = split.flatten().dictionary_encode()
    code, at = pieces.indices.to_numpy(), split.offsets.to_numpy() - split.offsets[0].as_py()
    words = pieces.dictionary.to_pylist()
    hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    full = np.fromiter(map(bool, words), bool, len(words))[code] if len(words) else np.zeros(0, bool)
    begin = np.concatenate([[0], np.cumsum(full)])[at]
    h = hashes[code[full]]
    n = np.diff(begin)
    count = np.where(n >= width, n - width + 1, np.minimum(n, 1))
    starts = np.concatenate([[0], np.cumsum(count)])
    first = np.repeat(begin[:-1] - starts[:-1], count) + np.arange(starts[-1])
    last = np.repeat(begin[1:], count)
    out = np.zeros(len(first), np.uint64)
    h = np.append(h, np.zeros(width, np.uint64))
    for k in range(width):
        here = first + k
        out = mix(out * _ODD[0] + np.where(here < last, h[np.minimum(here, len(h) - 1)], np.uint64(k + 1)))
    return out, starts


def counted(grams: np.ndarray, starts: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """Per text its distinct shingles and how often each occurs."""
    return [np.unique(grams[a:b], return_counts=True) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)]


def signatures(grams: np.ndarray, starts: np.ndarray, components: int = COMPONENTS) -> np.ndarray:
    """Per text the 32-bit marks of the shingles that arrive first; 0 for texts without shingles.

    A shingle that occurs c times weighs 1 + log2(c), so that a refrain counts for more than a line, but not for all.
    """
    return _arrivals(counted(grams, starts), components, weighted=True)


def _arrivals(each: list[tuple[np.ndarray, np.ndarray]], components: int, weighted: bool) -> np.ndarray:
    n = len(each)
    size = np.fromiter((len(x) for x, _ in each), np.int64, n)
    first = np.full(n * components, np.iinfo(np.uint64).max, np.uint64)
    if size.sum():
        gram = np.concatenate([x for x, _ in each])
        rate = 1 + np.log2(np.concatenate([c for _, c in each])) if weighted else np.ones(len(gram))
        text = np.repeat(np.arange(n), size)
        time, state = np.zeros(len(gram)), gram.copy()
        mark = mix(gram ^ _ODD[1]) & np.uint64(0xFFFFFFFF)
        while len(gram):
            state += _ODD[0]
            draw = mix(state)
            time = time - np.log(((draw >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / rate
            state += _ODD[0]
            slot = text * components + (mix(state) % np.uint64(components)).astype(np.int64)
            arrival = time.astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32) | mark
            np.minimum.at(first, slot, arrival)
            latest = first.reshape(n, components).max(1)
            going = arrival < latest[text]
            gram, rate, text, time, state, mark = (v[going] for v in (gram, rate, text, time, state, mark))
    return np.where(first == np.iinfo(np.uint64).max, 0, first & np.uint64(0xFFFFFFFF)).reshape(n, components)


def band_keys(marks: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """A 64-bit key for each text and band."""
    rows = marks.reshape(len(marks), bands, -1)
    key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * _ODD[2], rows.shape[:2])
    for k in range(rows.shape[2]):
        key = mix(key * _ODD[0] + rows[:, :, k])
    return key.view(np.int64)


def text_bands(grams: np.ndarray, starts: np.ndarray) -> list[np.ndarray]:
    """Per text the distinct keys of its bands; none for texts without shingles.

    A text that repeats nothing has the same marks with and without weights. One that does has up to twice the keys:
    those without weights meet every text of a like set, however often either repeats a passage.
    """
    each = counted(grams, starts)
    keys: list[np.ndarray] = list(band_keys(_arrivals(each, COMPONENTS, weighted=False)))
    again = [k for k, (x, c) in enumerate(each) if len(x) and c.max() > 1]
    if again:
        for k, more in zip(again, band_keys(_arrivals([each[k] for k in again], COMPONENTS, weighted=True)), strict=True):
            keys[k] = np.unique(np.concatenate([keys[k], more]))
    return [k if len(x) else k[:0] for k, (x, _) in zip(keys, each, strict=True)]


def _sketches(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    fields = [T.StructField("sha", T.BinaryType()), T.StructField("bands", T.ArrayType(T.LongType(), False))]

    def make():
        def work(texts: pa.Array):
            grams, starts = shingles(texts)
            return {
                "sha": [hashlib.sha256((t or "").encode("utf-8", "surrogatepass")).digest() for t in texts.to_pylist()],
                "bands": text_bands(grams, starts),
            }

        return work

    return map_texts(df, id_col, text_col, fields, make, SLICE)


def _shingle_sets(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    def make():
        def work(texts: pa.Array):
            grams, starts = shingles(texts)
            return {"set": [np.unique(grams[a:b]).view(np.int64) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)]}

        return work

    return map_texts(df, id_col, text_col, [T.StructField("set", T.ArrayType(T.LongType(), False))], make, SLICE)


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links of one partition, reduced to one link a node: to the least node it is connected with here."""
    up: dict[int, int] = {}

    def top(x: int) -> int:
        while (y := up.setdefault(x, x)) != x:
            up[x] = up[y] = up.setdefault(y, y)
            x = up[x]
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = top(a), top(b)
            if a != b:
                up[max(a, b)] = min(a, b)
    nodes = [x for x in up if top(x) != x]
    yield pa.RecordBatch.from_pydict({"a": [top(x) for x in nodes], "b": nodes}, schema=pa.schema([("a", pa.int64()), ("b", pa.int64())]))


def components(links: DataFrame) -> DataFrame:
    """``node, label``: the least node of each connected part, for nodes with a link (columns a, b).

    Each partition first reduces its links to a forest. Then every node takes the least label around it and, by a
    jump, its label's label, until nothing changes; each round is written to the shared folder. Nodes of many links and
    labels of many nodes are salted.
    """
    links = stored(links.select("a", "b").mapInArrow(_forest, "a long, b long"), "links")
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    degrees = stored(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("node")).alias("label"), F.count("*").alias("n")), "labels")
    labels, salts = degrees.select("node", "label"), Salts(degrees.select(F.col("node").alias("b"), "n"), "b", GROUP)
    dealt = salts.dealt(both, "a")
    while True:
        near = salts.join(dealt, salts.copied(labels.select(F.col("node").alias("b"), "label"))).groupBy("a").agg(F.min("label").alias("least"))
        step = stored(labels.join(near.withColumnRenamed("a", "node"), "node").select("node", F.col("label").alias("was"), F.least("label", "least").alias("via")), "step")
        vias = Salts(step.groupBy("via").agg(F.count("*").alias("n")), "via", GROUP)
        jump = vias.join(vias.dealt(step, "node"), vias.copied(labels.select(F.col("node").alias("via"), F.col("label").alias("far"))), "left")
        new = stored(jump.select("node", F.least("via", F.coalesce("far", "via")).alias("label"), (F.least("via", F.coalesce("far", "via")) != F.col("was")).alias("moved")), "labels")
        labels = new.select("node", "label")
        if not new.where("moved").limit(1).count():
            return labels


def near_duplicates(df: DataFrame, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text", most_broadcast: int = 2_000_000, few_texts: int = 8) -> DataFrame:
    """``doc_id, exact_id, class_id`` for every row with an id: the least id with the same text, and the least id of its class.

    Classes are the connected parts under links of similarity ``least`` or more between different texts, found through
    bands; identical texts share a class whatever their length, so texts without words do. Null texts count as
    empty. Rows without an id come back with null classes. Ties go to the least id; repeated rows repeat.

    Texts of one band are not compared all with all. A first round compares each with the band's least id. Bands of few
    texts that are not all connected then are finished directly. Crowded ones mostly hold texts that share a passage
    and no more; for their texts an exact filter takes over: texts of the wished similarity share a
    shingle among the rarest fifth of each, at a place that leaves room for enough others, so texts are grouped by those, and groups are compared with 1, 8, 64, ...
    members, only across parts that are not connected yet, until all are connected or compared. So no link that would
    join two classes is lost, and a copy costs one comparison. A group of over ``GROUP`` members is dealt over several
    tasks in every join by its key.
    """
    whole = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    sketches = stored(_sketches(whole, "doc_id", "text"), "sketches")
    texts = stored(sketches.where("doc_id is not null").groupBy("sha").agg(F.min("doc_id").alias("node"), F.first("bands").alias("bands"), F.count("*").alias("n")), "texts")
    keyed = texts.select("node", F.explode("bands").alias("key"))

    def grouped(rows: DataFrame, counts: DataFrame, name: str) -> DataFrame:
        """``rows`` (node, key) with what ``counts`` says of the key."""
        salts = Salts(counts, "key", GROUP)
        return stored(salts.join(salts.dealt(rows, "node"), salts.copied(counts)), name)

    crowded = stored(keyed.groupBy("key").agg(F.min("node").alias("center"), F.count("*").alias("n")).where("n > 1"), "crowded")
    members = grouped(keyed, crowded, "members")

    wanted = stored(members.select(F.col("node").alias("doc_id")).distinct(), "wanted")
    few = wanted.count() <= most_broadcast  # 16 MB of ids at most go to every executor
    own = whole.where("doc_id is not null").join(F.broadcast(wanted) if few else wanted, "doc_id", "left_semi")
    sets = stored(_shingle_sets(own, "doc_id", "text").dropDuplicates(["doc_id"]), "sets").withColumn("size", F.size("set"))
    close = lambda a, b: F.least(a, b) >= F.greatest(a, b) * least - 1e-6
    members = stored(members.join(sets.select(F.col("doc_id").alias("node"), "size"), "node").withColumn("place", F.lit(1)), "members")
    state = {"links": None, "labels": None}

    def link(pairs: DataFrame) -> None:
        """Verify pairs (a, b), each once, and bring the classes up to date."""
        left, right = sets.toDF("a", "set_a", "size_a"), sets.toDF("b", "set_b", "size_b")
        shared = F.size(F.array_intersect("set_a", "set_b"))
        pairs = stored(pairs.distinct(), "pairs")
        of_a, of_b = (Salts(pairs.groupBy(c).agg(F.count("*").alias("n")), c, GROUP) for c in "ab")
        both = of_a.join(of_a.dealt(pairs, "b"), of_a.copied(left))
        both = of_b.join(of_b.dealt(both, "a"), of_b.copied(right))
        found = stored(both.where(shared >= (F.col("size_a") + F.col("size_b") - shared) * least - 1e-6).select("a", "b"), "links")
        if state["links"] is None or found.limit(1).count():
            state["links"] = found if state["links"] is None else state["links"].unionByName(found)
            state["labels"] = components(state["links"])

    def apart(groups: DataFrame, more_than: int) -> DataFrame:
        """Members, with their present labels, of groups with over ``more_than`` members that are not all connected."""
        tagged = groups.where(F.col("n") > more_than).join(state["labels"], "node", "left").withColumn("label", F.coalesce("label", "node"))
        split = tagged.groupBy("key", "n").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x < y")
        parts = F.ceil(F.col("n") / GROUP).cast("int")
        dealt = tagged.withColumn("salt", F.pmod(F.xxhash64("node"), parts).cast("int"))
        copied = split.select("key", F.explode(F.sequence(F.lit(0), parts - 1)).alias("salt"))
        return dealt.join(copied, ["key", "salt"], "left_semi").select("key", "salt", "node", "n", "size", "place", "label")

    def across(tagged: DataFrame, centers: int) -> DataFrame:
        """Pairs of about ``centers`` members of each group with its members of other labels and a fitting size."""
        chosen = tagged.where(F.pmod(F.xxhash64("node", "key"), F.greatest(F.ceil(F.col("n") / centers), F.lit(1))) == 0)
        rest = F.least(F.col("c.size") - F.col("c.place"), F.col("m.size") - F.col("m.place")) + 1
        enough = rest * (1 + least) >= (F.col("c.size") + F.col("m.size")) * least - 1e-6  # if this is the first that both share, no more can be
        fits = (F.col("c.label") != F.col("m.label")) & close(F.col("c.size"), F.col("m.size")) & enough
        chosen = chosen.withColumn("salt", F.explode(F.sequence(F.lit(0), F.ceil(F.col("n") / GROUP).cast("int") - 1)))
        return chosen.alias("c").join(tagged.alias("m"), ["key", "salt"]).where(fits).select(F.least("c.node", "m.node").alias("a"), F.greatest("c.node", "m.node").alias("b"))

    link(members.where("node > center").select(F.col("center").alias("a"), F.col("node").alias("b")))
    link(across(apart(members.where(F.col("n") <= few_texts), 2), few_texts))
    dense = apart(members.where(F.col("n") > few_texts), few_texts).select(F.col("node").alias("doc_id")).distinct()
    each = stored(sets.join(dense, "doc_id", "left_semi").select(F.col("doc_id").alias("node"), "size", F.explode("set").alias("key")), "shingles")
    common = stored(each.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"), "common")
    alone = F.col("size") - F.count("*").over(W.partitionBy("node"))  # shingles that no other text has come first
    rare = F.row_number().over(W.partitionBy("node").orderBy("n", "key"))
    prefix = grouped(each, common, "ranked").withColumn("place", alone + rare).where(F.col("place") <= F.col("size") - F.ceil(F.col("size") * least - 1e-6) + 1)
    prefix = stored(prefix.select("key", "node", "size", "place"), "prefix")
    groups = grouped(prefix, stored(prefix.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"), "common"), "groups")
    done = centers = 1  # groups of up to ``done`` members are compared in full
    while (tagged := stored(apart(groups, done), "tagged")).limit(1).count():
        link(across(tagged, centers))
        done, centers = centers, centers * 8
    labels = state["labels"]
    named = texts.join(labels, "node", "left").select("sha", F.col("node").alias("exact_id"), F.coalesce("label", "node").alias("class_id"))
    copies = Salts(texts.select("sha", "n"), "sha", GROUP)
    one = copies.join(copies.dealt(sketches.where("doc_id is not null").select("doc_id", "sha"), "doc_id"), copies.copied(named)).select("doc_id", "exact_id", "class_id")
    return one.unionByName(sketches.where("doc_id is null").select("doc_id", F.lit(None).cast("long").alias("exact_id"), F.lit(None).cast("long").alias("class_id")))


def without_duplicates(df: DataFrame, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each class, that of the least id (of rows that repeat an id, all stay); rows without an id stay."""
    kept = near_duplicates(df, least, id_col, text_col).where("doc_id = class_id").select("doc_id").distinct()
    return df.join(kept.withColumnRenamed("doc_id", "_kept"), df[id_col].cast("long") == F.col("_kept"), "left_semi").unionByName(df.where(F.col(id_col).isNull()))
