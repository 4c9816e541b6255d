"""Language model, classifier, mixing, search, near duplicates and the pipeline against brute force."""

import itertools
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from latentjoin.llm import ann, minhash, mixing, pitman_yor, quality_classifier, queries

KIND = "doc_id long, text string, source string"


def prose(rng, n):
    return " ".join(rng.choice("the of and sun moon tide river stone light dark amber green".split()) + str(rng.randint(0, 9)) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(7)
    rows = [(k, prose(rng, rng.randint(0, 80)), f"s{k % 3}") for k in range(80)]
    base = prose(rng, 120).split()
    for k in range(80, 110):  # a group of near copies and exact ones
        words = list(base)
        if k % 3:
            words[rng.randrange(120)] = f"edit{k}"
        rows.append((k, " ".join(words), "s0"))
    rows += [(200, None, None), (201, "", "s1"), (202, "", "s2"), (None, "nobody owns this", "s1"), (5, rows[5][1], rows[5][2]), (203, "one two", "s1"), (204, "two one", "s1"), (205, "one  two", "s1")]
    return spark.createDataFrame(rows, KIND).withColumn("size", F.lit("clash")).withColumn("node", F.lit(1))


def near_brute(rows, least=0.8):
    text = {}
    for i, t in rows:
        if i is not None:
            text[i] = t or ""
    sets = {}
    for i, t in text.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    up = {i: i for i in text}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(sorted(text), 2):
        both = len(sets[a] & sets[b])
        if text[a] == text[b] or (both and both >= least * (len(sets[a]) + len(sets[b]) - both)):
            x, y = top(a), top(b)
            up[max(x, y)] = min(x, y)
    return {i: top(i) for i in text}


@pytest.mark.parametrize(("few", "group"), [(2, 3), (8, 512)])
def test_near_duplicates_equal_brute_force(docs, monkeypatch, few, group):
    """Also with groups that are dealt over many tasks."""
    monkeypatch.setattr(minhash, "GROUP", group)
    want = near_brute([(r.doc_id, r.text) for r in docs.collect()])
    got = minhash.near_duplicates(docs, few_texts=few).collect()
    assert len(got) == docs.count()
    assert {r.doc_id: r.class_id for r in got if r.doc_id is not None} == want
    assert all(r.class_id is None for r in got if r.doc_id is None)


def test_near_duplicates_with_unequal_repeats(spark):
    """A passage once in one text and 64 times in the other: nearly the same sets under very different weights."""
    rng, rows = random.Random(12), []
    for k in range(40):
        body, passage = ([f"w{rng.randrange(10**6)}" for _ in range(100)] for _ in range(2))
        rows += [(2 * k, " ".join(body + passage)), (2 * k + 1, " ".join(body + passage * 64))]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: r.class_id for r in got} == near_brute(rows) == {k: k - k % 2 for k in range(80)}


def test_near_duplicates_with_refrains_lose_no_link(spark):
    """60 pairs of a text and the same with a refrain after every few words: sets at 0.8 or more whatever the weights say."""
    rng, rows = random.Random(21), []
    for k in range(60):
        body, refrain = ([f"v{rng.randrange(10**6)}" for _ in range(n)] for n in (300, 12))
        rows += [(2 * k, " ".join(body)), (2 * k + 1, " ".join(body + refrain * rng.randint(2, 80)))]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: r.class_id for r in got} == near_brute(rows) and len({r.class_id for r in got}) == 60


def test_components_of_a_star_and_a_chain(spark, monkeypatch):
    monkeypatch.setattr(minhash, "GROUP", 4)
    links = [(0, k) for k in range(1, 60)] + [(100 + k, 101 + k) for k in range(40)]
    df = spark.createDataFrame(links, "a long, b long").repartition(9)
    assert {r.node: r.label for r in minhash.components(df).collect()} == {k: 0 for k in range(60)} | {100 + k: 100 for k in range(41)}


def test_without_duplicates_keeps_one_of_each(docs):
    want = near_brute([(r.doc_id, r.text) for r in docs.collect()])
    kept = minhash.without_duplicates(docs)
    ids = Counter(r.doc_id for r in kept.collect())
    assert set(ids) - {None} == {i for i, c in want.items() if i == c} and ids[None] == 1 and ids[5] == 2
    assert kept.columns == docs.columns
    assert minhash.near_duplicates(docs.where("false")).count() == 0


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(8)
    a = rng.integers(0, 2**63, 400).astype(np.uint64)
    b = np.concatenate([a[:300], rng.integers(0, 2**63, 100).astype(np.uint64)])
    marks = minhash.signatures(np.concatenate([a, b]), np.array([0, 400, 800]), components=2000)
    assert (marks[0] == marks[1]).mean() == pytest.approx(0.6, abs=0.05)  # 300 of 500
    twice = minhash.signatures(np.concatenate([a, a[:1].repeat(7), a]), np.array([0, 407, 807]), components=2000)
    assert (twice[0] == twice[1]).mean() > 0.97  # one weight of four among 400


def test_language_model_base_and_normalisation(spark, docs):
    docs = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(300, "long words " * 20_000)], "doc_id long, text string")).withColumn("score", F.lit("clash")).withColumn("held_out", F.lit(1))
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) == 2
    rows = docs.collect()
    tok = [re.findall(rb"[^\x20\x09-\x0D]+", (r.text or "").lower().encode()) + [b""] for r in rows]
    out = [r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 7 == 2 for r in rows]
    c = Counter(w for t, h in zip(tok, out, strict=True) if not h for w in t)
    n, v = sum(c.values()), len(c)
    for how in ({}, {"partitions": 3, "slices_at_once": 1}):
        got = sorted(pitman_yor.score_documents(docs, held, **how).collect(), key=str)
        want = sorted([(r.doc_id, h, len(t), sum(w in c for w in t), n, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t)) for r, h, t in zip(rows, out, tok, strict=True)], key=str)
        key = lambda x: (str(x[0]), x[2], round(x[5], 6))
        for a, b in zip(sorted(map(tuple, got), key=key), sorted(want, key=key), strict=True):
            assert a[:5] == b[:5] and a[5] == pytest.approx(b[5]) and a[6] < 0
    again = pitman_yor.score_documents(docs, held, partitions=3).orderBy("doc_id", "score").collect()
    assert again == pitman_yor.score_documents(docs, held, partitions=3).orderBy("doc_id", "score").collect()
    assert pitman_yor.score_documents(docs.where("false"), held).count() == 0


def test_language_model_probabilities_sum_to_one(spark):
    """With words that all fall into the end's own context class, a text of one word scores p(word) * p(end)."""
    import xxhash

    contexts = 1024
    home = xxhash.xxh3_64_intdigest(b"") % contexts
    *words, never = [w for w in (f"w{k}" for k in range(20_000)) if xxhash.xxh3_64_intdigest(w.encode()) % contexts == home][:6]
    rng = random.Random(3)
    train = [(k, " ".join(rng.choices(words, [9, 5, 3, 1, 1], k=rng.randint(0, 9)))) for k in range(60)]
    assert {w for _, t in train for w in t.split()} == set(words)
    probes = [(1000 + k, w) for k, w in enumerate([*words, never, ""])]
    df = spark.createDataFrame(train + probes, "doc_id long, text string")
    for n in (1, 4):
        rows = {r.doc_id: r for r in pitman_yor.score_documents(df, F.col("doc_id") >= 1000, partitions=n, contexts=contexts).collect()}
        end = 10 ** rows[1006].score
        single = [10 ** rows[1000 + k].score / end for k in range(6)]
        assert sum(single) + end == pytest.approx(1, abs=1e-9)
        assert single[0] > single[4] > single[5] and rows[1005].n_known == 1


def test_scores_equal_a_plain_computation(spark, docs, monkeypatch):
    """The whole model, words and restaurants in plain dictionaries, from the same seatings."""
    import xxhash

    def first_letter(text):
        return [*re.findall(rb"[^\x20\x09-\x0D]+", (text or "").lower().encode()), b""]

    rows = list({r.doc_id: r for r in docs.select("doc_id", "text").collect() if r.doc_id is not None}.values())
    held = {r.doc_id for r in rows if r.doc_id % 5 == 2}
    pairs, of = Counter(), lambda w: xxhash.xxh3_64_intdigest(w) % pitman_yor.CONTEXTS
    for r in rows:
        t = first_letter(r.text)
        if r.doc_id not in held:
            pairs.update(zip(t, [of(w) for w in [b"", *t[:-1]]], strict=True))
    words = sorted({w for w, _ in pairs})
    number = {w: k for k, w in enumerate(words)}
    order = sorted(pairs, key=lambda p: (number[p[0]], p[1]))
    flat = np.array([number[w] * pitman_yor.CONTEXTS + c for w, c in order])
    count = np.array([pairs[p] for p in order])
    key = np.array([xxhash.xxh3_64_intdigest(w) for w in words], np.uint64)
    tables = np.ceil(np.sqrt(count)).astype(np.int64)
    customers = np.bincount(flat // pitman_yor.CONTEXTS, tables, len(words)).astype(np.int64)
    root, kept = np.ceil(np.sqrt(customers)).astype(np.int64), []
    totals = pitman_yor._sums(flat, tables, customers, root)
    for sweep in range(2 + pitman_yor.SAMPLES):
        tables, customers, root = pitman_yor.sweep(flat, count, customers, root, key, totals, len(words), (11, sweep))
        totals = pitman_yor._sums(flat, tables, customers, root)
        kept = [*kept, (tables, customers, root)][-pitman_yor.SAMPLES :]

    def probability(w, c):
        out, (d, a), (e, b) = 0.0, pitman_yor.LEAF, pitman_yor.ROOT
        n_c = sum(n for (_, x), n in pairs.items() if x == c)
        for t, s, r in kept:
            held_here = {p: int(x) for p, x in zip(order, t, strict=True)}
            parent = (b + e * r.sum()) / (len(words) + 1)
            if w in number:
                parent += s[number[w]] - e * r[number[w]]
            parent /= b + s.sum()
            own = pairs[(w, c)] - d * held_here.get((w, c), 0)
            t_c = sum(x for (_, y), x in held_here.items() if y == c)
            out += (own + (a + d * t_c) * parent) / (a + n_c)
        return out / len(kept)

    got = {r.doc_id: r.score for r in pitman_yor.score_documents(docs.where("doc_id is not null").dropDuplicates(["doc_id"]), F.pmod("doc_id", F.lit(5)) == 2).collect()}
    for r in [r for r in rows if r.doc_id in held][:4] + rows[:2]:
        t = first_letter(r.text)
        want = sum(math.log10(probability(w, of(c))) for w, c in zip(t, [b"", *t[:-1]], strict=True))
        assert got[r.doc_id] == pytest.approx(want, rel=1e-9)


def test_gibbs_seating_keeps_its_counts():
    rng = np.random.default_rng(9)
    customers = rng.integers(1, 40, 200)
    seats = pitman_yor.Seats(customers.copy(), rng)
    every = np.arange(200)
    for _ in range(20):
        seats.leave(every)
        seats.enter(every, np.full(200, 0.5), 0.7)
        assert (np.bincount(seats.dish, seats.size, 200) == customers).all() and (seats.size > 0).all() and (np.diff(seats.dish) >= 0).all()
    assert (seats.tables() <= customers).all() and (seats.tables() >= 1).all()
    for target in (customers + 30, customers, np.maximum(customers - 25, 1)):
        seats.follow(target, np.full(200, 0.5), 0.7, rounds=3)
        assert (np.bincount(seats.dish, seats.size, 200) == target).all() and (seats.customers == target).all()


def test_tables_are_drawn_from_their_distribution(monkeypatch):
    """Against moves of single customers, and the contour integral against the recursion."""
    for d in (0.7, 0.8):
        for c in (400, 1000):
            t = np.arange(1, c, max(1, c // 40)).astype(float)
            logs = pitman_yor._log_coefficient(np.full(len(t), float(c)), t, d) - pitman_yor._log_gamma(t + 1) - t * math.log(d) + math.lgamma(c + 1)
            assert logs == pytest.approx(pitman_yor._stirling_rows(d)[c][t.astype(int) - 1], abs=1e-6)
    rng = np.random.default_rng(4)
    for c, rate in ((900, 20.0), (900, 0.01), (700, 2000.0)):
        means = []
        for light in (1000, 100):
            monkeypatch.setattr(pitman_yor, "LIGHT", light)
            many = pitman_yor.draw_tables(np.full(3000, c), np.full(3000, rate), 0.7, rng.random(3000))
            means.append((many.mean(), many.std()))
        assert means[0] == pytest.approx(means[1], rel=0.1, abs=0.05)
    monkeypatch.setattr(pitman_yor, "LIGHT", 1000)
    seats, every = pitman_yor.Seats(np.full(2000, 30), rng), np.arange(2000)
    for _ in range(1500):  # 50 moves a customer
        seats.leave(every)
        seats.enter(every, np.full(2000, 3.0), 0.7)
    drawn = pitman_yor.draw_tables(np.full(2000, 30), np.full(2000, 3.0), 0.7, rng.random(2000))
    assert drawn.mean() == pytest.approx(seats.tables().mean(), rel=0.03) and drawn.std() == pytest.approx(seats.tables().std(), rel=0.1)


def test_one_sweep_seats_every_customer():
    """10,000 customers of a word with a hundredth of the parent leave the 100 tables that they began with at once."""
    pairs, begun = np.zeros(1, np.int64), np.zeros(pitman_yor.CONTEXTS + 2, np.int64)
    begun[[0, -2, -1]] = 100, 10_000, 1000
    found = [pitman_yor.sweep(pairs, np.array([10_000]), np.array([100]), np.array([10]), np.array([77], np.uint64), begun, 100, (k, 0))[0][0] for k in range(20)]
    assert max(found) < 60 and len(set(found)) > 2


def test_seating_does_not_depend_on_partitions():
    """One word with half of all tokens beside 200 rare ones: dealt over partitions they get just the tables that they get together."""
    rng, found = np.random.default_rng(6), []
    hashed = rng.integers(0, 2**63, 201).astype(np.uint64)
    pairs = np.arange(201 * 8) // 8 * pitman_yor.CONTEXTS + np.arange(201 * 8) % 8
    count = np.append(np.full(8, 2000), rng.integers(1, 20, 200 * 8))
    for n in (1, 16):
        parts = [np.flatnonzero(pairs // pitman_yor.CONTEXTS % n == k) for k in range(n)]
        home = [np.unique(pairs[at] // pitman_yor.CONTEXTS, return_inverse=True) for at in parts]
        own = [(code * pitman_yor.CONTEXTS + pairs[at] % pitman_yor.CONTEXTS, count[at], words) for at, (words, code) in zip(parts, home, strict=True)]
        tables = []
        for seed in range(10):
            state = []
            for p, c, m in own:
                begun = np.ceil(np.sqrt(c))
                customers = np.bincount(p // pitman_yor.CONTEXTS, begun, len(m)).astype(np.int64)
                state.append((begun, customers, np.ceil(np.sqrt(customers)).astype(np.int64)))
            for number in range(2):
                totals = sum(pitman_yor._sums(p, *s) for (p, _, _), s in zip(own, state, strict=True))
                state = [pitman_yor.sweep(p, c, s[1], s[2], hashed[m], totals, 201, (seed, number)) for (p, c, m), s in zip(own, state, strict=True)]
            tables.append([sum(s[0].sum() for s in state), state[0][1][0]])
        found.append(tables)
    assert found[0] == found[1]


def test_scores_do_not_depend_on_partitions(spark, docs):
    held = F.pmod("doc_id", F.lit(5)) == 2
    a, b = ([(r.doc_id, r.score) for r in pitman_yor.score_documents(docs, held, partitions=n).orderBy("doc_id", "n_tokens", "score").collect()] for n in (4, 16))
    assert a == b


def test_draws_by_key_have_their_distributions():
    key = np.arange(200_000).astype(np.uint64)
    u = pitman_yor.uniforms(key, 3, 1)
    assert abs(u.mean() - 0.5) < 3e-3 and abs(u.var() - 1 / 12) < 1e-3 and abs(np.corrcoef(u, pitman_yor.uniforms(key, 3, 2))[0, 1]) < 0.01
    for shape in (0.2, 1.0, 7.5, 4000.0):
        g = pitman_yor.gammas(np.full(len(key), shape), key, 5)
        assert g.mean() == pytest.approx(shape, rel=0.02) and g.var() == pytest.approx(shape, rel=0.04)
    assert pitman_yor.gammas(np.zeros(3), key[:3], 1).tolist() == [0, 0, 0]


def test_packed_occurrences_come_back():
    rng = np.random.default_rng(2)
    for top in (50, 70_000):
        counts = rng.integers(1, 9, 40)
        text = np.concatenate([np.sort(rng.integers(0, top, c)) for c in counts])
        context, times = rng.integers(0, top, len(text)), rng.integers(1, 255, len(text))
        words = [b"w%d" % k for k in range(40)]
        back = pitman_yor._unpack(pitman_yor._pack(words, counts, text, context, times))
        assert back[0] == words and all((a == b).all() for a, b in zip(back[1:], (counts, text, context, times), strict=True))


def test_classifier(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    rows = queries.op5_quality_classifier(spark, "/root/testdata/sf0.01").join(labels, "doc_id").where("held_out").collect()
    assert np.mean([r.predicted == r.quality for r in rows]) > 0.93
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in rows)
    x = np.random.default_rng(1).normal(size=(500, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0)).astype(float)
    forest = quality_classifier.fit(x, y)
    assert ((forest.score(x) > 0.5) == y).mean() > 0.95
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "a " * 50_000), (None, "x")], "doc_id long, text string")
    scored = quality_classifier.score_documents(odd, quality_classifier.train(docs, labels, ~quality_classifier.held_out())).collect()
    assert len(scored) == 4 and all(0 <= r.score <= 1 for r in scored)
    again = docs.unionByName(docs).withColumn("score", F.lit("clash")).withColumn("_y", F.lit(1))
    twice = quality_classifier.train(again, labels.unionByName(labels).withColumn("_text", F.lit(1)), ~quality_classifier.held_out(), trees=3)
    once = quality_classifier.train(docs, labels, ~quality_classifier.held_out(), trees=3)
    assert all((getattr(once, k) == getattr(twice, k)).all() for k in ("feature", "threshold", "leaf"))
    assert quality_classifier.score_documents(again, once).count() == 2 * docs.count() and quality_classifier.score_documents(docs.where("false"), once).count() == 0
    none = quality_classifier.train(docs, labels.where("false"), F.lit(True))
    assert {r.score for r in quality_classifier.score_documents(odd, none).collect()} == {0.5}


def test_trees_equal_a_plain_search():
    """The first tree's root and children against every possible cut, and flattened trees against walking them one row at a time."""
    rng = np.random.default_rng(3)
    x = rng.integers(0, 12, (300, 4)).astype(float)
    y = (x[:, 2] + rng.normal(size=300) > 6).astype(float)
    forest = quality_classifier.fit(x, y, trees=5, depth=2)
    p = (y.sum() + 0.5) / (len(y) + 1)
    g, h = p - y, np.full(len(y), p * (1 - p))

    def gain(rows, k, cut):
        left = rows & (x[:, k] <= cut)
        right = rows & ~left
        part = lambda m: g[m].sum() ** 2 / (h[m].sum() + 1)
        return part(left) + part(right) - part(rows) if min(h[left].sum(), h[right].sum()) >= 1 else 0

    everything = np.full(len(y), True)
    below = x[:, forest.feature[0, 0]] <= forest.threshold[0, 0]
    for node, rows in ((0, everything), (1, below), (2, ~below)):
        best = max(gain(rows, k, c) for k in range(4) for c in range(12))
        assert gain(rows, forest.feature[0, node], forest.threshold[0, node]) == pytest.approx(best)

    def walk(row):
        total = forest.start
        for f, t, v in zip(forest.feature, forest.threshold, forest.leaf, strict=True):
            node = 0
            while node < len(f):
                node = 2 * node + (1 if row[f[node]] <= t[node] else 2)
            total += v[node - len(f)]
        return 1 / (1 + math.exp(-total))

    assert forest.score(x) == pytest.approx([walk(r) for r in x])


def targets_brute(sizes):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    total, fixed = 1.5 * sum(sizes.values()), {}
    while True:
        free = [s for s in names if s not in fixed]
        left, w = total - sum(fixed.values()), sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] / w > 2 * sizes[s]]
        if not over:
            return fixed | {s: left * weight[s] / w for s in free}
        fixed |= {s: 2.0 * sizes[s] for s in over}


def tilt_brute(sizes, target):
    """Rates of one source by bisection over all its documents."""
    x = np.array(sizes, float)
    if target >= 2 * x.sum():
        return np.full(len(x), 2.0)
    low, high = -1e3, 1e3
    rate = lambda m: np.minimum(2, np.exp(np.minimum(m * x / x.mean(), 50)))
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if (rate(mid) * x).sum() < target else (low, mid)
    return rate(low)


def test_mixing(spark, docs):
    """Targets, tilted rates, whole copies and their sums against a dense solver; a null id and source, repeats and clashing columns come along."""
    plain = docs.withColumn("target", F.lit("clash")).withColumn("_row", F.lit(0)).unionByName(docs.limit(1).select("doc_id", "text", F.lit(None).cast("string").alias("source"), "size", "node"), allowMissingColumns=True)
    rows = mixing.mix(plain, mixing.word_count(F.col("text")), group_rows=64).collect()
    each = [(r.doc_id, r.source, len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))) for r in plain.collect()]
    assert Counter(each) == Counter({(r.doc_id, r.source, r.size): r.times for r in rows})
    sizes = Counter()
    for _, s, n in each:
        sizes[s] += n
    want, taken, smallest = targets_brute(dict(sizes)), Counter(), {}
    for s in sizes:
        own = [r for r in rows if r.source == s for _ in range(r.times) if r.size]
        for r, rate in zip(own, tilt_brute([r.size for r in own], want[s]), strict=True):
            assert r.target == pytest.approx(want[s]) and r.source_size == sizes[s]
            assert r.rate == pytest.approx(rate, rel=1e-4) and r.copies in (math.floor(rate + 1e-6), math.ceil(rate - 1e-6)) and r.taken == r.copies * r.size <= 2 * r.size
            taken[s] += r.taken
            smallest[s] = min(smallest.get(s, r.size), r.size)
    for s, t in want.items():
        assert abs(taken[s] - t) <= max(3, 0.02 * t, smallest[s])
    assert sorted(rows, key=str) == sorted(mixing.mix(plain.repartition(7), mixing.word_count(F.col("text")), group_rows=64).collect(), key=str)
    whole = Counter()
    for r in mixing.mix(plain, mixing.word_count(F.col("text"))).collect():
        whole[r.doc_id] += r.copies * r.times
    mixed = mixing.mixed_documents(plain)
    assert Counter(r.doc_id for r in mixed.collect()) == Counter({k: v for k, v in whole.items() if v}) and mixed.columns == plain.columns
    assert mixing.mix(plain.where("false"), mixing.word_count(F.col("text"))).count() == 0


def test_mixing_of_many_sources_and_equal_sizes(spark):
    """More sources than weights, one that holds a third of all rows, one with a single document, documents of one size."""
    rows = [(k, f"s{k % 40 if k % 3 else 0:02d}", 100 if k % 2 else 1 + k % 50) for k in range(6000)] + [(9000, "only", 77), (9001, "empty", 0)]
    got = mixing.mix(spark.createDataFrame(rows, "key long, origin string, words long"), F.col("words"), "key", "origin").collect()
    sizes, taken = Counter(), Counter()
    for _, s, n in rows:
        sizes[s] += n
    for r in got:
        taken[r.source] += r.taken
    for s, t in targets_brute(dict(sizes)).items():
        assert abs(taken[s] - t) <= (0.01 * t + 2 if s != "only" else 77)


def nearest_brute(vectors, k=5, every=50):
    good = {i: np.array(v, float) for i, v in vectors if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v) and any(v)}
    out = {}
    for q, a in good.items():
        if q % every == 0:
            cos = [(-round(float(a @ b / math.sqrt((a @ a) * (b @ b))), 12), i) for i, b in good.items() if i != q and len(b) == len(a)]
            out[q] = [i for _, i in sorted(cos)[:k]]
    return out


def test_search(spark):
    rng = np.random.default_rng(10)
    rows = [(k, [float(x) for x in v]) for k, v in enumerate(rng.normal(size=(700, 16)).astype(np.float32))]
    rows += [(1000 + k, rows[7][1]) for k in range(120)]  # a group of copies, some of them queries
    rows += [(2000, None), (2050, [0.0] * 16), (2100, [float("nan")] * 16), (2150, [None] * 16), (None, rows[0][1]), (2200, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit(1))
    want = nearest_brute([(i, [float(x) if x is not None else None for x in v] if v is not None else None) for i, v in rows])
    got: dict = {}
    for r in sorted(ann.nearest(df, cell_rows=50, query_rows=5).collect()):
        assert r.rank == len(got.setdefault(r.query_id, [])) + 1
        got[r.query_id].append(r.vec_id)
    want = {q: v for q, v in want.items() if v}
    assert got.keys() == want.keys()
    hits = sum(len(set(got[q]) & set(want[q])) for q in want)
    assert hits / sum(map(len, want.values())) >= 0.9
    assert got[1000] == want[1000] and ann.nearest(df.where("false")).count() == 0


def test_search_of_ids_with_several_vectors(spark):
    """A repeated row counts once; an id with two vectors is found and asked for by its better one; extreme scales do not overflow."""
    rows = [(0, [1.0, 0.0]), (0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1e300, 1e299]), (2, [0.0, 5e-200]), (3, [-1.0, 0.0]), (4, [1.0, 1.0]), (4, [-1.0, 1.0])]
    got = [(r["rank"], r.vec_id) for r in sorted(ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect())]
    assert got == [(1, 2), (2, 1), (3, 4)]


def test_cells_are_found_again():
    points = np.random.default_rng(2).normal(size=(4000, 8))
    tree = ann.Splits(points[:500], 5)
    cells = tree.cell_of(points)
    assert len(np.unique(cells)) == 32 and np.bincount(cells).max() < 400
    low, high = (np.stack([f(points[cells == c], 0) for c in range(32)]) for f in (np.min, np.max))
    assert (ann.box_distances(points, low, high)[np.arange(4000), cells] == 0).all()

def test_chi_square():
    assert ann.chi_square_cdf(np.array([0.0, 7.344, 15.507, 1e9])) == pytest.approx([0, 0.5, 0.95, 1], abs=1e-3)


def test_pipeline_equals_brute_force(spark, sf):
    """Each stage's own input and output: what goes, what stays and what is repeated."""
    from latentjoin.llm.shared import stored

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = [docs]
    for _, stage in corpus_pipeline.STAGES:
        seen.append(stored(stage(spark, seen[-1], sf), "test"))
    ids = [Counter(r.doc_id for r in d.select("doc_id").collect()) for d in seen]
    assert all(d.columns == docs.columns for d in seen[:5]) and ids[4] == ids[5]
    scored = {r.doc_id: r.predicted for r in queries.op5_quality_classifier(spark, sf).collect()}
    assert set(ids[1]) == {i for i, p in scored.items() if p}
    kept = {r.doc_id for r in queries.op2_quality_rules(spark, sf).collect() if r.kept}
    assert set(ids[2]) == set(ids[1]) & kept
    classes = near_brute([(r.doc_id, r.text) for r in seen[2].collect()])
    assert set(ids[3]) == {i for i, c in classes.items() if i == c}
    words = {r.doc_id: len(re.findall(r"[^\x20\x09-\x0D]+", r.text or "")) for r in seen[3].collect()}
    size, taken = Counter(), Counter()
    for r in seen[3].collect():
        size[r.source] += words[r.doc_id]
        taken[r.source] += words[r.doc_id] * ids[4][r.doc_id]
    for s, t in targets_brute(dict(size)).items():
        assert abs(taken[s] - t) <= max(words.values())
    assert max(ids[4].values()) <= 2
    assert sorted(map(tuple, corpus_pipeline.run(spark, sf).collect())) == sorted(map(tuple, seen[5].collect()))
