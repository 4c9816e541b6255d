"""The best items by leaves, against all pairs."""

import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentjoin import workloads
from latentjoin.operators import als
from latentjoin.operators import predict as pr
from latentjoin.operators.factors import columns


@pytest.mark.parametrize("rank, leaf", [(1, 3), (2, 16), (5, 8)])
def test_leaves_find_what_all_pairs_hold(rank, leaf):
    rng = np.random.default_rng(rank)
    u, m = rng.normal(size=(60, rank)).round(1), rng.normal(size=(300, rank)).round(1)  # many equal scores
    row, seen = (np.repeat(np.arange(60), 20), rng.integers(0, 300, 1200))
    scores = sum((u[:, k, None] * m[:, k] for k in range(rank)), np.zeros((60, 300)))
    scores[row, seen] = -np.inf
    want = [(r, int(k)) for r in range(60) for k in np.lexsort((np.arange(300), -pr._round(np.maximum(scores[r], -1e9), 6)))[:7]]
    r, item, score = pr.ItemTree(m, leaf=leaf).best(u, 7, row, seen)
    assert list(zip(r.tolist(), item.tolist(), strict=True)) == want and (score == scores[r, item]).all()
    everything = (np.repeat(np.arange(60), 298), np.tile(np.arange(298), 60))
    assert [len(x) for x in pr.ItemTree(m, leaf=leaf).best(u, 7, *everything)] == [120] * 3  # two are left to each


def test_recommendations_of_strange_users(spark):
    names = columns(2)
    u = spark.createDataFrame([("a", 1.0, 0.0), ("b", 0.0, 0.0), ("c", -1.0, 2.0)], f"id string, {names[0]} double, {names[1]} double")
    m = spark.createDataFrame([("y", 1.0, 1.0), ("x", 1.0, 1.0), ("z", -3.0, 0.5)], u.schema)
    seen = spark.createDataFrame([("a", "x"), ("a", "unknown"), ("c", "x"), ("c", "y"), ("c", "z"), ("d", "x")], "user string, item string")
    got = {r.user: [x.item for x in r.recs] for r in pr.recommend(als.LatentModel(u, m, 2), 2, seen).collect()}
    assert got == {"a": ["y", "z"], "b": ["x", "y"], "c": []}
    assert [r.recs for r in pr.recommend(als.LatentModel(u, m.limit(0), 2), 2, seen).collect()] == [[]] * 3
    assert pr.score_summary(u, m.limit(0), 2).count() == 0


def test_a_block_of_users_and_many_items_take_little_memory():
    rng = np.random.default_rng(0)
    u, m = rng.normal(size=(4096, 2)), rng.normal(size=(60_000, 2))
    tree, none = pr.ItemTree(m), np.zeros(0, np.int64)
    tracemalloc.start()
    for own in (u[k : k + pr.USERS] for k in range(0, 4096, pr.USERS)):  # all pairs at once: 2 GB
        tree.best(own, 5, none, none)
    assert tracemalloc.get_traced_memory()[1] < 200 << 20
    tracemalloc.stop()


@pytest.mark.parametrize("name", ["topn_r2", "recommend_arrow_r2", "precision_at_n_r2", "score_all_r2"])
def test_no_query_makes_all_pairs(spark, sf, name):
    plan = workloads.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "MapInArrow" in plan


def test_rows_and_summary_against_all_scores(spark, sf):
    model, inter = workloads.fitted_and_kept(spark, sf)
    scores = pr.score_all(model.user_factors, model.item_factors, 2).persist()
    want = pr.top_n(pr.unseen(scores, inter), 9).select("user", "item", F.round("score", 9), "rank")
    assert sorted(pr.best_unseen(model, 9, inter).select("user", "item", F.round("score", 9), "rank").collect()) == sorted(want.collect())
    want = scores.groupBy("user").agg(F.count("*"), F.round(F.avg("score"), 9), F.max("score"))
    assert sorted(pr.score_summary(model.user_factors, model.item_factors, 2).select("user", "n", F.round("mean", 9), "best").collect()) == sorted(want.collect())
    scores.unpersist()
