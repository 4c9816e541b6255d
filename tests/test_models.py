"""Kernels, strategies and the loop against independent algebra, invariants and edge cases."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentjoin.functions import solve
from latentjoin.operators import als, baselines, factors, halfstep, layout, metrics
from latentjoin.operators import interactions as ix
from latentjoin.operators import predict as pr
from latentjoin.operators.factors import SharedFactor, columns, hash_factors
from latentjoin.workloads import cust_part, items, part_ids


def ragged(rng, rows, cols):
    sizes = rng.integers(0, 9, rows)
    offsets = np.concatenate([[0], np.cumsum(sizes)])
    return offsets, rng.integers(0, cols, offsets[-1]), rng.normal(size=offsets[-1])


@pytest.mark.parametrize("budget", [64, 1 << 22])
def test_systems_against_stacked_least_squares(budget):
    rng = np.random.default_rng(1)
    offsets, cols, vals = ragged(rng, 40, 12)
    f = rng.normal(size=(12, 4))
    seen = 0
    for rows, n, g, b in solve.systems(offsets, cols, vals, np.vstack([f, np.zeros((1, 4))]), budget=budget):
        x = solve.solve_systems(n, g, b, 0.3, "explicit_weighted")
        for r, k, u in zip(rows, n, x, strict=True):
            seen += 1
            s = slice(offsets[r], offsets[r + 1])
            assert k == s.stop - s.start
            if k:
                a = np.vstack([f[cols[s]], np.sqrt(0.3 * k) * np.eye(4)])
                assert np.allclose(u, np.linalg.lstsq(a, np.concatenate([vals[s], np.zeros(4)]), rcond=None)[0])
    assert seen == 40


def test_implicit_against_dense():
    rng = np.random.default_rng(2)
    f, a = rng.normal(size=(7, 3)), rng.integers(0, 4, 7).astype(float)
    some = np.flatnonzero(a)
    (_, n, g, b), = solve.systems(np.array([0, len(some)]), some, a[some], np.vstack([f, np.zeros((1, 3))]), alpha=2.0)
    u = solve.solve_systems(n, g, b, 0.1, "implicit", f.T @ f)[0]
    c = 1 + 2.0 * a
    assert np.allclose(u, np.linalg.solve(f.T @ (f * c[:, None]) + 0.1 * np.eye(3), f.T @ (c * (a > 0))))


def test_inner_solvers():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(5, 9, 4))
    g, b = x.transpose(0, 2, 1) @ x + np.eye(4), rng.normal(size=(5, 4))
    assert np.allclose(solve.solve_approximate(g, b, 4), solve.solve_spd(g, b))
    u = solve.solve_nonnegative(g, b)
    slope = np.einsum("nij,nj->ni", g, u) - b
    assert (u >= 0).all() and (slope > -1e-6).all() and np.abs(u * slope).max() < 1e-6
    assert np.isfinite(solve.solve_spd(np.zeros((2, 3, 3)), np.ones((2, 3)))).all()


def test_fit_equals_one_machine(spark, sf):
    inter = cust_part(spark, sf).persist()
    table = inter.orderBy("user", "item").toPandas()
    users, r = np.unique(table["user"], return_inverse=True)
    things, c = np.unique(table["item"], return_inverse=True)
    u, m = baselines.fit_als_local(r, c, table["rating"].to_numpy(), 5, 2, 0.1)
    for how in ({}, {"n_parts": 1}, {"n_parts": 7}, {"chunk": 8}, *({"strategy": s, "chunk": c} for s in halfstep.SUPPORTS for c in (8, 65_536)), {"layout_cache": False}):
        model = als.fit_als(inter, 5, 2, 0.1, **how)
        got = model.user_factors.toPandas().sort_values("id")
        assert (got["id"] == users).all()
        assert np.allclose(got[columns(5)], u, atol=1e-8), how
        got = model.item_factors.toPandas().sort_values("id")
        assert np.allclose(got[columns(5)], m, atol=1e-8), how


def test_objective_never_rises_and_stops_early(spark, sf):
    model = als.fit_als(cust_part(spark, sf), 6, 3, 0.1, collect_stats=True)
    trace = [h["objective"] for h in model.history]
    assert all(b <= a * (1 + 1e-9) for a, b in zip(trace, trace[1:]))
    assert model.history[-1]["rmse"] < model.history[0]["rmse"]
    early = als.fit_als(cust_part(spark, sf), 2, 10, 0.1, tol=0.5)
    assert len(early.history) < 20
    report = metrics.step_report(model.step_stats()).first()
    assert report.iterations_per_hour > 0


def test_planted_factors_are_recovered(spark, sf):
    pairs = cust_part(spark, sf).select("user", "item")
    u, m = hash_factors(pairs.select(F.col("user").alias("id")).distinct(), 2), hash_factors(part_ids(spark, sf), 2)
    planted = pr.predict(u, m, pairs, 2).withColumnRenamed("score", "rating").withColumn("rating", F.col("rating") + F.when(F.pmod("item", F.lit(2)) == 0, 1.0).otherwise(-0.5)).persist()
    model = als.fit_als(planted, 4, 15, 1e-4, init="random")
    fit = metrics.rmse(metrics.errors(model.user_factors, model.item_factors, planted, 4)).first()
    assert fit.rmse < 0.05
    built = metrics.rmse(metrics.errors(*baselines.fit_builtin(planted, 4, 15, 1e-4), planted, 4)).first()
    assert fit.rmse < built.rmse + 0.05
    sgd = metrics.rmse(metrics.errors(*baselines.fit_sgd(planted, 4, 10), planted, 4)).first()
    assert sgd.rmse < 0.6


def test_transposed_input_swaps_factors(spark, sf):
    inter = cust_part(spark, sf)
    a = halfstep.sql(inter, items(spark, sf, 2), "user", 2, 0.1).toPandas().sort_values("id")
    flipped = inter.select(F.col("item").alias("user"), F.col("user").alias("item"), "rating")
    b = halfstep.sql(flipped, items(spark, sf, 2), "item", 2, 0.1).toPandas().sort_values("id")
    assert np.allclose(a, b)


def test_rows_are_independent_over_three_partitions(spark, sf):
    inter = cust_part(spark, sf)
    packed, fixed = als.pack_and_share(inter, items(spark, sf, 3), "user", 3, 201)
    whole = {r[0]: r[1:] for r in halfstep.broadcast_arrow(packed, fixed, 3, 0.1).collect()}
    parts = packed.repartition(3, "row").withColumn("p", F.spark_partition_id()).persist()
    union = {}
    for p in range(3):
        union |= {r[0]: r[1:] for r in halfstep.broadcast_arrow(parts.where(F.col("p") == p).drop("p"), fixed, 3, 0.1).collect()}
    assert union.keys() == whole.keys() and all(np.allclose(union[k], whole[k]) for k in whole)


def test_plan_shapes(spark, sf):
    inter = cust_part(spark, sf)
    rows = inter.repartition(4, "user").persist()
    rows.count()
    f = items(spark, sf, 2)
    held = metrics.plan_exchanges(halfstep.sql(rows, f, "user", 2, 0.1))
    assert held["broadcast_join"] == 1 and held["merge_join"] == 0
    packed, fixed = als.pack_and_share(inter, f, "user", 2, 201)
    packed = packed.persist()
    packed.count()
    step = halfstep.broadcast_arrow(packed, fixed, 2, 0.1)
    plan = step._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan.split("InMemoryTableScan")[0] and "Exchange" not in plan.split("InMemoryTableScan")[0]
    assert metrics.plan_exchanges(halfstep.repartition_join(inter, f, "user", 2, 0.1))["shuffle"] >= 2
    cached = inter.persist()
    cached.count()
    twice = cached.repartition(4, "user").persist()  # a cached table made from a cached table
    twice.count()
    again = metrics.plan_exchanges(halfstep.sql(twice, f, "user", 2, 0.1))
    assert again["broadcast"] == again["broadcast_join"] == 1 and again["shuffle"] == again["merge_join"] == 0
    moved = metrics.moved_bytes(halfstep.combine(cached, f, "user", 2, 0.1))
    still = metrics.moved_bytes(halfstep.sql(twice, f, "user", 2, 0.1))
    assert moved["rows"] == still["rows"] == 150 and moved["shuffle_bytes"] > 0 == still["shuffle_bytes"] < still["broadcast_bytes"]
    joined = halfstep.sql(rows, f, "user", 2, 0.1)
    joined.collect()
    final = joined._jdf.queryExecution().executedPlan().toString().split("InMemoryTableScan")[0]
    assert final.count("Exchange hashpartitioning(user") == 0
    for held in (twice, packed, rows, cached):
        held.unpersist()


def test_materialised_repartition_join(spark, sf, tmp_path):
    inter, f = cust_part(spark, sf), items(spark, sf, 2)
    a = halfstep.repartition_join(inter, f, "user", 2, 0.1, materialize=str(tmp_path / "joined")).toPandas().sort_values("id")
    assert np.allclose(a, halfstep.sql(inter, f, "user", 2, 0.1).toPandas().sort_values("id"))


@pytest.mark.parametrize("n", [7, 8, 9])
def test_chunk_boundary(spark, n):
    inter = spark.createDataFrame([(0, k, float(k % 3 + 1)) for k in range(n)] + [(1, 2, 2.0)], "user long, item long, rating double")
    packed = layout.pack(inter, "user", "item", chunk=8).collect()
    assert sum(r.n for r in packed) == n + 1 and (max(r.chunk for r in packed) > 0) == (n > 8)
    f = hash_factors(spark.range(n), 2)
    p, fixed = als.pack_and_share(inter, f, "user", 2, n, chunk=8)
    a = halfstep.broadcast_arrow(p, fixed, 2, 0.1, heavy=True).toPandas().sort_values("id")
    assert np.allclose(a, halfstep.sql(inter, f, "user", 2, 0.1).toPandas().sort_values("id"))


def test_edges(spark):
    kind = "user string, item string, rating double"
    one = als.fit_als(spark.createDataFrame([("u", "m", 3.0)], kind), 2, 2, 0.0)
    assert one.user_factors.first().id == "u"
    for bad in ([("u", "m", float("nan"))], [("u", None, 1.0)], [("u", "m", float("inf"))]):
        with pytest.raises(Exception, match="interactions must not"):
            als.fit_als(spark.createDataFrame(bad, kind), 1, 1)
    with pytest.raises(ValueError):
        als.fit_als(spark.createDataFrame([], kind), 2, 1)
    with pytest.raises(ValueError, match="the driver takes"):
        als.fit_als(spark.createDataFrame([("u", "m", 3.0)], kind), 2, 1, strategy="broadcast", max_factor_bytes=8)
    with pytest.raises(ValueError, match="over"):
        factors.small(hash_factors(spark.range(100), 2), 2, limit=1000)
    for wrong in ({"rank": 0}, {"reg": -1.0}, {"mode": "x"}, {"strategy": "x"}, {"rank": 40, "strategy": "sql"}, {"mode": "ranking", "strategy": "routed"}):
        with pytest.raises(ValueError):
            als.fit_als(spark.createDataFrame([("u", "m", 3.0)], kind), **wrong)
    zero = spark.createDataFrame([("u", "m", 0.0), ("u", "k", 2.0)], kind)
    assert ix.checked(zero).count() == 1 and ix.checked(zero, keep_zero=True).count() == 2
    bad = ix.validate(spark.createDataFrame([("u", "m", 0.0), ("u", "m", float("nan")), (None, "k", 9.0)], kind), 1, 5).first()
    assert (bad.n_rows, bad.n_nulls, bad.n_not_finite, bad.n_repeats) == (3, 1, 1, 1)


@pytest.mark.parametrize("mode", als.LOOP_MODES)
def test_every_mode_fits(spark, sf, mode):
    model = als.fit_als(cust_part(spark, sf), 3, 1, 0.1, mode=mode, init="mean_first" if mode == "explicit" else "hash")
    assert model.user_factors.count() == 150 and model.params["mode"] == mode


@pytest.mark.parametrize("mode", solve.MODES)
def test_every_strategy_agrees_or_says_no(spark, sf, mode):
    """Half-steps of both sides on rows of several chunks; what ran is what was asked for."""
    inter = cust_part(spark, sf).persist()
    want = None
    for strategy, modes in halfstep.SUPPORTS.items():
        if mode not in modes:
            with pytest.raises(halfstep.StrategyError, match="no mode"):
                als.fit_als(inter, 3, 1, 0.1, mode=mode, strategy=strategy)
            continue
        model = als.fit_als(inter, 3, 1, 0.1, mode=mode, strategy=strategy, chunk=8, alpha=2.0)
        assert {h["strategy"] for h in model.history} == {strategy}
        got = [t.toPandas().sort_values("id")[columns(3)] for t in (model.user_factors, model.item_factors)]
        want = want or got
        assert all(np.allclose(a, b, atol=1e-8) for a, b in zip(got, want, strict=True)), strategy
    inter.unpersist()


def test_nothing_stays_cached_after_a_fit(spark, sf):
    cached = lambda: spark.sparkContext._jsc.getPersistentRDDs().size()
    inter, before = cust_part(spark, sf), cached()
    for strategy in ("broadcast", "gram_push", "routed", "sliced"):
        als.fit_als(inter, 2, 1, 0.1, strategy=strategy, collect_stats=True)
    baselines.fit_sgd_blocks(inter, 2, 1, 2)
    assert cached() == before


def test_objective_is_the_same_by_layouts_and_by_joins(spark, sf):
    traces = [[h["objective"] for h in als.fit_als(cust_part(spark, sf), 3, 2, 0.1, strategy=s, collect_stats=True).history] for s in ("broadcast", "combine")]
    assert np.allclose(*traces)


def test_factors_written_by_tasks(spark, sf, monkeypatch):
    """Slices that tasks write and map, against the dense copy; a fit that sends no factor through the driver."""
    f = hash_factors(spark.range(37), 3)
    shared = factors.SlicedFactor(f.repartition(5), 3, 40, slice_bytes=8 * 3 * 7)
    held = factors.dense(f, 3, 40)
    some = np.array([[0, 6, 7], [36, 39, 40]])
    assert np.allclose(shared.handle()()[some], np.vstack([held, np.zeros((1, 3))])[some]) and np.allclose(shared.gram, held.T @ held)
    assert np.allclose(shared.table().toPandas().sort_values("id")[columns(3)], held)
    shared.close()
    want = als.fit_als(cust_part(spark, sf), 3, 2, 0.1, strategy="broadcast").user_factors.toPandas().sort_values("id")
    monkeypatch.setattr(als, "settle", lambda t, rank, n, limit: factors.SlicedFactor(t, rank, n, 1 << 10))
    got = als.fit_als(cust_part(spark, sf), 3, 2, 0.1, strategy="broadcast", collect_stats=True).user_factors.toPandas().sort_values("id")
    assert np.allclose(got, want)


def test_ranking_loss_never_rises(spark, sf):
    from latentjoin.operators import ranking

    inter = cust_part(spark, sf)
    trace = [h["objective"] for h in als.fit_als(inter, 3, 3, 1.0, mode="ranking").history]
    assert all(b <= a * (1 + 1e-9) for a, b in zip(trace, trace[1:]))
    few = inter.where("user <= 5").persist()
    users, items, history = ranking.fit(few, 2, 1, 0.5)
    u, m = ({r.id: np.array([r.f1, r.f2]) for r in t.collect()} for t in (users, items))
    seen = {(r.user, r.item): r.rating for r in few.collect()}
    brute = sum(((u[a] @ m[i] - u[a] @ m[j]) - (r - seen.get((a, j), 0.0))) ** 2 for (a, i), r in seen.items() for j in m)
    assert brute + 0.5 * sum((x @ x) for x in (*u.values(), *m.values())) == pytest.approx(history[-1]["objective"])


def test_steps_together_equal_steps_one_by_one():
    rng = np.random.default_rng(3)
    for n_u, n_m in ((40, 60), (1, 300), (500, 500)):
        rows, cols, vals = rng.integers(0, n_u, 3000), rng.integers(0, n_m, 3000), rng.normal(size=3000)
        u, m = rng.normal(size=(n_u, 3)), rng.normal(size=(n_m, 3))
        a, b = u.copy(), m.copy()
        baselines._descend(u, m, rows, cols, vals, 0.02, 0.05, np.arange(3000))
        baselines._descend_together(a, b, rows, cols, vals, 0.02, 0.05, np.zeros(n_u, np.int64), np.zeros(n_m, np.int64))
        assert np.allclose(a, u, atol=1e-12) and np.allclose(b, m, atol=1e-12)


def test_sequential_descent_streams_pairs_in_any_number(spark):
    inter = spark.range(5_000_001).select((F.col("id") % 70_001).alias("user"), F.floor(F.col("id") / 70_001).alias("item"), F.lit(1.0).alias("rating"))
    u, m = baselines.fit_sgd(inter, 1, 1)
    assert (u.count(), m.count()) == (70_001, 72)
    with pytest.raises(ValueError):
        baselines.fit_sgd(inter, 1, 1, factor_bytes=1000)


def test_sequential_descent_does_not_depend_on_partitions(spark, sf):
    inter = cust_part(spark, sf).select("user", "item", "rating")
    a, b = (baselines.fit_sgd(inter.repartition(n), 2, 2)[1].orderBy("id").collect() for n in (1, 5))
    assert a == b


def test_model_save_load_recommend_and_sql(spark, sf, tmp_path):
    from latentjoin import sqlapi

    inter = cust_part(spark, sf)
    als.fit_als(inter, 3, 1).save(str(tmp_path / "model"))
    model = als.LatentModel.load(spark, str(tmp_path / "model"))
    recs = pr.recommend(model, 4, inter).collect()
    seen = {(r.user, r.item) for r in inter.collect()}
    assert len(recs) == 150 and all(len(r.recs) == 4 and (r.user, x.item) not in seen for r in recs for x in r.recs)
    sqlapi.register(spark, model, "m")
    best = sqlapi.recommend_for(spark, recs[0].user, 3, "m").collect()
    assert len(best) == 3 and best[0].score >= best[-1].score
    one = spark.sql("SELECT predict_arrow(u.factors, i.factors) AS a, latent_dot(u.factors, i.factors) AS b FROM m_users u JOIN m_items i ON u.id = i.id LIMIT 5").collect()
    assert all(abs(r.a - r.b) < 1e-9 for r in one)
    packed = layout.pack(inter, "user", "item")
    packed.createOrReplaceTempView("packed")
    assert spark.sql("SELECT p.* FROM packed, LATERAL postings(cols, vals) p").count() == inter.count()
    f = hash_factors(part_ids(spark, sf), 2).withColumnRenamed("id", "item").withColumn("factors", F.array("f1", "f2"))
    rows = inter.join(f, "item").groupBy("user")
    g = {r.user: r.g for r in rows.agg(sqlapi.gram_agg(2)("factors", "rating").alias("g")).collect()}
    assert all(abs(g[r.user][1] - r.x) < 1e-9 for r in rows.agg(F.sum(F.col("f1") * F.col("f2")).alias("x")).collect())


def test_cold_start_policies(spark):
    u = spark.createDataFrame([(1, 2.0)], "id long, f1 double")
    m = spark.createDataFrame([(5, 3.0)], "id long, f1 double")
    pairs = spark.createDataFrame([(1, 5), (1, 6)], "user long, item long")
    assert [r.score for r in pr.predict(u, m, pairs, 1).collect()] == [6.0]
    assert sorted(str(r.score) for r in pr.predict(u, m, pairs, 1, "nan").collect()) == ["6.0", "None"]
    assert sorted(r.score for r in pr.predict(u, m, pairs, 1, "mean", 2.5).collect()) == [2.5, 6.0]


def test_mapped_factor(spark):
    f = np.arange(12.0).reshape(6, 2)
    shared = SharedFactor(spark, f, map_from=1)
    assert shared.path and np.allclose(shared.handle()()[:6], f) and not shared.handle()()[6].any()
    shared.close()


def test_ranking_steps_against_pairs(spark):
    """Each vector against least squares over all pairs of an observed and any other item."""
    from latentjoin.operators import ranking

    rng = np.random.default_rng(6)
    n_u, n_m, rank = 5, 7, 2
    seen = {(u, m): float(rng.integers(1, 6)) for u in range(n_u) for m in rng.permutation(n_m)[:3].tolist()} | {(0, m): 2.0 for m in range(n_m)}
    inter = spark.createDataFrame([(u, m, r) for (u, m), r in seen.items()], "user long, item long, rating double")
    m0 = hash_factors(spark.range(n_m), rank)
    q = {r[0]: np.array(r[1:]) for r in m0.collect()}
    users = ranking.users_step(inter, m0, rank, 0.5).persist()
    p = {r[0]: np.array(r[1:]) for r in users.collect()}
    r = lambda u, m: seen.get((u, m), 0.0)
    ridge = np.sqrt(0.5) * np.eye(rank)
    for u in range(n_u):
        pairs = [(i, j) for (v, i) in seen if v == u for j in range(n_m)]
        a = np.vstack([*[q[i] - q[j] for i, j in pairs], ridge])
        assert np.allclose(p[u], np.linalg.lstsq(a, [*[r(u, i) - r(u, j) for i, j in pairs], 0, 0], rcond=None)[0])
    for row in ranking.items_step(inter, users, m0, rank, 0.5).collect():
        m, a, b = row[0], [], []
        for (u, i) in seen:
            for j in range(n_m):
                if (i == m) != (j == m):
                    sign, other = (1, j) if i == m else (-1, i)
                    a.append(sign * p[u])
                    b.append(r(u, i) - r(u, j) + sign * q[other] @ p[u])
        assert np.allclose(row[1:], np.linalg.lstsq(np.vstack([*a, ridge]), [*b, 0, 0], rcond=None)[0])
    assert ranking.fit(inter, rank, 1)[0].count() == n_u
