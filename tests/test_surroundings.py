"""Sources, sinks, joins, generator and streaming."""

import datetime as dt

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentjoin.operators import als, joins, metrics, synth, tuning
from latentjoin.operators import interactions as ix
from latentjoin.operators.factors import SharedFactor
from latentjoin.sources import tables
from latentjoin.streaming import events as ev
from latentjoin.workloads import cust_part


@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv"])
def test_formats(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, "a", 2.5), (2, "b", None)], "k long, s string, v double")
    tables.save(df, str(tmp_path / f"t.{kind}"), kind)
    schema = df.schema if kind in ("json", "csv") else None
    assert sorted(tables.load(spark, str(tmp_path), "t", ["k", "v"], kind, schema).collect(), key=str) == sorted(df.select("k", "v").collect(), key=str)
    with pytest.raises(ValueError):
        tables.load(spark, str(tmp_path), "t", kind="xml")


def test_scan_reads_wished_columns_alone(spark, sf):
    plan = tables.load(spark, sf, "lineitem", ["l_orderkey"]).where("l_orderkey > 5")._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint>" in plan and "GreaterThan(l_orderkey,5)" in plan


def test_bucketed_tables_join_without_a_shuffle(spark, sf):
    inter = cust_part(spark, sf)
    tables.save_bucketed(inter, "bucketed_rows", "user", 4)
    tables.save_bucketed(inter.select("user").distinct().withColumn("f1", F.lit(1.0)), "bucketed_users", "user", 4)
    joined = spark.table("bucketed_rows").join(spark.table("bucketed_users").hint("merge"), "user")
    assert metrics.plan_exchanges(joined)["shuffle"] == 0 and joined.count() == inter.count()
    for t in ("bucketed_rows", "bucketed_users"):
        spark.sql(f"DROP TABLE {t}")


def test_index_is_contiguous_and_ordered(spark):
    df = spark.createDataFrame([("b",), ("a",), ("c",), ("a",), (None,)], "k string")
    assert [tuple(r) for r in ix.index_ids(df, "k").orderBy("idx").collect()] == [("a", 0), ("b", 1), ("c", 2)]


def test_asof_and_within_against_loops(spark):
    rng = np.random.default_rng(4)
    left = [(int(k), int(t)) for k, t in zip(rng.integers(0, 4, 60), rng.integers(0, 50, 60), strict=True)]
    right = [(int(k), int(t), float(v)) for k, t, v in zip(rng.integers(0, 4, 60), rng.integers(0, 50, 60), rng.integers(0, 9, 60), strict=True)]
    a, b = spark.createDataFrame(left, "k long, t long"), spark.createDataFrame(right, "k long, t long, v double")
    want = sorted(((k, t, max(((s, v) for j, s, v in right if j == k and s <= t), default=(0, None))[1]) for k, t in left), key=str)
    assert sorted((tuple(r) for r in joins.asof(a, b, "k", "t", "v").select("k", "t", "v").collect()), key=str) == want
    want = sorted((k, t, s) for k, t in left for j, s, _ in right if j == k and 0 <= t - s <= 7)
    assert sorted(tuple(r) for r in joins.within(a, b, "k", "t", 7).collect()) == want


def test_generator_keeps_distributions(spark, sf):
    base = cust_part(spark, sf).persist()
    made = synth.synthesize(base, 3000, 2, dedupe=False).persist()
    assert made.select("user").distinct().count() == 3000
    per = lambda t: t.count() / t.select("user").distinct().count()
    assert per(made) == pytest.approx(per(base), rel=0.05)
    stars = {r.rating: r["count"] for r in made.groupBy("rating").count().collect()}
    n = sum(stars.values())
    assert set(stars) == {1.0, 2.0, 3.0, 4.0, 5.0} and sum((v - n / 5) ** 2 / (n / 5) for v in stars.values()) < 25
    pmf = {r.item: r["count"] / base.count() for r in base.groupBy("item").count().collect()}
    got = {r.item: r["count"] for r in made.groupBy((F.floor(F.col("item") / 2)).alias("item")).count().collect()}
    chi = sum((got.get(k, 0) - n * p) ** 2 / (n * p) for k, p in pmf.items())
    assert chi < len(pmf) + 6 * (2 * len(pmf)) ** 0.5
    with pytest.raises(ValueError):
        synth.synthesize(base, 0)


def test_grid_search(spark, sf):
    best = tuning.grid_search(cust_part(spark, sf), [1, 2], [0.1], folds=2, iters=1)
    assert len(best) == 2 and best[0]["rmse"] <= best[1]["rmse"]


def event(k, hours, user=1, value=1.0):
    return (k, dt.datetime(2024, 1, 1) + dt.timedelta(hours=hours), user, "a", value, '{"k": 3}')


def test_stream_drops_repeats_and_late_rows(spark, tmp_path):
    src, out = str(tmp_path / "in"), str(tmp_path / "out")
    batches = [[event(1, 0), event(2, 1), event(1, 0)], [event(3, 100), event(2, 1)], [event(4, 2), event(5, 101)]]
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, ev.SCHEMA).coalesce(1).write.mode("append").parquet(src)
        ev.clean(ev.read_events(spark, src), "1 day").writeStream.option("checkpointLocation", out + "-state").trigger(availableNow=True).start(out, format="parquet").awaitTermination()
    assert sorted(r.event_id for r in spark.read.parquet(out).collect()) == [1, 2, 3, 5]  # event 4 came too late


def test_stream_fold_in_survives_a_restart(spark, tmp_path):
    src, out = str(tmp_path / "in"), str(tmp_path / "out")
    shared = SharedFactor(spark, als.initial(10, 2, "hash", 0))
    for k in range(2):
        spark.createDataFrame([event(10 * k + j, j, value=float(j + 1)) for j in range(4)], ev.SCHEMA).coalesce(1).write.mode("append").parquet(src)
        rows = ev.read_events(spark, src).select("user_id", F.get_json_object("props", "$.k").cast("int").alias("item"), "value")
        ev.fold_in(rows, shared, 2, 0.1).writeStream.outputMode("update").option("checkpointLocation", out + "-state").foreachBatch(ev.upsert(out)).trigger(availableNow=True).start().awaitTermination()
    got = ev.latest(spark, out).first()
    x = np.repeat(als.initial(10, 2, "hash", 0)[3:4], 8, 0)
    want = np.linalg.solve(x.T @ x + 0.1 * 8 * np.eye(2), x.T @ np.array([1.0, 2, 3, 4] * 2))
    assert got.n == 8 and np.allclose([got.f1, got.f2], want)


def test_windows_agree_on_tables_and_streams(spark, tmp_path):
    src = str(tmp_path / "in")
    spark.createDataFrame([event(k, 5 * k) for k in range(20)], ev.SCHEMA).write.parquet(src)
    q = ev.strength(ev.read_events(spark, src).withWatermark("ts", "1 hour"), "tumbling", "1 day").writeStream.outputMode("complete").format("memory").queryName("windows").start()
    q.processAllAvailable()
    q.stop()
    table = ev.strength(spark.read.schema(ev.SCHEMA).parquet(src), "tumbling", "1 day")
    assert sorted(spark.table("windows").collect()) == sorted(table.collect())


def test_data_source_is_driven_by_the_given_tables(spark, sf):
    from latentjoin import workloads

    rows = workloads.QUERIES["synth_source"](spark, sf).persist()
    known = [{r[0] for r in tables.load(spark, sf, t, [k]).collect()} for t, k in (("customer", "c_custkey"), ("part", "p_partkey"))]
    assert {r.user for r in rows.select("user").distinct().collect()} == known[0]
    items = {r.item for r in rows.select("item").distinct().collect()}
    assert items <= known[1] and len(items) > len(known[1]) / 2
    assert {r.rating for r in rows.select("rating").distinct().collect()} == {1.0, 2.0, 3.0, 4.0, 5.0}
    rows.unpersist()
