"""The cost model against the published sizes, and the planner's choices."""

import pytest

from latentjoin.operators import metrics
from latentjoin.plans import costs


def test_memory_of_ten_million_entities():
    assert costs.broadcast_bytes(10_000_000, 1000, 100) == 8_000_000_000
    assert costs.fits_broadcast(10_000_000, 1000, 100, 8 << 30)


@pytest.mark.parametrize(
    "name, rank, user_step, item_step, whole",
    [("D1", 10, 6789, 255, 488), ("D1", 100, 5772, 217, 416), ("D2", 10, 6304, 476, 883), ("D2", 100, 5359, 406, 751), ("D3", 10, 58885, 255, 504), ("D3", 100, 50052, 217, 429)],
)
def test_crossover_is_several_hundred_machines(name, rank, user_step, item_step, whole):
    n, users, items = costs.PUBLISHED[name]
    assert round(costs.crossover_machines(n, items, rank)) == pytest.approx(user_step, abs=1)
    assert round(costs.crossover_machines(n, users, rank)) == pytest.approx(item_step, abs=1)
    assert round(costs.crossover_iteration(n, users, items, rank)) == pytest.approx(whole, abs=1)


def test_planner():
    n, users, items = costs.PUBLISHED["D3"]
    chosen, table = costs.choose_strategy(n, users, items, 10, costs.ClusterSpec())
    assert chosen.strategy == "broadcast" and {c.strategy for c in table} >= {"broadcast", "repartition", "gram_push", "routed", "sliced", "combine"}
    huge = costs.choose_strategy(250_000_000_000, 10_000_000, 1_000_000_000, 100, costs.ClusterSpec(machines=1000, tasks=16000))[0]
    assert huge.strategy != "broadcast"
    with pytest.raises(costs.CapacityError):
        costs.choose_strategy(10**9, 10**7, 10**9, 100, costs.ClusterSpec(), force="broadcast")
    with pytest.raises(ValueError):
        costs.choose_strategy(1, 1, 1, 1, costs.ClusterSpec(), force="x")


def test_key_bytes_make_repartition_dearer():
    assert costs.traffic_repartition(1000, 10, 5, key_bytes=4)[3] > costs.traffic_repartition(1000, 10, 5)[3]


def test_scaleout_and_overhead(spark):
    runs = spark.createDataFrame([(5, 19.0), (25, 6.0)], "machines int, seconds double")
    last = metrics.scaleout(runs).orderBy("machines").collect()[-1]
    assert last.speedup == pytest.approx(3.17, abs=0.01) and last.efficiency == pytest.approx(0.63, abs=0.01)
    start, slope = metrics.overhead_fit({10: 41.0, 50: 65.0, 100: 140.0})
    assert 35 < start < 45 and slope > 0
    assert metrics.overhead_share({10: 40.0, 20: 41.0, 50: 40.0, 100: 41.0}) > 0.9 > metrics.overhead_share({10: 10.0, 50: 100.0, 100: 380.0})


def test_time_to_a_whole_factorisation():
    history = [{"iteration": k, "side": s, "seconds": 2.0, "objective": o} for k, o in enumerate((100.0, 50.0, 49.9, 49.8), 1) for s in ("user", "item")]
    done = metrics.total_time(history, 0.01)
    assert (done["iterations"], done["seconds"], done["converged"]) == (3, 12.0, True)
    assert metrics.total_time(history, 1e-6)["converged"] is False


def test_loop_planner():
    from latentjoin.operators import als

    n, users, items = costs.PUBLISHED["D3"]
    size = {"user": users, "item": items}
    # pushing a system an item and task moves less than a copy of all users a machine, as long as tasks are few
    assert als._planned(n, size, 10, "explicit_weighted", costs.ClusterSpec(tasks=416)) == {"user": "gram_push", "item": "gram_push"}
    assert als._planned(n, size, 10, "explicit_weighted", costs.ClusterSpec(tasks=4000)) == {"user": "broadcast", "item": "broadcast"}
    assert als._planned(n, size, 10, "implicit", costs.ClusterSpec()) == {"user": "broadcast", "item": "broadcast"}
    huge = als._planned(10**12, {"user": 10**10, "item": 10**9}, 100, "explicit_weighted", costs.ClusterSpec(machines=1000, tasks=16_000))
    assert set(huge.values()) <= {"routed", "combine", "repartition"}


@pytest.mark.parametrize("name", ["cost_choice", "cost_crossover", "cost_flops", "cost_memory_published", "cost_traffic_published"])
def test_costs_follow_the_given_tables(spark, sf, name):
    from latentjoin import workloads

    got = workloads.QUERIES[name](spark, sf)
    assert {"orders.parquet", "lineitem.parquet", "events.parquet"} <= {f.rsplit("/", 1)[-1] for f in got.inputFiles()}
    assert {(r.dataset, r["rank"]) for r in got.collect()} == {(k, rank) for k in ("cust_part", "cust_supp", "user_key") for rank in (10, 20, 50, 100)}
