"""Headline queries and the published experiments at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query runs once for warm-up and then is timed writing to nothing. Beside the queries:

* ``half_steps``: seconds of a half-step by rank on both stand-ins, iterations an hour, and what part of the time does not depend on the rank;
* ``strategies``: all join strategies from the same cached triples and layouts at rank 10, with the bytes that their shuffles and broadcasts moved
  and those of the published byte counts;
* ``factorisation``: 15 iterations and the time until the objective stands;
* ``scaleout``: five iterations at rank 10 on generated interactions ($BENCH_SYNTH_TIMES times the base's users) by number of cores, each in its own session.
"""

from __future__ import annotations

import json
import os
import statistics
import subprocess
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
NAMES = [
    "interactions_cust_part", "half_u_sql_r2", "half_u_arrow_r2", "half_u_repartition_r2", "half_u_combine_r2", "half_u_sliced_r2", "half_u_routed_r2",
    "half_m_gram_push_r2", "half_u_arrow_r8", "half_u_sql_r8", "als_fit_broadcast_r2", "als_fit_gram_push_r2", "predict_r2", "holdout_rmse_r2", "item_neighbors", "synth_interactions",
    "matrix_stats", "stream_fold_in", "builtin_als_rmse", "als_uncached_rmse",
]


def session(cpus: int):
    from pyspark.sql import SparkSession

    os.environ.setdefault("OMP_NUM_THREADS", "1")  # tasks are the parallelism
    os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")])
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "12g")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed_queries(spark, folder: str) -> dict:
    from latentjoin import workloads

    out = {}
    for name in NAMES:
        run = lambda: workloads.QUERIES[name](spark, folder).write.format("noop").mode("overwrite").save()  # noqa: E731, B023
        run()  # warm-up
        began = time.perf_counter()
        run()
        out[name] = round(time.perf_counter() - began, 3)
        spark.catalog.clearCache()
    return out


def rank_sweeps(spark, folder: str) -> dict:
    from latentjoin.operators import als, metrics
    from latentjoin.operators import interactions as ix

    out = {}
    for view, item in (("cust_part", "l_partkey"), ("cust_supp", "l_suppkey")):
        inter, times = ix.from_orders(spark, folder, item).select("user", "item", "rating").persist(), {}
        inter.count()
        for rank in (10, 20, 50, 100):
            history = als.fit_als(inter, rank, 3, 0.1, strategy="broadcast").history[2:]  # the first iteration warms up
            mean = {s: statistics.mean(h["seconds"] for h in history if h["side"] == s) for s in ("user", "item")}
            times[rank] = sum(mean.values())
            out[f"{view}_r{rank}"] = {"u": round(mean["user"], 3), "m": round(mean["item"], 3), "iterations_per_hour": round(3600 / times[rank])}
        out[f"{view}_overhead_share"] = round(metrics.overhead_share(times), 2)
        inter.unpersist()
    return out


def strategies(spark, folder: str, rank: int = 10) -> dict:
    """Mean seconds of a user and an item half-step on one ready layout, and bytes beside the published counts for one machine."""
    from latentjoin.operators import als, halfstep, metrics
    from latentjoin.operators import interactions as ix
    from latentjoin.operators.factors import hash_factors, settle
    from latentjoin.plans import costs
    from latentjoin.sources.scratch import scratch

    inter = ix.from_orders(spark, folder).select("user", "item", "rating")
    numbers = {s: ix.index_ids(inter, s).persist() for s in ("user", "item")}
    size = {s: t.count() for s, t in numbers.items()}
    for s, t in numbers.items():
        inter = inter.join(t.select(F_col("id").alias(f"_{s}"), F_col("idx").alias(f"{s}_idx")), F_col(s) == F_col(f"_{s}")).drop(s, f"_{s}").withColumnRenamed(f"{s}_idx", s)
    triples = inter.select("user", "item", "rating").persist()
    nnz = triples.count()
    data = als._Data(triples, spark.sparkContext.defaultParallelism, 65_536, True)
    fixed, shared = {}, {}
    for s in ("user", "item"):
        data.packed(s).count()
        fixed[s] = hash_factors(spark.range(size[halfstep.other(s)]), rank).persist()
        fixed[s].count()
        shared[s] = settle(fixed[s], rank, size[halfstep.other(s)], 8 << 30)
    blocks = spark.sparkContext.defaultParallelism
    steps = {
        "broadcast": lambda s: halfstep.broadcast_arrow(data.packed(s), shared[s], rank, 0.1),
        "sql": lambda s: halfstep.sql(triples, fixed[s], s, rank, 0.1, n_fixed=size[halfstep.other(s)]),
        "sliced": lambda s: halfstep.sliced(triples, fixed[s], s, rank, 0.1, n_fixed=size[halfstep.other(s)]),
        "combine": lambda s: halfstep.combine(triples, fixed[s], s, rank, 0.1),
        "routed": lambda s: halfstep.routed(triples, fixed[s], s, rank, 0.1, blocks, heavy=data.heavy(s)),
        "repartition": lambda s: halfstep.repartition_join(triples, fixed[s], s, rank, 0.1, blocks=blocks, heavy=data.heavy(s)),
    }
    out = {}
    for name, step in steps.items():
        metrics.moved_bytes(step("user"))  # warm-up
        both = {s: metrics.moved_bytes(step(s)) for s in ("user", "item")}
        dense = sum(x.nbytes for x in shared.values()) if name == "broadcast" else 0  # one copy a machine
        out[name] = {"seconds": round(sum(b["seconds"] for b in both.values()) / 2, 3), "shuffle_mb": round(sum(b["shuffle_bytes"] for b in both.values()) / 2e6, 2), "broadcast_mb": round((sum(b["broadcast_bytes"] for b in both.values()) + dense) / 2e6, 2)}
    began = time.perf_counter()
    for s in ("user", "item"):  # the two published jobs, with what lies between them written out
        halfstep.repartition_join(triples, fixed[s], s, rank, 0.1, blocks=blocks, heavy=data.heavy(s), materialize=scratch(spark, "joined")).write.format("noop").mode("overwrite").save()
    out["repartition_written"] = {"seconds": round((time.perf_counter() - began) / 2, 3)}
    for repeat in range(2):
        began = time.perf_counter()
        rows, push = halfstep.gram_push(data.packed("user"), shared["user"], rank, 0.1)
        for part in (rows, halfstep.solve_partials(push, None, rank, 0.1, "explicit_weighted")):
            part.write.format("noop").mode("overwrite").save()
        out["gram_push"] = {"seconds": round((time.perf_counter() - began) / 2, 3)}
    ends = [size["item"], size["user"]]
    out["published_mb_a_half_step"] = {
        "broadcast_a_machine": round(sum(costs.traffic_broadcast(e, rank, 1) for e in ends) / 2e6, 2),
        "repartition_shuffled": round(sum(costs.traffic_repartition(nnz, e, rank)[0] + costs.traffic_repartition(nnz, e, rank)[2] for e in ends) / 2e6, 2),
    }
    data.release()
    for kept in (*numbers.values(), *fixed.values()):
        kept.unpersist()
    for kept in shared.values():
        kept.close()
    return out


def F_col(name: str):
    from pyspark.sql import functions as F

    return F.col(name)


def factorisation(spark, folder: str) -> dict:
    """15 iterations at rank 10, and the time until an iteration lowers the objective by less than a hundredth."""
    from latentjoin.operators import als, metrics
    from latentjoin.operators import interactions as ix

    began = time.perf_counter()
    model = als.fit_als(ix.from_orders(spark, folder).select("user", "item", "rating"), 10, 15, 0.1, strategy="broadcast", collect_stats=True)
    whole = time.perf_counter() - began
    done = metrics.total_time(model.history, 0.01)
    steps = sum(h["seconds"] for h in model.history)
    return {"seconds_with_preparation": round(whole, 2), "iterations_per_hour": round(3600 * 15 / steps), "iterations_to_converge": done["iterations"], "seconds_to_converge": round(done["seconds"], 2), "first_rmse": round(model.history[0]["rmse"], 4), "last_rmse": round(model.history[-1]["rmse"], 4)}


def generated_run(folder: str, cpus: int, times: int, where: str) -> None:
    """Child: five iterations at rank 10 on the generated table, mean seconds of an iteration."""
    from latentjoin.operators import als

    spark = session(cpus)
    history = als.fit_als(spark.read.parquet(where), 10, 5, 0.1, strategy="broadcast").history
    seconds = [sum(h["seconds"] for h in history if h["iteration"] == k) for k in range(1, 6)]
    print("RUN " + json.dumps({"machines": cpus, "seconds": statistics.mean(seconds), "u": statistics.mean(h["seconds"] for h in history if h["side"] == "user"), "m": statistics.mean(h["seconds"] for h in history if h["side"] == "item")}))


def scaleout(spark, folder: str, times: int, cores: list[int]) -> dict:
    from latentjoin.operators import interactions as ix
    from latentjoin.operators import metrics, synth
    from latentjoin.sources.scratch import scratch

    base = ix.from_orders(spark, folder).select("user", "item", "rating").persist()
    where, users = scratch(spark, "generated"), times * base.select("user").distinct().count()
    began = time.perf_counter()
    synth.synthesize(base, users).write.parquet(where)
    out = {"users": users, "generate_seconds": round(time.perf_counter() - began, 2), "interactions": spark.read.parquet(where).count()}
    base.unpersist()
    runs = []
    for n in cores:
        said = subprocess.run([sys.executable, __file__, "--generated", folder, str(n), str(times), where], capture_output=True, text=True, timeout=1200).stdout
        runs.append(json.loads(next(x for x in said.splitlines() if x.startswith("RUN "))[4:]))
    rows = metrics.scaleout(spark.createDataFrame([(r["machines"], r["seconds"]) for r in runs], "machines int, seconds double")).collect()
    out["cores"] = {r.machines: {"iteration_seconds": round(r.seconds, 3), "u": round(x["u"], 3), "m": round(x["m"], 3), "speedup": round(r.speedup, 2), "efficiency": round(r.efficiency, 2), "interactions_a_second": round(2 * out["interactions"] / r.seconds)} for r, x in zip(sorted(rows), sorted(runs, key=lambda x: x["machines"]), strict=True)}
    return out


def main() -> None:
    cpus, folder = int(os.environ.get("BENCH_CPUS", "8")), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    times = int(os.environ.get("BENCH_SYNTH_TIMES", "2"))
    spark = session(cpus)
    queries = timed_queries(spark, folder)
    report = {"metric": "total_query_seconds", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "half_steps": rank_sweeps(spark, folder), "strategies": strategies(spark, folder), "factorisation": factorisation(spark, folder)}
    report["scaleout"] = scaleout(spark, folder, times, [n for n in (1, 2, 4, 8, 16) if n <= cpus])
    print(json.dumps(report | {"sf": os.path.basename(folder.rstrip("/"))}))


if __name__ == "__main__":
    if sys.argv[1:2] == ["--generated"]:
        generated_run(sys.argv[2], int(sys.argv[3]), int(sys.argv[4]), sys.argv[5])
    else:
        main()
