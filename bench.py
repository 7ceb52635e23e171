"""Times the methods at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Every graph's edges and ranked edges are staged first (timed as prep_*), and a small graph is run through all methods, so that none of
them pays for the start. Then each method counts the triangles of every node into a sink that keeps nothing; the pivot methods run twice in
turn and the lesser time counts. The naive method is left out where its closed-form wedge count passes MAX_FULL.

Experiments on one small graph: time against rho, 4 to 31, means of five runs with 95 % intervals; run times of the tasks of each method's
main step over 200 reducers; sampling against the exact total. BENCH_FULL=1 sweeps a second graph.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (HERE, os.environ.get("PYTHONPATH", "")) if x)
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
MAX_FULL = 200_000_000
MANY = 50_000_000  # ranked wedges: such graphs run once
# Student's t for 95 % and n - 1 degrees of freedom
T95 = {2: 12.706, 3: 4.303, 4: 3.182, 5: 2.776}
WORKLOADS = ("trade", "copurchase", "nationhub", "eventhub", "chain", "partsupp", "coship", "hubs")
RHO = 6


def run(df) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def interval(runs: list[float]) -> list[float]:
    """Mean and half-width of its 95 % interval."""
    half = T95.get(len(runs), 1.96) * statistics.stdev(runs) / len(runs) ** 0.5 if len(runs) > 1 else 0.0
    return [round(statistics.mean(runs), 3), round(half, 3)]


def task_times(spark, df) -> dict[str, float]:
    """Quantiles of the run times of the tasks of a job's largest stage, in seconds."""
    group = f"task-times-{time.monotonic_ns()}"
    spark.sparkContext.setJobGroup(group, "")
    run(df)
    jvm, best = spark.sparkContext._jsc.sc().statusStore(), []
    for job in spark.sparkContext.statusTracker().getJobIdsForGroup(group):
        for stage in spark.sparkContext.statusTracker().getJobInfo(job).stageIds:
            try:
                tasks = jvm.taskList(stage, 0, 100_000)
            except Exception:  # a stage that was skipped has no tasks
                continue
            times = [tasks.apply(i).duration().get() / 1000 for i in range(tasks.size()) if tasks.apply(i).duration().isDefined()]
            best = max(best, times, key=sum)
    if not best:
        return {}
    q = lambda p: sorted(best)[min(len(best) - 1, int(p * len(best)))]
    return {"p50": q(0.5), "p99": q(0.99), "max": max(best), "max_over_median": round(max(best) / max(1e-3, q(0.5)), 2)}


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", str(2 * CPUS)).config("spark.sql.adaptive.enabled", "true").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from triadic.operators import baselines, clustering, measures, parts, pivot
    from triadic.sources import workloads

    methods = {
        "ranked": lambda g: pivot.local_triangles(g, "hash"),
        "intersect": lambda g: pivot.local_triangles(g, "intersect"),
        "part": lambda g: parts.local_part_triples(g, RHO),
        "full": lambda g: pivot.local_full_pivot(g, None),
    }
    warm = workloads.graph(spark, SF, "lollipop").staged()
    for f in methods.values():
        run(f(warm))
    times: dict[str, float] = {}
    speedup: dict[str, dict[str, float]] = {}
    graphs = {}
    for w in WORKLOADS:
        began = time.perf_counter()
        g = graphs[w] = workloads.graph(spark, SF, w).staged()
        times[f"prep_{w}"] = time.perf_counter() - began
        few = measures.wedge_count(g, "full").first()["wedges"] <= MAX_FULL
        turns = (("ranked", "intersect", "part"), ("part", "intersect", "ranked"))
        for turn in turns if measures.wedge_count(g, "ranked").first()["wedges"] <= MANY else turns[:1]:
            for m in turn:
                times[f"{m}_{w}"] = min(times.get(f"{m}_{w}", float("inf")), run(methods[m](g)))
        if few:
            times[f"full_{w}"] = run(methods["full"](g))
            speedup[w] = {m: round(times[f"full_{w}"] / times[f"{m}_{w}"], 2) for m in ("ranked", "intersect", "part")}
        if w == "trade":
            times["clustering_trade"] = run(clustering.clustering(g))
    extra: dict = {"speedup_over_full": speedup}

    # time against rho: a fall while subgraphs shrink to what a task handles, then a slow rise with the shuffle
    for w in ("eventhub", "nationhub") if os.environ.get("BENCH_FULL") else ("eventhub",):
        extra[f"rho_sweep_{w}"] = {rho: interval([run(parts.local_part_triples(graphs[w], rho)) for _ in range(5)]) for rho in (3, 4, 8, 13, 20, 31)}

    # sampling: a total only, with an error, against exact counts of every node
    g = graphs["copurchase"]
    exact = pivot.count_triangles(g).first()[0]
    extra["sampling_copurchase"] = {}
    for p in (0.1, 0.3, 0.5):
        began = time.perf_counter()
        got = baselines.estimate_total_sampled(g, p).first()["estimate"]
        extra["sampling_copurchase"][p] = {"seconds": round(time.perf_counter() - began, 3), "rel_error": round(abs(got - exact) / exact, 4)}
    extra["sampling_copurchase"]["full_seconds"] = round(times.get("full_copurchase", 0.0), 3)

    # task times over 200 reducers
    before = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.enabled", "spark.sql.shuffle.partitions", "spark.sql.autoBroadcastJoinThreshold")}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.shuffle.partitions", "200")
    g = graphs["hubs"]
    steps = {"full": pivot.full_wedges(g.edges), "ranked": pivot.wedges(g.ranked), "part": parts.local_part_triples(g, 12)}
    extra["task_times_hubs"] = {m: task_times(spark, df) for m, df in steps.items()}
    for k, v in before.items():
        spark.conf.set(k, v)
    total = sum(times.values())
    print(json.dumps({"metric": "total_seconds", "value": round(total, 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in times.items()}, "sf": os.path.basename(SF.rstrip("/")), **extra}))
    spark.stop()


if __name__ == "__main__":
    main()
