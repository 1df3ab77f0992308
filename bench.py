"""Timings of the headline queries and the published experiments: one JSON line.

``BENCH_SF_DIR`` is the folder of tables, ``BENCH_CPUS`` the number of local threads, ``BENCH_RUNS`` how often each
query runs at most after a first run that does not count (the mean counts); a query stops repeating after
``BENCH_CASE_SECONDS``. Latencies are of ``BENCH_LATENCY_DIR``, whose small batches stand for a low rate.
"""

from __future__ import annotations

import json
import os
import statistics
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from braidstream.operators import baselines, execute, measures
from braidstream.plans import tree
from braidstream.plans.model import Resources, Stats
from braidstream.plans.probe_order import greedy_orders
from braidstream.plans.statistics import measure
from braidstream.plans.tree_search import fuse_chain
from braidstream.sources import workloads as w
from braidstream.sources.tables import consume
from braidstream.streaming.incremental import replay_in_batches

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "10"))
CASE_SECONDS = float(os.environ.get("BENCH_CASE_SECONDS", "5"))


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="bench-"))
    return spark


def seconds(run) -> float:
    began = time.perf_counter()
    run()
    return time.perf_counter() - began


def repeated(run, most: int = 0) -> tuple[float, int]:
    """Mean seconds of several runs, and how many there were."""
    times = []
    while len(times) < (most or RUNS) and (not times or sum(times) < CASE_SECONDS):
        times.append(seconds(run))
    return statistics.mean(times), len(times)


def over_tasks(q, trees: dict, tasks: tuple[int, ...]) -> dict:
    """Input rows a second of plans whose stores lie over so many tasks, and the copies of probes that were sent."""
    n, out = input_rows(q), {}
    consume(execute.tree_join(q, next(iter(trees.values())), None, Resources(1), execute.Options(local="placed", tasks=1)))
    for name, node in trees.items():
        for k in tasks:
            meter = measures.Meter()
            options = execute.Options(local="placed", tasks=k, meter=meter)
            with measures.whole_plans(q.relations[0].df.sparkSession):
                spent, runs = repeated(lambda: consume(execute.tree_join(q, node, None, Resources(k), options)), 1)
            out[f"{name}_{k}"] = {"rows_per_sec": round(n / spent), "copies": meter.copies() // runs}
    return out


def latency(q, trees: dict, batches: int) -> dict:
    """Milliseconds from a row's entry to its results in the sink, on the wall clock, for small batches that wait for each other."""
    out = {}
    for name, node in trees.items():
        reports = []
        replay_in_batches(q, node, 2)  # compiles
        replay_in_batches(q, node, batches, reports=reports)
        waits = sorted(x for r in reports[1:] for x in [(r.sink_us - r.ingest_us) / 1000] * r.results)  # the first batch compiles
        if waits:
            at = lambda share: round(waits[min(len(waits) - 1, int(share * len(waits)))])
            out[name] = {"mean": round(statistics.mean(waits)), "p025": at(0.025), "p25": at(0.25), "p50": at(0.5), "p75": at(0.75), "p975": at(0.975), "results": len(waits)}
    return out


def local_times(spark, q, tenths: int = 5) -> dict:
    """Seconds of comparing each part of the probes with what is stored by then, the store over 1 and 4 tasks, each pair tested."""
    probes, held = (execute.store(q, n).persist() for n in q.names)
    ends = probes.agg(F.min("_key.at"), F.max("_key.at")).first()
    width, out = (ends[1] - ends[0]) // tenths + 1, {}
    for k in (1, 4):
        out[k] = []
        for i in range(tenths):
            at, until = ends[0] + i * width, ends[0] + (i + 1) * width
            some, prefix = probes.filter(f"_key.at >= {at} AND _key.at < {until}"), held.filter(f"_key.at < {until}")
            options = execute.Options(local="nested", tasks=k)
            out[k].append(round(repeated(lambda: consume(execute.hop(q, some, (q.names[0],), prefix, tree.Leaf(q.names[1]), options)), 3)[0], 3))
    for df in (probes, held):
        df.unpersist()
    return out


def input_rows(q) -> int:
    return sum((r.df.filter(r.where) if r.where else r.df).count() for r in q.relations)


def main() -> None:
    spark = session()
    q2, q3, q5 = w.q2(spark, SF_DIR), w.q3(spark, SF_DIR), w.q5(spark, SF_DIR)
    mlm, mm, theta = w.chain(spark, SF_DIR, [1, 10, 1]), w.chain(spark, SF_DIR, [1, 1]), w.theta3(spark, SF_DIR)
    funnel = w.funnel(spark, SF_DIR)
    stats2 = measure(q2, approximate=True)
    best2 = fuse_chain(q2.chain_order(), 1.5 * sum(stats2.size.values()), stats2, Resources(4))[0]
    cases = {
        "q3_flat": (q3, lambda: execute.probe_join(q3)),
        "q3_native": (q3, lambda: baselines.native_join(q3)),
        "q3_hypercube": (q3, lambda: baselines.hypercube_join(q3, {"c": 1, "o": 2, "l": 4})),
        "q3_cascade": (q3, lambda: baselines.cascade(q3)),
        "q2_flat": (q2, lambda: execute.probe_join(q2, stats2)),
        "q2_left_deep": (q2, lambda: baselines.cascade(q2, ["p", "ps", "s", "n", "r"], stats2)),
        "q2_optimized": (q2, lambda: execute.tree_join(q2, best2, stats2)),
        "q5_flat": (q5, lambda: execute.probe_join(q5)),
        "mlm_shape_i": (mlm, lambda: execute.tree_join(mlm, tree.shape_tree(mlm.names, "I"))),
        "mlm_shape_iii": (mlm, lambda: execute.tree_join(mlm, tree.shape_tree(mlm.names, "III"))),
        "mlm_shape_v": (mlm, lambda: execute.tree_join(mlm, tree.shape_tree(mlm.names, "V"))),
        "mm_left_deep": (mm, lambda: execute.tree_join(mm, tree.left_deep(mm.names))),
        "theta3_windowed": (theta, lambda: execute.probe_join(theta)),
        "funnel_incremental_4_batches": (funnel, lambda: replay_in_batches(funnel, tree.parse_tree("((v k) p)"), 4, 3600)),
    }
    consume(execute.probe_join(w.q3(spark, SF_DIR, filtered=True)))  # compile and warm up
    times, rates, runs = {}, {}, {}
    for name, (q, build) in cases.items():
        n = input_rows(q)
        consume(build())  # plans are compiled and tables are in memory
        spent, runs[name] = repeated(lambda: consume(build()))
        times[name], rates[name] = round(spent, 3), round(n / spent)
    week = w.event_types(spark, SF_DIR, {"v": "view", "k": "click"}, {}, [p for p in theta.predicates if p.pair == frozenset("vk")])
    week = week.with_frames({r.name: r.df.filter("ts < TIMESTAMP_NTZ '2024-01-08 00:00:00'") for r in week.relations})
    apart = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.coalescePartitions.enabled": "false"}  # every task of a store by itself
    before = {k: spark.conf.get(k) for k in apart}
    for k, v in apart.items():
        spark.conf.set(k, v)
    nested = {k: repeated(lambda: consume(execute.probe_join(week, options=execute.Options(local="nested", tasks=k))), 3)[0] for k in (1, 2, 4, 8)}
    sweep = over_tasks(q2, {"flat": tree.flat_tree(q2.names), "left_deep": tree.left_deep(q2.names), "optimized": best2}, (1, 2, 4, 8))
    shapes = over_tasks(mlm, {s: tree.shape_tree(mlm.names, s) for s in tree.SHAPES}, (1, 4))
    prefix = local_times(spark, week)
    for k, v in before.items():
        spark.conf.set(k, v)
    small = os.environ.get("BENCH_LATENCY_DIR", "/root/testdata/sf0.001")
    q2_small = w.q2(spark, small)
    waits = latency(q2_small, {"flat": tree.flat_tree(q2.names), "left_deep": tree.left_deep(q2.names), "optimized": best2}, 6)
    names = [f"r{i}" for i in range(7)]
    seven = Stats({n: 1e6 for n in names}, {frozenset(p): 1e-6 for p in zip(names, names[1:])})
    optimizer = seconds(lambda: greedy_orders(tree.flat_tree(names), seven, Resources(4)))
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "headline queries", "value": total, "unit": "sec", "queries": times, "input_rows_per_sec": rates, "probe_order_n7_sec": round(optimizer, 5), "nested_speed_up": {k: round(nested[1] / t, 2) for k, t in nested.items()}, "q2_over_tasks": sweep, "mlm_over_tasks": shapes, "local_join_sec_by_prefix": prefix, "latency_ms": waits, "runs": runs, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
