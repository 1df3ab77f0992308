"""Costs as they occur: probe copies, stored rows, balance, local work, latency, exactly-once audits."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import replace

from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from braidstream.functions.arrival import micros
from braidstream.functions.scalar import copies
from braidstream.operators import execute
from braidstream.operators.execute import Options, chosen_orders, frames_of, merged
from braidstream.plans.cost import expected_counts, tasks_of
from braidstream.plans.model import JoinQuery, Resources, Stats, flat
from braidstream.plans.statistics import planned
from braidstream.plans.tree import Fused, Leaf, flat_tree
from braidstream.sources.tables import observed


def hop_counts(q: JoinQuery, node: Fused, stats: Stats, resources: Resources, orders=None, options: Options = Options(), frames=None) -> DataFrame:
    """Partial results before every hop of every chain of an operator."""
    frames = frames or frames_of(q, node, stats, resources, options)
    parts = []
    for start, order in chosen_orders(node, stats, resources, orders).items():
        met, rows = start.leaves, frames[start]
        for i, target in enumerate(order[1:], 1):
            parts.append(rows.agg(F.count("*").alias("partials")).select(F.lit(str(node)).alias("operator"), F.lit(str(start)).alias("anchor"), F.lit(i).alias("hop"), F.lit(str(target)).alias("target"), "partials"))
            if i < len(order) - 1:
                rows = execute.hop(q, rows, met, frames[target], target, options)
                met = (*met, *target.leaves)
    return merged(parts)


def store_sizes(q: JoinQuery, tree: Fused, frames: dict) -> DataFrame:
    """Rows of every store of a tree: inputs and inner results."""
    parts = [execute.store(q, n).agg(F.count("*").alias("stored")).select(F.lit(n).alias("store"), "stored") for n in q.names]
    parts += [f.agg(F.count("*").alias("stored")).select(F.lit(str(n)).alias("store"), "stored") for n, f in frames.items()]
    return merged(parts)


def all_frames(q: JoinQuery, tree: Fused, stats: Stats, resources: Resources, options: Options = Options()) -> dict:
    """The kept results of all inner operators, bottom up, each computed once."""
    out: dict = {}
    for node in tree.inner():
        frames = {c: out[c] if isinstance(c, Fused) else execute.store(q, c.name) for c in node.children}
        chains = execute.chains(q, node, frames, chosen_orders(node, stats, resources, None), options)
        out[node] = execute.materialize(merged(list(chains.values())), options.keep)
    return out


def plan_costs(q: JoinQuery, tree: Fused, stats: Stats, capacity: float | None = None, parallelism: int = 1, options: Options = Options()) -> DataFrame:
    """Measured totals of a plan: probe tuples (partials times tasks of the target), stored tuples, store messages."""
    resources = Resources(parallelism, capacity)
    kept = all_frames(q, tree, stats, resources, options)
    sizes = store_sizes(q, tree, kept)
    tasks = sizes.select(F.col("store").alias("target"), "stored", (copies(F.col("stored"), capacity) if capacity else F.lit(parallelism).cast("long")).alias("n_tasks"))
    hops = []
    for node in (*tree.inner(), tree):
        frames = {c: kept[c] if isinstance(c, Fused) else execute.store(q, c.name) for c in node.children}
        hops.append(hop_counts(q, node, stats, resources, None, options, frames))
    probes = merged(hops).join(F.broadcast(tasks), "target").agg(F.sum(F.col("partials") * F.col("n_tasks")).cast("long").alias("probe_tuples"))
    stored = sizes.agg(F.sum("stored").cast("long").alias("stored_tuples"), F.sum("stored").cast("long").alias("store_messages"))
    return probes.crossJoin(stored)


def probes_and_stores(q: JoinQuery, tree: Fused, stats: Stats, orders=None) -> DataFrame:
    """For every hop of a plan the partials before it and the rows of the store that it goes to: ``partials, stored``."""
    kept = all_frames(q, tree, stats, Resources(1))
    sizes = store_sizes(q, tree, kept).withColumnRenamed("store", "target")
    hops = []
    for node in (*tree.inner(), tree):
        frames = {c: kept[c] if isinstance(c, Fused) else execute.store(q, c.name) for c in node.children}
        hops.append(hop_counts(q, node, stats, Resources(1), orders, Options(), frames))
    return merged(hops).join(F.broadcast(sizes), "target").select("partials", "stored")


class Meter:
    """Counts the probes that hops send to tasks while a plan runs (under repeated tasks an estimate)."""

    def __init__(self):
        self.seen: list[Observation] = []

    def __call__(self, probes: DataFrame) -> DataFrame:
        self.seen.append(Observation())
        return probes.observe(self.seen[-1], F.count(F.lit(1)).alias("copies"))

    def copies(self) -> int:
        """Run the plans under ``whole_plans``: hops that a plan leaves out as empty are not counted otherwise."""
        return sum((observed(o, "copies") or {"copies": 0})["copies"] for o in self.seen)


@contextmanager
def whole_plans(spark: SparkSession) -> Iterator[None]:
    """For a while adaptive execution leaves no hop out because its store turned out to be empty."""
    key, rule = "spark.sql.adaptive.optimizer.excludedRules", "org.apache.spark.sql.execution.adaptive.AQEPropagateEmptyRelation"
    before = spark.conf.get(key, None)
    spark.conf.set(key, f"{before},{rule}" if before else rule)
    try:
        yield
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)


@contextmanager
def released(spark: SparkSession) -> Iterator[None]:
    """For a while the shuffle files of a run go when it ends, so that runs one after another need the disk of the largest."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)


def counted_chains(q: JoinQuery) -> int:
    """Results of a probe join over full histories, its chains counted one after another and their shuffle files released.

    No side is broadcast: Catalyst takes the size of replicated or well compressed inputs from their files, and the driver
    would hold many times as much. Keys of the order go without row ids, which are hashes and only place rows over tasks.
    """
    node = flat_tree(q.names)
    orders = chosen_orders(node, planned(q), Resources(1), None)
    bare = replace(q, relations=tuple(replace(r, rid="0L") for r in q.relations))
    options = Options(local="merge")
    frames, n = frames_of(bare, node, None, None, options), 0
    with released(q.relations[0].df.sparkSession):
        for rows in execute.chains(bare, node, frames, orders, options).values():
            n += rows.count()
    return n


def metered(q: JoinQuery, tree: Fused, tasks: int, local: str = "placed", orders=None) -> tuple[int, int]:
    """Run a plan with its stores over tasks: rows of the result, and copies of probes that were sent."""
    meter = Meter()
    with whole_plans(q.relations[0].df.sparkSession):
        rows = execute.tree_join(q, tree, None, Resources(tasks), Options(local=local, tasks=tasks, meter=meter), orders)
        return rows.count(), meter.copies()


def hop_estimates(q: JoinQuery, node: Fused, stats: Stats, resources: Resources, orders=None, weight: str = "symmetric") -> list[tuple[str, int, float]]:
    """Expected partials before every hop."""
    out = []
    for start, order in chosen_orders(node, stats, resources, orders).items():
        out += [(str(start), i, e) for i, e in enumerate(expected_counts(order, stats, weight), 1)]
    return out


def task_count(tree: Fused, stats: Stats, resources: Resources) -> tuple[int, int]:
    """Stores of a plan and tasks over all of them."""
    stores = [*map(Leaf, tree.leaves), *tree.inner()]
    return len(stores), sum(tasks_of(s, stats, resources) for s in stores)


def network_hops(tree: Fused, relation: str) -> int:
    """Store visits that a result makes if ``relation`` has its latest component: one per other child on each level."""
    if isinstance(tree, Leaf):
        return 0
    child = next(c for c in tree.children if relation in c.leaves)
    return len(tree.children) - 1 + (network_hops(child, relation) if isinstance(child, Fused) else 0)


def prefix_growth(store: DataFrame, task: str, bucket: Column, name: str = "bucket") -> DataFrame:
    """How many rows a task holds at the end of each bucket of arrivals that brings it some.

    Rows are counted by task and bucket first, so that the running sum is over buckets and never over rows.
    """
    counts = store.groupBy(bucket.alias(name), task).agg(F.count("*").alias("_n"))
    upto = Window.partitionBy(task).orderBy(name).rowsBetween(Window.unboundedPreceding, 0)
    return counts.withColumn("prefix", F.sum("_n").over(upto)).drop("_n")


def local_work(probes: DataFrame, stored: DataFrame, time: str, n_tasks: int, bucket_s: int) -> DataFrame:
    """Predicate evaluations per task and bucket of probe arrivals: the rows that arrived before, over the tasks.

    Arrivals are counted per bucket first; inside a bucket each probe counts the stored rows of
    earlier buckets, so no pair is formed.
    """
    bucket = F.floor(micros(F.col(time)) / (bucket_s * 1_000_000)).alias("bucket")
    p, s = probes.groupBy(bucket).agg(F.count("*").alias("probes")), stored.groupBy(bucket).agg(F.count("*").alias("stored"))
    both = p.join(s, "bucket", "full").fillna(0, ["probes", "stored"])
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    held = both.withColumn("held", F.coalesce(F.sum("stored").over(before), F.lit(0)))
    return held.filter("probes > 0").select("bucket", F.lit(n_tasks).alias("n_tasks"), (F.col("probes") * F.ceil(F.col("held") / n_tasks)).cast("long").alias("evaluations"))


def audit(found: DataFrame, expected: DataFrame) -> DataFrame:
    """Rows that are missing and rows too many: both zero if every result exists exactly once."""
    missing = expected.exceptAll(found).agg(F.count("*").alias("missing"))
    extra = found.exceptAll(expected).agg(F.count("*").alias("extra"))
    return missing.crossJoin(extra)


def anchor_counts(q: JoinQuery) -> DataFrame:
    """Results per relation that holds the latest component."""
    return execute.fused_join(q).groupBy("anchor").agg(F.count("*").alias("n"))


def chain_counts(q: JoinQuery, options: Options = Options()) -> DataFrame:
    """The same, from the routed chains."""
    node, stats = flat_tree(q.names), execute.even_stats(q)
    frames = frames_of(q, node, stats, Resources(1), options)
    parts = execute.chains(q, node, frames, chosen_orders(node, stats, Resources(1), None), options)
    return merged([d.agg(F.count("*").alias("n")).select(F.lit(str(n)).alias("anchor"), "n") for n, d in parts.items()])



def latency(rows: DataFrame, start_us: str, end_us: str) -> DataFrame:
    """Seconds from ``start_us`` to ``end_us``: quartile box, whiskers at 0.025 and 0.975, and the mean.

    For wall-clock latency the later component carries its ingest time along and the sink adds its own clock;
    for event time the two are arrivals.
    """
    at = [0.025, 0.25, 0.5, 0.75, 0.975]
    lag = rows.select(((F.col(end_us) - F.col(start_us)) / 1e6).alias("lag"))
    q = lag.agg(F.percentile("lag", at).alias("q"), F.round(F.avg("lag"), 3).alias("mean"))
    return q.select(*[F.round(F.col("q")[i], 3).alias(f"p{str(x)[2:]}") for i, x in enumerate(at)], "mean")


def chain_size(q: JoinQuery) -> DataFrame:
    """The exact number of results of a chain of equalities over full histories, without making one.

    Counts per key value are passed from relation to relation, so work stays linear however large the result is.
    """
    order = q.chain_order()
    counts = None
    for i, name in enumerate(order):
        rows = execute.store(q, name)
        link = lambda a, b: next(p for p in q.between((a,), (b,)) if p.kind == "equi")
        column = lambda p, n: flat(n, p.equi[0] if p.left == n else p.equi[1])
        outgoing = F.col(column(link(name, order[i + 1]), name)) if i + 1 < len(order) else F.lit(1)
        if counts is None:
            counts = rows.groupBy(outgoing.alias("_to")).agg(F.count("*").alias("_n"))
        else:
            incoming = F.col(column(link(order[i - 1], name), name))
            counts = rows.join(counts, incoming == F.col("_to")).groupBy(outgoing.alias("_next")).agg(F.sum("_n").alias("_n")).withColumnRenamed("_next", "_to")
    return counts.agg(F.coalesce(F.sum("_n"), F.lit(0)).cast("long").alias("n"))
