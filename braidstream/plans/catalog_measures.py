"""Catalogue: stores and routing, costs and other measures, with DuckDB twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from braidstream.functions.scalar import hashed_key
from braidstream.operators import execute, measures
from braidstream.operators.execute import Options
from braidstream.operators.placement import TASK, place_by_key, place_random, route_broadcast, route_keyed, route_random, route_udtf_tasks, task_sizes
from braidstream.plans.catalog_joins import CA, LA, OA, Q3_FROM, chain_sql
from braidstream.plans.catalog_joins import entry as _entry
from braidstream.plans.model import Resources, Stats
from braidstream.plans.probe_order import given_orders
from braidstream.plans.statistics import measure, pair_selectivity, sketched_pairs
from braidstream.plans.tree import flat_tree, left_deep
from braidstream.sources import workloads as w
from braidstream.sources.tables import load

entry = _entry
TASK4 = "('0x' || substr(md5('task:' || event_id), 1, 8))::BIGINT % 4"


def placed(spark, d, n: int = 4):
    """``events`` over n tasks by a hash that SQL can repeat."""
    return load(spark, d, "events").withColumn(TASK, hashed_key("task", F.col("event_id"), n))


@entry("store_random_balance", f"SELECT {TASK4} AS task, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")
def store_random_balance(spark, d):
    return placed(spark, d).groupBy(F.col(TASK).alias("task")).agg(F.count("*").alias("n"))


@entry("store_random_even", """SELECT CAST(count(*) AS BIGINT) AS n_rows, CAST(count(DISTINCT event_id) AS BIGINT) AS placed_once, CAST(4 AS BIGINT) AS n_tasks, true AS even FROM events""")
def store_random_even(spark, d):
    """The engine's own random placement: every row in one task, none of them a tenth over or under its share."""
    rows = place_random(load(spark, d, "events"), F.col("event_id"), 4)
    sizes = rows.groupBy(TASK).agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))
    share = F.sum("n") / 4
    near = (F.max("n") <= 1.1 * share) & (F.min("n") >= 0.9 * share)
    return sizes.agg(F.sum("n").cast("long").alias("n_rows"), F.sum("ids").cast("long").alias("placed_once"), F.count("*").alias("n_tasks"), near.alias("even"))


@entry("store_prefix_balance4", f"""SELECT date_part('day', ts)::INTEGER AS day, task, CAST(max(prefix) AS BIGINT) AS prefix
FROM (SELECT ts, {TASK4} AS task, count(*) OVER (PARTITION BY {TASK4} ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS prefix FROM events) GROUP BY 1, 2""")
def store_prefix_balance4(spark, d):
    grown = measures.prefix_growth(placed(spark, d), TASK, F.to_date("ts"), "date")
    return grown.groupBy(F.dayofmonth("date").alias("day"), F.col(TASK).alias("task")).agg(F.max("prefix").alias("prefix"))


@entry("store_keyed_balance", """SELECT CAST(count(DISTINCT user_id) AS BIGINT) AS n_keys, CAST(count(*) AS BIGINT) AS n_rows, CAST(0 AS BIGINT) AS split_keys FROM events""")
def store_keyed_balance(spark, d):
    """No key lies in two tasks."""
    rows = place_by_key(load(spark, d, "events"), ["user_id"], 4)
    keys = rows.groupBy("user_id").agg(F.count("*").alias("n"), F.min(TASK).alias("a"), F.max(TASK).alias("b"))
    return keys.agg(F.count("*").alias("n_keys"), F.sum("n").cast("long").alias("n_rows"), F.count_if(F.col("a") != F.col("b")).alias("split_keys"))


@entry("store_task_map", f"SELECT {TASK4} AS task, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")
def store_task_map(spark, d):
    return task_sizes(placed(spark, d)).select(F.explode("sizes").alias("task", "n"))


@entry("probe_broadcast_copies", "SELECT t.task, CAST(count(*) AS BIGINT) AS copies FROM events, (VALUES (0), (1), (2), (3)) t(task) WHERE event_type = 'view' GROUP BY 1")
def probe_broadcast_copies(spark, d):
    return route_broadcast(load(spark, d, "events").filter("event_type = 'view'"), 4).groupBy(F.col(TASK).alias("task")).agg(F.count("*").alias("copies"))


@entry("probe_unicast_copies", "SELECT CAST(count(*) AS BIGINT) AS probes, CAST(count(*) AS BIGINT) AS copies FROM events WHERE event_type = 'view'")
def probe_unicast_copies(spark, d):
    views = load(spark, d, "events").filter("event_type = 'view'")
    return views.agg(F.count("*").alias("probes")).crossJoin(route_keyed(views, ["user_id"], 4).agg(F.count("*").alias("copies")))


@entry("route_random_loses", """SELECT CAST(count(*) AS BIGINT) AS all_pairs, true AS loses FROM events v JOIN events k ON v.user_id = k.user_id
WHERE v.event_type = 'view' AND k.event_type = 'click'""")
def route_random_loses(spark, d):
    """A probe to one random task finds only part of the pairs."""
    events = load(spark, d, "events")
    views, clicks = events.filter("event_type = 'view'"), events.filter("event_type = 'click'").withColumnRenamed("event_id", "k_id")
    pairs = views.join(clicks, "user_id").agg(F.count("*").alias("all_pairs"))
    held = route_random(clicks.select("user_id", "k_id"), F.col("k_id"), 4)
    found = route_random(views.select("user_id", "event_id"), F.col("event_id"), 4).join(held, ["user_id", TASK]).agg(F.count("*").alias("found"))
    return pairs.crossJoin(found).select("all_pairs", (F.col("found") < F.col("all_pairs")).alias("loses"))


@entry("route_udtf", "SELECT event_id, CAST(t.task AS INTEGER) AS task FROM events, (VALUES (0), (1), (2)) t(task) WHERE event_type = 'error'")
def route_udtf(spark, d):
    return route_udtf_tasks(load(spark, d, "events").filter("event_type = 'error'").select("event_id"), 3)


@entry("anchor_counts_q3", f"""SELECT CASE WHEN {LA} >= {OA} AND {LA} >= {CA} THEN 'l' WHEN {OA} >= {CA} THEN 'o' ELSE 'c' END AS anchor,
CAST(count(*) AS BIGINT) AS n {Q3_FROM} GROUP BY 1""")
def anchor_counts_q3(spark, d):
    return measures.chain_counts(w.q3(spark, d))


@entry("branches_disjoint", f"SELECT CAST(count(*) AS BIGINT) AS n_results, CAST(count(*) AS BIGINT) AS n_fused {Q3_FROM}")
def branches_disjoint(spark, d):
    q = w.q3(spark, d)
    routed = measures.chain_counts(q).agg(F.sum("n").cast("long").alias("n_results"))
    return routed.crossJoin(measures.anchor_counts(q).agg(F.sum("n").cast("long").alias("n_fused")))


@entry("exactly_once_audit", "SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra")
def exactly_once_audit(spark, d):
    q = w.funnel(spark, d)
    return measures.audit(execute.probe_join(q), execute.project(q, execute.fused_join(q)))


#: Routed chains of the three-way query: what each hop starts from.
HOPS = {
    ("c", "o"): [("o", "SELECT count(*) FROM customer"), ("l", f"SELECT count(*) FROM customer JOIN orders ON c_custkey = o_custkey WHERE {OA} < {CA}")],
    ("o", "c"): [("c", "SELECT count(*) FROM orders"), ("l", f"SELECT count(*) FROM customer JOIN orders ON c_custkey = o_custkey WHERE {CA} <= {OA}")],
    ("l", "o"): [("o", "SELECT count(*) FROM lineitem"), ("c", f"SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE {OA} <= {LA}")],
}
HOP_SQL = " UNION ALL ".join(
    f"SELECT '{a}' AS anchor, {i} AS hop, '{t}' AS target, CAST(({s}) AS BIGINT) AS partials" for (a, _), hops in HOPS.items() for i, (t, s) in enumerate(hops, 1)
)
NAMED = {"c": ["c", "o", "l"], "o": ["o", "c", "l"], "l": ["l", "o", "c"]}


@entry("hop_counts_q3", f"SELECT anchor, CAST(hop AS INTEGER) AS hop, target, partials, CAST(4 AS INTEGER) AS n_tasks, partials * 4 AS probe_tuples FROM ({HOP_SQL})")
def hop_counts_q3(spark, d):
    q = w.q3(spark, d)
    node = flat_tree(q.names)
    rows = measures.hop_counts(q, node, execute.even_stats(q), Resources(4), given_orders(node, NAMED)).drop("operator")
    return rows.withColumns({"n_tasks": F.lit(4), "probe_tuples": F.col("partials") * 4})


@entry("probe_order_effect", f"""SELECT 'good' AS order_name, CAST(sum(partials) AS BIGINT) AS partials FROM ({HOP_SQL}) WHERE anchor = 'o'
UNION ALL SELECT 'bad', CAST((SELECT count(*) FROM orders) + (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE {LA} < {OA}) AS BIGINT)""")
def probe_order_effect(spark, d):
    """Going to the large fan-out first costs more partials."""
    q = w.q3(spark, d)
    node = flat_tree(q.names)
    parts = []
    for name, order in (("good", ["o", "c", "l"]), ("bad", ["o", "l", "c"])):
        counts = measures.hop_counts(q, node, execute.even_stats(q), Resources(1), given_orders(node, {"o": order}))
        parts.append(counts.agg(F.sum("partials").cast("long").alias("partials")).select(F.lit(name).alias("order_name"), "partials"))
    return execute.merged(parts)


FILTERED = "c_mktsegment = 'BUILDING'"
SIZES = "(SELECT count(*) FROM customer) AS nc, (SELECT count(*) FROM orders) AS no, (SELECT count(*) FROM lineitem) AS nl, (SELECT count(DISTINCT c_custkey) FROM customer) AS dc, (SELECT count(DISTINCT o_orderkey) FROM orders) AS d_o"
FCO, FOL = "(1.0::DOUBLE / greatest(dc, (SELECT count(DISTINCT o_custkey) FROM orders)))", "(1.0::DOUBLE / greatest(d_o, (SELECT count(DISTINCT l_orderkey) FROM lineitem)))"
ESTIMATES = f"""SELECT anchor, hop, round(estimate, 3) AS estimate FROM (SELECT {SIZES}), LATERAL (VALUES
('c', 1, nc::DOUBLE), ('c', 2, nc::DOUBLE * no * {FCO} / 2), ('o', 1, no::DOUBLE), ('o', 2, nc::DOUBLE * no * {FCO} / 2),
('l', 1, nl::DOUBLE), ('l', 2, no::DOUBLE * nl * {FOL} / 2)) t(anchor, hop, estimate)"""


def estimates_q3(spark, d):
    q = w.q3(spark, d)
    node = flat_tree(q.names)
    rows = measures.hop_estimates(q, node, measure(q), Resources(1), given_orders(node, NAMED))
    return spark.createDataFrame([(a, h, round(e, 3)) for a, h, e in rows], "anchor string, hop int, estimate double")


@entry("cost_model_q3", ESTIMATES)
def cost_model_q3(spark, d):
    return estimates_q3(spark, d)


@entry("cost_qerror", f"""SELECT e.anchor, CAST(e.hop AS INTEGER) AS hop, e.estimate, a.partials, round(greatest(greatest(e.estimate, 1) / greatest(a.partials, 1), greatest(a.partials, 1) / greatest(e.estimate, 1)), 4) AS qerror
FROM ({ESTIMATES}) e JOIN ({HOP_SQL}) a ON e.anchor = a.anchor AND e.hop = a.hop""")
def cost_qerror(spark, d):
    q = w.q3(spark, d)
    node = flat_tree(q.names)
    actual = measures.hop_counts(q, node, execute.even_stats(q), Resources(1), given_orders(node, NAMED)).select("anchor", "hop", "partials")
    rows = estimates_q3(spark, d).join(actual, ["anchor", "hop"])
    a, b = F.greatest("estimate", F.lit(1.0)), F.greatest("partials", F.lit(1)).cast("double")
    return rows.withColumn("qerror", F.round(F.greatest(a / b, b / a), 4))


@entry("estimate_vs_actual_join_size", f"""SELECT round(nc::DOUBLE * no * nl * {FCO} * {FOL}, 3) AS estimate, CAST((SELECT count(*) {Q3_FROM}) AS BIGINT) AS actual FROM (SELECT {SIZES})""")
def estimate_vs_actual_join_size(spark, d):
    from braidstream.plans.cost import join_size

    q = w.q3(spark, d)
    size = join_size(q.names, measure(q))
    return execute.fused_join(q).agg(F.count("*").alias("actual")).select(F.lit(round(size, 3)).alias("estimate"), "actual")


@entry("stats_selectivity", """SELECT CAST(sum(a.n * b.n) AS BIGINT) AS pairs, (SELECT count(*) FROM orders) AS n_left, (SELECT count(*) FROM lineitem) AS n_right
FROM (SELECT o_orderkey k, count(*) n FROM orders GROUP BY 1) a JOIN (SELECT l_orderkey k, count(*) n FROM lineitem GROUP BY 1) b USING (k)""")
def stats_selectivity(spark, d):
    return pair_selectivity(load(spark, d, "orders"), load(spark, d, "lineitem"), "o_orderkey", "l_orderkey")


@entry("stats_sketch_join_size", "SELECT CAST(count(*) AS BIGINT) AS exact, true AS close FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
def stats_sketch_join_size(spark, d):
    """The sketch is within a tenth of the exact number of pairs."""
    o, l = load(spark, d, "orders"), load(spark, d, "lineitem")
    exact = pair_selectivity(o, l, "o_orderkey", "l_orderkey").select(F.col("pairs").alias("exact"))
    rough = sketched_pairs(o, l, "o_orderkey", "l_orderkey")
    return exact.crossJoin(rough).select("exact", (F.abs(F.col("pairs") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))


def _plan_sql(fanouts: list[float], capacity: float) -> str:
    """Probe and storage totals of the flat plan of a three-way chain, counted in SQL."""
    chain = chain_sql(fanouts, "1 AS x").split(" SELECT 1 AS x")[0]
    tasks = f"CAST(greatest(1, ceil((SELECT count(*) FROM events) / {capacity}::DOUBLE)) AS BIGINT)"
    earlier01 = "(SELECT count(*) FROM r0 JOIN r1 ON r0.rk = r1.lk WHERE r1.ts < r0.ts)"
    later01 = "(SELECT count(*) FROM r0 JOIN r1 ON r0.rk = r1.lk WHERE r0.ts <= r1.ts)"
    later12 = "(SELECT count(*) FROM r1 JOIN r2 ON r1.rk = r2.lk WHERE r1.ts <= r2.ts)"
    total = f"(3 * (SELECT count(*) FROM events) + {earlier01} + {later01} + {later12})"
    return f"{chain} SELECT CAST({total} * {tasks} AS BIGINT) AS probe_tuples, CAST(3 * (SELECT count(*) FROM events) AS BIGINT) AS stored_tuples, CAST(3 * (SELECT count(*) FROM events) AS BIGINT) AS store_messages"


@entry("probe_tuples_flat_mm", _plan_sql([1, 1], 2500))
def probe_tuples_flat_mm(spark, d):
    q = w.chain(spark, d, [1, 1])
    n = float(load(spark, d, "events").count())
    stats = Stats({r: n for r in q.names}, {e: 1 / n for e in q.edges()})
    return measures.plan_costs(q, flat_tree(q.names), stats, capacity=2500, options=Options(keep="write"))


@entry("storage_tuples_plans", f"""WITH m AS ({chain_sql([1, 1, 1], 'count(*) AS n').replace('JOIN r3 ON r2.rk = r3.lk', '')}), p AS ({chain_sql([1, 1, 1], 'count(*) AS n').replace('JOIN r2 ON r1.rk = r2.lk JOIN r3 ON r2.rk = r3.lk', '')})
SELECT 'flat' AS plan, CAST(4 * (SELECT count(*) FROM events) AS BIGINT) AS stored_tuples
UNION ALL SELECT 'left_deep', CAST(4 * (SELECT count(*) FROM events) + m.n + p.n AS BIGINT) FROM m, p""")
def storage_tuples_plans(spark, d):
    q = w.chain(spark, d, [1, 1, 1])
    stats, parts = execute.even_stats(q), []
    for name, tree in (("flat", flat_tree(q.names)), ("left_deep", left_deep(q.names))):
        kept = measures.all_frames(q, tree, stats, Resources(1))
        parts.append(measures.store_sizes(q, tree, kept).agg(F.sum("stored").cast("long").alias("stored_tuples")).select(F.lit(name).alias("plan"), "stored_tuples"))
    return execute.merged(parts)


@entry("latency_summary", """WITH f AS (SELECT (epoch_us(p.ts) - epoch_us(v.ts)) / 1e6 AS lag FROM events v JOIN events p ON v.user_id = p.user_id
WHERE v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts > v.ts AND epoch_us(p.ts) - epoch_us(v.ts) < 43200000000)
SELECT round(quantile_cont(lag, 0.025), 3) AS p025, round(quantile_cont(lag, 0.25), 3) AS p25, round(quantile_cont(lag, 0.5), 3) AS p5, round(quantile_cont(lag, 0.75), 3) AS p75, round(quantile_cont(lag, 0.975), 3) AS p975, round(avg(lag), 3) AS mean FROM f""")
def latency_summary(spark, d):
    """Event-time distance from the earlier to the later component, as box and whiskers."""
    from braidstream.functions.arrival import micros

    e = load(spark, d, "events").select("user_id", "event_type", micros(F.col("ts")).alias("us"))
    v, p = (e.filter(F.col("event_type") == k).select("user_id", F.col("us").alias(n)) for k, n in (("view", "a"), ("purchase", "b")))
    return measures.latency(v.join(p, "user_id").filter("b > a AND b - a < 43200000000"), "a", "b")


@entry("local_work_growth", """WITH p AS (SELECT CAST(floor(epoch_us(ts) // 1000000 / 86400) AS BIGINT) AS bucket, count(*) FILTER (event_type = 'view') AS probes, count(*) FILTER (event_type = 'click') AS stored FROM events WHERE event_type IN ('view', 'click') GROUP BY 1),
h AS (SELECT *, coalesce(sum(stored) OVER (ORDER BY bucket ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS held FROM p)
SELECT bucket, n AS n_tasks, CAST(probes * ceil(held / n::DOUBLE) AS BIGINT) AS evaluations FROM h, (VALUES (1), (4)) k(n) WHERE probes > 0""")
def local_work_growth(spark, d):
    """A quarter of the predicate evaluations per task with four tasks."""
    e = load(spark, d, "events")
    return execute.merged([measures.local_work(e.filter("event_type = 'view'"), e.filter("event_type = 'click'"), "ts", n, 86400) for n in (1, 4)])
