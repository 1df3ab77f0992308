"""Catalogue: the operators around the joins, with DuckDB twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from braidstream.functions.arrival import micros
from braidstream.functions.scalar import json_field
from braidstream.operators import execute, measures, relational as ops
from braidstream.plans.catalog_joins import Q2_FROM, Q3_FROM, Q5_FROM, entry
from braidstream.plans.catalog_measures import HOP_SQL, NAMED
from braidstream.plans.model import JoinQuery, Resources, band, equi, udf_predicate
from braidstream.plans.probe_order import given_orders
from braidstream.plans.tree import flat_tree
from braidstream.sources import workloads as w
from braidstream.sources.tables import load


def events(spark, d, kind: str | None = None):
    rows = load(spark, d, "events")
    return rows.filter(F.col("event_type") == kind) if kind else rows


@entry("scan_parquet_events", "SELECT event_id, user_id, value FROM events WHERE event_type = 'click' AND value > 50")
def scan_parquet_events(spark, d):
    return ops.select_where(events(spark, d), ["event_id", "user_id", "value"], "event_type = 'click' AND value > 50")


@entry("scan_parquet_pages", "SELECT page_id, url, CAST(length(html) AS INTEGER) AS n_html FROM pages")
def scan_parquet_pages(spark, d):
    return load(spark, d, "pages").select("page_id", "url", F.length("html").alias("n_html"))


@entry("equi_join_broadcast", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def equi_join_broadcast(spark, d):
    s, n = load(spark, d, "supplier"), load(spark, d, "nation")
    return ops.equi_join(s, n, F.col("s_nationkey") == F.col("n_nationkey"), hint="broadcast").select("s_suppkey", "n_name")


BAND = """SELECT e.event_id AS e_id, p.event_id AS p_id FROM events e JOIN events p ON abs(e.value - p.value) <= 0.05
WHERE e.event_type = 'error' AND p.event_type = 'purchase'"""


@entry("band_join_binned", BAND)
def band_join_binned(spark, d):
    e = events(spark, d, "error").select(F.col("event_id").alias("e_id"), F.col("value").alias("e_value"))
    p = events(spark, d, "purchase").select(F.col("event_id").alias("p_id"), F.col("value").alias("p_value"))
    return ops.band_join(e, p, "e_value", "p_value", 0.05).select("e_id", "p_id")


@entry("theta_join_tasks", """SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_nationkey % 7 > r_regionkey""")
def theta_join_tasks(spark, d):
    from braidstream.operators.local_join import theta_join

    n, r = load(spark, d, "nation").select("n_nationkey"), load(spark, d, "region").select("r_regionkey")
    return theta_join(n, r, "n_nationkey % 7 > r_regionkey", 3)


@entry("interval_overlap", """SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id
AND epoch_us(a.ts) <= epoch_us(b.ts) + 1800000000 AND epoch_us(b.ts) <= epoch_us(a.ts) + 1800000000
WHERE a.event_type = 'view' AND b.event_type = 'click'""")
def interval_overlap(spark, d):
    """Half-hour spans of one user's views and clicks that overlap."""
    def spans(kind: str, n: str):
        at = micros(F.col("ts"))
        return events(spark, d, kind).select(F.col("event_id").alias(f"{n}_id"), F.col("user_id").alias(f"{n}_user"), at.alias(f"{n}_from"), (at + 1_800_000_000).alias(f"{n}_to"))

    pairs = ops.overlap_join(spans("view", "a"), spans("click", "b"), ("a_from", "a_to"), ("b_from", "b_to"), 1_800_000_000, [("a_user", "b_user")])
    return pairs.select("a_id", "b_id")


@entry("asof_latest_before", """SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p
ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts""")
def asof_latest_before(spark, d):
    p = events(spark, d, "purchase").select("event_id", "user_id", "ts")
    v = events(spark, d, "view").select("user_id", F.col("ts").alias("view_ts"), F.col("event_id").alias("view_id"))
    return ops.asof_join(p, v, "user_id", "ts", "view_ts", ["view_id"]).select("event_id", "view_id")


@entry("unmatched_partials", "SELECT event_id FROM events v WHERE event_type = 'view' AND NOT EXISTS (SELECT 1 FROM events p WHERE p.event_type = 'purchase' AND p.user_id = v.user_id AND p.ts > v.ts)")
def unmatched_partials(spark, d):
    v = events(spark, d, "view").select("event_id", "user_id", "ts")
    p = events(spark, d, "purchase").select(F.col("user_id").alias("p_user"), F.col("ts").alias("p_ts"))
    return ops.no_partner(v, p, (F.col("user_id") == F.col("p_user")) & (F.col("p_ts") > F.col("ts"))).select("event_id")


@entry("matched_partials", "SELECT event_id FROM events v WHERE event_type = 'view' AND EXISTS (SELECT 1 FROM events p WHERE p.event_type = 'purchase' AND p.user_id = v.user_id AND p.ts > v.ts)")
def matched_partials(spark, d):
    v = events(spark, d, "view").select("event_id", "user_id", "ts")
    p = events(spark, d, "purchase").select(F.col("user_id").alias("p_user"), F.col("ts").alias("p_ts"))
    return ops.has_partner(v, p, (F.col("user_id") == F.col("p_user")) & (F.col("p_ts") > F.col("ts"))).select("event_id")


@entry("partners_outer", "SELECT c_custkey, CAST(count(o_orderkey) AS BIGINT) AS n_orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def partners_outer(spark, d):
    c, o = load(spark, d, "customer"), load(spark, d, "orders")
    rows = ops.outer_join(c, o, F.col("c_custkey") == F.col("o_custkey"))
    return ops.aggregate(rows, ["c_custkey"], n_orders=F.count("o_orderkey"))


#: Money as decimals, so that the order of summation does not matter.
MONEY = "CAST(l_extendedprice AS DECIMAL(12, 2)) * (1 - CAST(l_discount AS DECIMAL(4, 2)))"
REVENUE = f"CAST(sum({MONEY}) AS DOUBLE)"


@entry("revenue_after_join_q3", f"SELECT o_orderkey, {REVENUE} AS revenue {Q3_FROM} GROUP BY 1")
def revenue_after_join_q3(spark, d):
    rows = execute.probe_join(w.q3(spark, d, priced=True))
    return ops.aggregate(rows, ["o_orderkey"], revenue=F.sum(F.expr(MONEY)).cast("double"))


@entry("revenue_after_join_q5", f"SELECT n_name, {REVENUE} AS revenue {Q5_FROM} GROUP BY 1")
def revenue_after_join_q5(spark, d):
    rows = execute.probe_join(w.q5(spark, d, priced=True))
    return ops.aggregate(rows, ["n_name"], revenue=F.sum(F.expr(MONEY)).cast("double"))


@entry("min_cost_after_q2", f"SELECT p_partkey, min(ps_cost) AS min_cost {Q2_FROM} GROUP BY 1")
def min_cost_after_q2(spark, d):
    return ops.aggregate(execute.probe_join(w.q2(spark, d)), ["p_partkey"], min_cost=F.min("ps_cost"))


@entry("stats_distinct_exact", "SELECT event_type, CAST(count(DISTINCT user_id) AS BIGINT) AS n_distinct FROM events GROUP BY 1")
def stats_distinct_exact(spark, d):
    return ops.count_distinct(events(spark, d), ["event_type"], "user_id")


@entry("stats_distinct_sketch", "SELECT event_type, true AS close FROM events GROUP BY 1")
def stats_distinct_sketch(spark, d):
    """The sketch is within a tenth of the exact count."""
    exact = ops.count_distinct(events(spark, d), ["event_type"], "user_id").withColumnRenamed("n_distinct", "exact")
    rough = ops.count_distinct(events(spark, d), ["event_type"], "user_id", approximate=True)
    return exact.join(rough, "event_type").select("event_type", (F.abs(F.col("n_distinct") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))


LEVELS = "event_type, date_part('hour', ts)::INTEGER % 6 AS part"


def partials_q3(spark, d):
    """Partials before the hops of the three chains of the three-way query."""
    q = w.q3(spark, d)
    node = flat_tree(q.names)
    rows = measures.hop_counts(q, node, execute.even_stats(q), Resources(1), given_orders(node, NAMED))
    return rows.select("anchor", "hop", "partials")


@entry("cost_rollup_by_plan", f"SELECT anchor, CAST(hop AS INTEGER) AS hop, CAST(grouping(anchor, hop) AS BIGINT) AS level, CAST(sum(partials) AS BIGINT) AS partials FROM ({HOP_SQL}) GROUP BY ROLLUP (anchor, hop)")
def cost_rollup_by_plan(spark, d):
    """Costs of a plan by hop, by chain, and in all."""
    return ops.multi_level(partials_q3(spark, d), "rollup", ["anchor", "hop"], partials=F.sum("partials"))


@entry("cost_cube", f"SELECT anchor, CAST(hop AS INTEGER) AS hop, CAST(grouping(anchor, hop) AS BIGINT) AS level, CAST(sum(partials) AS BIGINT) AS partials FROM ({HOP_SQL}) GROUP BY CUBE (anchor, hop)")
def cost_cube(spark, d):
    return ops.multi_level(partials_q3(spark, d), "cube", ["anchor", "hop"], partials=F.sum("partials"))


@entry("cost_grouping_sets", f"SELECT event_type, part, CAST(count(*) AS BIGINT) AS n FROM (SELECT {LEVELS} FROM events) GROUP BY GROUPING SETS ((event_type), (part), ())")
def cost_grouping_sets(spark, d):
    rows = events(spark, d).select("event_type", (F.hour("ts") % 6).alias("part"))
    return rows.groupingSets([[F.col("event_type")], [F.col("part")], []], "event_type", "part").agg(F.count("*").alias("n"))


@entry("value_quantiles", "SELECT event_type, round(quantile_cont(value, 0.25), 6) AS p25, round(quantile_cont(value, 0.75), 6) AS p75 FROM events GROUP BY 1")
def value_quantiles(spark, d):
    q = ops.quantiles(events(spark, d), "value", [0.25, 0.75], ["event_type"])
    return q.select("event_type", F.round("p25", 6).alias("p25"), F.round("p75", 6).alias("p75"))


@entry("arrival_rank", "SELECT event_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS rank FROM events")
def arrival_rank(spark, d):
    return ops.rank_by(events(spark, d), ["user_id"], ["ts", "event_id"]).select("event_id", "rank")


@entry("arrival_quartile", "SELECT event_id, CAST(ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS part FROM events")
def arrival_quartile(spark, d):
    return ops.rank_by(events(spark, d), ["user_id"], ["ts", "event_id"], "ntile", "part").select("event_id", "part")


@entry("interarrival_gap", "SELECT event_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap_us FROM events")
def interarrival_gap(spark, d):
    rows = ops.neighbours(events(spark, d).withColumn("us", micros(F.col("ts"))), ["user_id"], ["ts", "event_id"], "us")
    return rows.select("event_id", (F.col("us") - F.col("us_before")).alias("gap_us"))


@entry("running_value", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 2 PRECEDING), 4) AS total FROM events")
def running_value(spark, d):
    rows = ops.running(events(spark, d), ["user_id"], ["ts", "event_id"], F.sum("value"), "total", 2)
    return rows.select("event_id", F.round("total", 4).alias("total"))


@entry("rows_in_window", "SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM events")
def rows_in_window(spark, d):
    rows = events(spark, d).withColumn("us", micros(F.col("ts")))
    return ops.in_range(rows, ["user_id"], "us", 3_600_000_000, "n").select("event_id", "n")


@entry("topk_latest_results", "SELECT event_id FROM events ORDER BY ts DESC, event_id LIMIT 10")
def topk_latest_results(spark, d):
    return ops.top_k(events(spark, d), [F.col("ts").desc(), "event_id"], 10).select("event_id")


@entry("topk_per_group", "SELECT event_type, event_id FROM events QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) <= 3")
def topk_per_group(spark, d):
    return ops.top_k(events(spark, d), [F.col("value").desc(), "event_id"], 3, ["event_type"]).select("event_type", "event_id")


@entry("set_operations", """SELECT 'both' AS part, user_id FROM (SELECT user_id FROM events WHERE event_type = 'view' INTERSECT SELECT user_id FROM events WHERE event_type = 'signup')
UNION ALL SELECT 'only', user_id FROM (SELECT user_id FROM events WHERE event_type = 'view' EXCEPT SELECT user_id FROM events WHERE event_type = 'signup')""")
def set_operations(spark, d):
    v, s = events(spark, d, "view").select("user_id"), events(spark, d, "signup").select("user_id")
    both = ops.intersect(v, s).select(F.lit("both").alias("part"), "user_id")
    return ops.union_all(both, ops.minus(v, s, distinct=True).select(F.lit("only").alias("part"), "user_id"))


@entry("arrivals_per_hour", "SELECT CAST(epoch_us(date_trunc('hour', ts)) AS BIGINT) AS hour_us, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2")
def arrivals_per_hour(spark, d):
    rows = events(spark, d).withColumn("hour_us", F.floor(micros(F.col("ts")) / 3_600_000_000) * 3_600_000_000)
    return ops.aggregate(rows, ["hour_us", "event_type"], n=F.count("*"))


SPAN = "CAST(epoch_us(w) AS BIGINT) AS start_us"


@entry("rate_tumbling", f"SELECT event_type, {SPAN}, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS w FROM events) GROUP BY ALL")
def rate_tumbling(spark, d):
    return ops.arrival_rate(events(spark, d), "ts", "6 hours", keys=["event_type"]).select("event_type", micros(F.col("w_start")).alias("start_us"), "n")


@entry("rate_sliding", f"SELECT event_type, {SPAN}, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 3 HOUR AS w FROM events, (VALUES (0), (1)) t(k)) GROUP BY ALL")
def rate_sliding(spark, d):
    return ops.arrival_rate(events(spark, d), "ts", "6 hours", slide="3 hours", keys=["event_type"]).select("event_type", micros(F.col("w_start")).alias("start_us"), "n")


@entry("rate_session", """WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER u < 7200000000 THEN 0 ELSE 1 END AS fresh FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS start_us, CAST(count(*) AS BIGINT) AS n FROM s GROUP BY user_id, session""")
def rate_session(spark, d):
    return ops.arrival_rate(events(spark, d), "ts", "", gap="2 hours", keys=["user_id"]).select("user_id", micros(F.col("w_start")).alias("start_us"), "n")


@entry("json_theta_join", """SELECT v.event_id AS v_id, k.event_id AS k_id FROM events v JOIN events k
ON CAST(json_extract_string(v.props, '$.k') AS BIGINT) = CAST(json_extract_string(k.props, '$.k') AS BIGINT)
WHERE v.event_type = 'view' AND k.event_type = 'click' AND abs(epoch_us(v.ts) - epoch_us(k.ts)) < 21600000000""")
def json_theta_join(spark, d):
    b = execute_json(spark, d)
    return execute.probe_join(b)


def execute_json(spark, d) -> JoinQuery:
    from braidstream.plans.model import query

    b = query()
    for n, kind in (("v", "view"), ("k", "click")):
        rows = events(spark, d, kind).select(F.col("event_id").alias(f"{n}_id"), "ts", json_field(F.col("props"), "$.k").alias("tag"))
        b.relation(n, rows, "ts", [f"{n}_id", "tag"], rid=f"{n}_id", window=6 * 3600)
    return b.on("v.tag", "k.tag").select("v.v_id", "k.k_id").build()


@entry("udf_theta_join", """SELECT e.event_id AS e_id, p.event_id AS p_id FROM events e JOIN events p ON e.user_id = p.user_id
WHERE e.event_type = 'error' AND p.event_type = 'purchase' AND abs(e.value - p.value) <= 5 AND abs(epoch_us(e.ts) - epoch_us(p.ts)) < 86400000000""")
def udf_theta_join(spark, d):
    """The monitoring join with its band as a Python predicate."""
    q = w.monitoring(spark, d)
    close = udf_predicate("e", "value", "p", "value", ops.close_values)
    return execute.probe_join(JoinQuery(q.relations, (equi("e", "user_id", "p", "user_id"), close), q.output))


@entry("udaf_latency_spread", "SELECT event_type, round(max(value) - min(value), 6) AS spread FROM events GROUP BY 1")
def udaf_latency_spread(spark, d):
    return events(spark, d).groupBy("event_type").agg(F.round(ops.spread("value"), 6).alias("spread"))


@entry("band_probe_range", BAND.replace("0.05", "0.5") + " AND abs(epoch_us(e.ts) - epoch_us(p.ts)) < 3600000000")
def band_probe_range(spark, d):
    """A probe join whose only predicate is a band: bins instead of all pairs."""
    windows = {"e": 3600, "p": 3600}
    q = w.event_types(spark, d, {"e": "error", "p": "purchase"}, windows, [band("e", "value", "p", "value", 0.5)])
    return execute.probe_join(q, options=execute.Options(local="range"))


@entry("key_md5_check", "SELECT CAST(sum(('0x' || substr(md5('r0L:' || event_id), 1, 8))::BIGINT % 10007) AS BIGINT) AS total FROM events")
def key_md5_check(spark, d):
    from braidstream.functions.scalar import hashed_key

    return events(spark, d).agg(F.sum(hashed_key("r0L", F.col("event_id"), 10007)).alias("total"))
