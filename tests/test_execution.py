"""Executors: worked examples, boundaries, and results that do not depend on how they are made."""

import random

import pytest
from pyspark.sql import functions as F

from braidstream.functions.arrival import KEY
from braidstream.operators import baselines, execute, measures
from braidstream.operators import relational as ops
from braidstream.operators.execute import Options
from braidstream.operators.placement import TASK, place_by_key, place_random
from braidstream.plans import sql_front, topology
from braidstream.plans.model import JoinQuery, Resources, Stats, equi, query, theta
from braidstream.plans.probe_order import best_orders, given_orders, greedy_orders, worst_orders
from braidstream.plans.statistics import measure, planned, sampled_selectivity
from braidstream.plans.tree import all_chain_trees, flat_tree, left_deep, parse_tree
from braidstream.sources import tables
from braidstream.sources import workloads as w


def four(spark, windows=None):
    """A chain of four relations with hand-made arrivals in seconds."""
    windows = windows or {}
    at = "timestamp_seconds(t)"
    make = lambda rows, schema: spark.createDataFrame(rows, schema)
    b = query()
    b.relation("r", make([("r1", 2, 1), ("r2", 5, 2)], "rid string, t long, k int"), at, ["rid", "k"], window=windows.get("r"))
    b.relation("s", make([("s1", 3, 1, 1), ("s2", 6, 2, 9), ("s3", 10, 2, 1)], "sid string, t long, k int, m int"), at, ["sid", "k", "m"], window=windows.get("s"))
    b.relation("t", make([("t1", 4, 1, 1)], "tid string, t long, m int, p int"), at, ["tid", "m", "p"], window=windows.get("t"))
    b.relation("u", make([("u1", 1, 1)], "uid string, t long, p int"), at, ["uid", "p"], window=windows.get("u"))
    return b.on("r.k", "s.k").on("s.m", "t.m").on("t.p", "u.p").select("r.rid", "s.sid", "t.tid", "u.uid").build()


def found(df):
    return sorted(map(tuple, df.collect()))


BOTH = [("r1", "s1", "t1", "u1"), ("r2", "s3", "t1", "u1")]


def test_worked_example_full_history_and_windows(spark):
    assert found(execute.probe_join(four(spark))) == BOTH
    assert found(execute.probe_join(four(spark, {"r": 9, "s": 9, "t": 9, "u": 8}))) == BOTH[:1]
    assert found(baselines.native_join(four(spark, {"r": 9, "s": 9, "t": 9, "u": 8}))) == BOTH[:1]


@pytest.mark.parametrize("tree", [str(t) for t in all_chain_trees(("r", "s", "t", "u"))])
def test_every_tree_gives_the_same_rows(spark, tree):
    q = four(spark, {"r": 9, "s": 9, "t": 9, "u": 8})
    assert found(execute.tree_join(q, parse_tree(tree), options=Options(keep="inline"))) == BOTH[:1]


@pytest.mark.parametrize("local", ["auto", "hash", "merge", "broadcast", "nested", "placed"])
@pytest.mark.parametrize("orders", [greedy_orders, best_orders, worst_orders])
def test_local_join_and_order_do_not_matter(spark, local, orders):
    assert found(execute.probe_join(four(spark), options=Options(local=local, tasks=3), orders=orders)) == BOTH


@pytest.mark.parametrize("tree", ["(r s t u)", "((r s) (t u))"])
def test_copies_grow_with_tasks_unless_keyed(spark, tree):
    """Every task meets every probe where rows lie at random, one task where they lie by key; the rows are the same."""
    q, sent = four(spark), {}
    for local in ("placed", "nested", "keyed"):
        for k in (1, 3):
            if local == "keyed" and tree == "(r s t u)":
                orders = given_orders(flat_tree(q.names), {"r": ["r", "s", "t", "u"], "s": ["s", "r", "t", "u"], "t": ["t", "u", "s", "r"], "u": ["u", "t", "s", "r"]})
            else:
                orders = None
            rows, sent[local, k] = measures.metered(q, parse_tree(tree), k, local, orders)
            assert rows == 2
    assert sent["placed", 3] == 3 * sent["placed", 1] == sent["nested", 3] == 3 * sent["nested", 1]
    assert sent["keyed", 3] == sent["keyed", 1] > 0


def test_window_boundary_is_strict(spark):
    """A row exactly as old as the window is out; one microsecond younger is in."""
    def pair(gap_us):
        b = query()
        b.relation("a", spark.createDataFrame([(1, 0)], "k int, us long"), "timestamp_micros(us)", ["k"], window=1)
        b.relation("b", spark.createDataFrame([(1, gap_us)], "k int, us long"), "timestamp_micros(us)", ["k"], window=1)
        return b.on("a.k", "b.k").build()

    assert execute.probe_join(pair(1_000_000)).count() == 0
    assert execute.probe_join(pair(999_999)).count() == 1


def test_ties_make_one_result(spark):
    b = query()
    for n in ("a", "b", "c"):
        b.relation(n, spark.createDataFrame([(1, 7), (1, 7)], "k int, us long").withColumn("id", F.monotonically_increasing_id()), "timestamp_micros(us)", ["k"], rid="id", window=5)
    q = b.on("a.k", "b.k").on("b.k", "c.k").build()
    assert execute.probe_join(q).count() == 8


def test_zero_window_null_keys_and_empty_relation(spark):
    def pair(rows, window=None):
        b = query()
        b.relation("a", spark.createDataFrame(rows, "k int, us long"), "timestamp_micros(us)", ["k"], window=window)
        b.relation("b", spark.createDataFrame([(1, 5), (None, 6)], "k int, us long"), "timestamp_micros(us)", ["k"], window=window)
        return b.on("a.k", "b.k").build()

    assert execute.probe_join(pair([(1, 5)], window=0)).count() == 0
    for local in ("auto", "nested"):
        assert execute.probe_join(pair([(1, 1), (None, 2)]), options=Options(local=local)).count() == 1
    assert execute.probe_join(pair([])).count() == 0


def test_golden_chain_counts(spark):
    d = "/root/testdata/sf0.01"
    q = w.q3(spark, d)
    counts = {r["anchor"]: r["n"] for r in measures.chain_counts(q).collect()}
    assert counts == {"c": 7530, "o": 25383, "l": 27087}


def test_observed_partials(spark, small):
    q = w.q3(spark, small)
    node = flat_tree(q.names)
    frames = execute.frames_of(q, node, None, None, Options())
    order = execute.chosen_orders(node, execute.even_stats(q), Resources(1), None)[node.children[0]]
    rows, seen = execute.observed_chain(q, frames, order)
    tables.consume(rows)
    assert seen[0].get["partials"] == 150


def test_random_theta_queries_equal_the_definition(spark):
    rnd = random.Random(5)
    for _ in range(3):
        b = query()
        for n in ("a", "b", "c"):
            rows = [(i, rnd.randint(0, 20), rnd.randint(0, 50)) for i in range(25)]
            b.relation(n, spark.createDataFrame(rows, f"{n}_id int, v int, s long"), "timestamp_seconds(s)", [f"{n}_id", "v"], rid=f"{n}_id", window=rnd.choice([None, 5, 20]))
        q = b.where("a", "b", "a.v < b.v").within("b.v", "c.v", 2).build()
        want = found(baselines.native_join(q))
        for run in (execute.probe_join(q), execute.probe_join(q, options=Options(local="nested", tasks=2)), execute.probe_join(q, options=Options(local="range")), execute.tree_join(q, left_deep(q.names)), baselines.hypercube_join(q, {"a": 2, "b": 2, "c": 1})):
            assert found(run) == want


@pytest.mark.parametrize("windows", [(1, 1, 1), (5, 20, 3), (0.5, 7, 50)])
def test_time_bins_lose_nothing(spark, windows):
    rnd = random.Random(9)
    b = query()
    for n, window in zip(("a", "b", "c"), windows):
        rows = [(i, rnd.randint(0, 20), rnd.randint(-30, 50)) for i in range(40)]
        b.relation(n, spark.createDataFrame(rows, f"{n}_id int, v int, s long"), "timestamp_seconds(s)", [f"{n}_id", "v"], rid=f"{n}_id", window=window)
    q = b.where("a", "b", "a.v < b.v").where("b", "c", "b.v <> c.v").build()
    assert execute.chosen_local(q, ("a",), flat_tree(q.names).children[1], "auto") == "time"
    want = found(baselines.native_join(q))
    assert want and found(execute.probe_join(q)) == want
    assert found(execute.tree_join(q, left_deep(q.names), options=Options(keep="inline"))) == want


def test_random_placement_is_immune_to_skew(spark):
    rows = spark.range(10_000).withColumn("k", F.lit(1))
    sizes = [r["count"] for r in place_random(rows, F.col("id"), 4).groupBy(TASK).count().collect()]
    assert len(sizes) == 4 and max(sizes) < 1.1 * 2500
    assert place_by_key(rows, ["k"], 4).select(TASK).distinct().count() == 1


def test_hypercube_cells_are_disjoint_and_shares_minimal(spark, small):
    q = w.q3(spark, small)
    assert found(baselines.hypercube_join(q, {"c": 1, "o": 2, "l": 3})) == found(baselines.native_join(q))
    shares = baselines.choose_shares(8, {"a": 100.0, "b": 1.0})
    assert shares == {"a": 8, "b": 1}
    six = baselines.choose_shares(64, {n: 1e6 for n in "abcdef"})
    assert sorted(six.values()) == [2] * 6
    assert baselines.key_classes(q) == [frozenset({("c", "c_custkey"), ("o", "o_custkey")}), frozenset({("l", "l_orderkey"), ("o", "o_orderkey")})]
    assert found(baselines.hypercube_join(q, [2, 3])) == found(baselines.native_join(q))
    assert found(baselines.hypercube_copies(q, [2, 3]).select("relation", "copies")) == [("c", 450), ("l", 12000), ("o", 1500)]


def test_refusals(spark):
    with pytest.raises(ValueError):
        ops.cross(spark.range(10), spark.range(10), 50)
    from braidstream.operators.local_join import refuse_if_quadratic

    with pytest.raises(ValueError):
        refuse_if_quadratic(1e8, 1e8)
    q = four(spark)
    huge = Stats({n: 1e9 for n in q.names}, {})
    with pytest.raises(ValueError):
        execute.probe_join(q, huge, options=Options(local="nested"))


def test_a_hop_without_an_equality_is_counted_and_refused(spark, monkeypatch):
    """The guard holds without statistics, for the default local join, and only where nothing can be binned."""
    from braidstream.operators import local_join

    q = four(spark)
    free = JoinQuery(q.relations[:2], (theta("r", "s", "r.k < s.k"),), (("r", "rid"), ("s", "sid")))
    assert execute.probe_join(free).count() == 0 + len([1 for r, k in (("r1", 1), ("r2", 2)) for s, m in (("s1", 1), ("s2", 2), ("s3", 2)) if k < m])
    monkeypatch.setattr(local_join, "MOST_COMPARISONS", 5)
    with pytest.raises(ValueError, match="nested loop"):
        execute.probe_join(free)
    assert execute.probe_join(free.with_windows({"r": 100, "s": 100})).count() == 2  # time bins
    assert found(execute.probe_join(q)) == BOTH  # equalities


def test_default_orders_follow_the_plan_statistics(spark, small):
    q = w.q5(spark, small)
    stats = planned(q)
    assert stats.size["l"] > stats.size["o"] > stats.size["c"] > stats.size["r"]
    orders = {str(a): " ".join(map(str, o)) for a, o in greedy_orders(flat_tree(q.names), stats, Resources(1)).items()}
    assert orders["c"].startswith("c o") and orders["l"].startswith("l o")


def test_scaled_copies_join_among_themselves(spark, small):
    keys = {"c": ["c_custkey"], "o": ["o_orderkey", "o_custkey"], "l": ["l_orderkey"]}
    q = w.q3(spark, small)
    assert execute.probe_join(w.scaled(q, 3, keys)).count() == 3 * execute.probe_join(q).count()


def test_similar_texts_equal_brute_force(spark):
    """Random word sets against all pairs; a word in every text is no obstacle."""
    from braidstream.operators.similarity import similar_texts

    rnd = random.Random(5)
    texts = [" ".join({"all", *(rnd.choice("abcdefghij") * rnd.randint(1, 2) for _ in range(rnd.randint(0, 8)))}) for _ in range(60)]
    rows = spark.createDataFrame([(i, t, "x" if i % 4 else "y") for i, t in enumerate([*texts, "", None])], "doc_id long, text string, lang string")
    sets = [set(t.split()) for t in texts]
    want = sorted((i, j) for i, a in enumerate(sets) for j, b in enumerate(sets) if (i % 4 == 0) == (j % 4 == 0) and len(a & b) >= 0.6 * len(a | b))
    assert found(similar_texts(rows, rows, 0.6)) == want


def test_spans_of_different_keys_never_meet(spark):
    a = spark.createDataFrame([(1, "x", 0, 10), (2, "y", 5, 8), (3, None, 0, 9)], "a long, ak string, af long, at long")
    b = spark.createDataFrame([(1, "x", 10, 30), (2, "y", 9, 12), (3, "x", 3, 4), (4, None, 0, 9)], "b long, bk string, bf long, bt long")
    assert found(ops.overlap_join(a, b, ("af", "at"), ("bf", "bt"), 4, [("ak", "bk")]).select("a", "b")) == [(1, 1), (1, 3)]


def test_latency_box(spark):
    rows = spark.range(101).selectExpr("0L AS a", "id * 1000000 AS b")
    assert tuple(measures.latency(rows, "a", "b").first()) == (2.5, 25.0, 50.0, 75.0, 97.5, 50.0)


def test_measured_statistics(spark, small):
    q = w.q3(spark, small)
    stats = measure(q)
    assert stats.size == {"c": 150, "o": 1500, "l": 6000}
    assert stats.between("o", "l") == pytest.approx(1 / 1500)
    rough = measure(q, approximate=True)
    assert rough.between("o", "l") == pytest.approx(1 / 1500, rel=0.1)
    bandq = w.monitoring(spark, small)
    assert 0 < sampled_selectivity(bandq, bandq.predicates[1]) < 1


def test_topology_text(spark):
    q = four(spark)
    text = topology.explain(q, parse_tree("((r s) (t u))"), execute.even_stats(q))
    assert "store  operator:(r s) -> store:(r s)" in text and "s.m = t.m" in text


def test_topology_of_a_triangle(spark):
    """A hop tests every predicate between its target and what is already joined."""
    b = query()
    for n in ("r", "s", "t"):
        b.relation(n, spark.range(1).selectExpr("id", "id AS k"), "timestamp_micros(id)", ["id", "k"])
    q = b.on("r.k", "s.k").on("r.id", "t.id").on("s.k", "t.k").build()
    edges = topology.compile_plan(q, flat_tree(q.names), execute.even_stats(q))
    probes = {(e.source, e.target): e.predicates for e in edges if e.role == "probe"}
    assert probes["input:r", "store:s"] == "r.k = s.k"
    assert probes["store:s", "store:t"] == "r.id = t.id AND s.k = t.k"
    assert sum(e.role == "store" for e in edges) == 3
    assert found(execute.probe_join(q)) == found(baselines.native_join(q))


def test_chain_size_without_results(spark, small):
    q = w.chain(spark, small, [3, 3])
    assert measures.chain_size(q).first()["n"] == baselines.native_join(q).count()


def test_sql_front_end(spark, small):
    sources = {"ev": sql_front.Source(tables.load(spark, small, "events"), "ts", "event_id")}
    q = sql_front.parse(
        "SELECT a.event_id, b.event_id FROM ev a [HOURS 2], ev AS b [MINUTES 60] WHERE a.event_type = 'view' AND b.event_type = 'click' AND a.value BETWEEN 1 AND 90 AND a.user_id = b.user_id",
        sources,
    )
    assert q.relation("a").window == 7200 and q.relation("b").window == 3600
    assert q.relation("a").where == "(event_type = 'view') AND (value BETWEEN 1 AND 90)"
    assert q.predicates == (equi("a", "user_id", "b", "user_id"),)
    for bad in ("SELECT 1", "SELECT a.x FROM nowhere a, ev b WHERE a.x = b.x", "SELECT a.x FROM ev a [YEARS 2], ev b"):
        with pytest.raises(ValueError):
            sql_front.parse(bad, sources)


def test_files_in_and_out(spark, small, tmp_path):
    rows = tables.load(spark, small, "nation")
    schema = "n_nationkey int, n_name string, n_regionkey int"
    for fmt in ("csv", "json", "parquet"):
        tables.save_as(rows, fmt, f"{tmp_path}/{fmt}")
        assert found(tables.load_as(spark, fmt, f"{tmp_path}/{fmt}", schema)) == found(rows)
    tables.upsert_batch(spark.range(3), f"{tmp_path}/sink", 1)
    tables.upsert_batch(spark.range(5), f"{tmp_path}/sink", 2)
    tables.upsert_batch(spark.range(4), f"{tmp_path}/sink", 2)
    assert spark.read.parquet(f"{tmp_path}/sink").count() == 7


def test_theta_query_with_cross_step(spark):
    """An order may pass a pair without a predicate."""
    q = four(spark)
    free = JoinQuery(q.relations[:3], (theta("r", "s", "r.k = s.k"), theta("r", "t", "r.k < t.m + 1")), ())
    assert found(execute.probe_join(free)) == found(baselines.native_join(free))


def test_keys_are_total(spark):
    rows = execute.store(four(spark), "s")
    assert rows.select(KEY).distinct().count() == 3
