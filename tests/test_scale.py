"""What larger tables need: no broadcasts by file size, no comparisons of all pairs, no hash tables of whole inputs."""

import random
from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from braidstream.operators import baselines, execute, local_join, measures, similarity, sweep
from braidstream.plans.catalog import QUERIES
from braidstream.plans.model import Predicate, query
from braidstream.plans.probe_order import given_orders
from braidstream.plans.tree import flat_tree, left_deep, parse_tree
from braidstream.sources import workloads as w
from braidstream.sources.tables import load


@pytest.fixture
def counted(spark, monkeypatch):
    """The plans of all counts that a query runs."""
    frame, plans = type(spark.range(1)), []

    def count(self, f=frame.count):
        plans.append(self._jdf.queryExecution().executedPlan().toString())
        return f(self)

    monkeypatch.setattr(frame, "count", count)
    return plans


def test_replicated_tables_are_not_broadcast_by_the_size_of_their_files(spark, small, counted):
    df = QUERIES["q3_scale_factors"](spark, small)
    plans = [*counted, df._jdf.queryExecution().executedPlan().toString()]
    assert any("SortMergeJoin" in p for p in plans)
    assert not any("Broadcast" in p for p in plans)


@pytest.mark.parametrize("name", ["local_join_nested", "biclique_theta_random"])
def test_nested_joins_keep_rows_by_window_and_equality(spark, small, name):
    """Only rows of one block of a task are compared: in the plan the keys of every such join are task, bin and block."""
    plan = QUERIES[name](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in plan.splitlines() if "Join Inner" in line]
    assert joins and all("_probe_bin" in j and "_probe_block" in j for j in joins)


@pytest.mark.parametrize("windowed", [True, False])
def test_nested_joins_compare_as_many_pairs_as_are_equal(spark, monkeypatch, windowed):
    """Without the last check of the equality, what is left are the pairs that a nested join compares; nulls meet nothing."""
    b = query()
    for n in ("a", "b"):
        rows = [(i, i // 2, i) for i in range(1000)] + [(1000 + i, None, i) for i in range(50)]
        b.relation(n, spark.createDataFrame(rows, f"{n}_id int, k int, s long"), "timestamp_seconds(s)", [f"{n}_id", "k"], rid=f"{n}_id", window=5000 if windowed else None)
    q = b.on("a.k", "b.k").select("a.a_id", "b.b_id").build()
    assert execute.probe_join(q, options=execute.Options(local="nested", tasks=3)).count() == 2000
    monkeypatch.setattr(local_join, "residual", lambda p: F.lit(True))
    assert execute.probe_join(q, options=execute.Options(local="nested", tasks=3)).count() == 2000


@pytest.mark.parametrize("name", ["biclique_theta_random", "windowed_theta3"])
def test_partial_results_go_to_one_bin(spark, small, name):
    """Stored rows lie in two bins, so that partial results, of which there can be far more, are not doubled."""
    plan = QUERIES[name](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    doubled = [line for line in plan.splitlines() if "Generate explode" in line and "_bin" in line]
    assert doubled and all("_time_bin" in line for line in doubled)


def test_partial_results_of_time_bins_are_not_shuffled(spark, small):
    """A chain shuffles its first relation and the stores; a partial result is extended where it was made."""
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = QUERIES["windowed_theta3"](spark, small)
        plan = df._jdf.queryExecution().executedPlan().toString()
        rows = sorted(df.collect())
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert plan.count("SortMergeJoin") == 6 and plan.count("Exchange hashpartitioning") == 9
    assert rows == sorted(QUERIES["windowed_theta3"](spark, small).collect()) != []


@pytest.mark.parametrize("windows", [(0, 5, 20), (4, 0.000001, 9), (30, 1, 7)])
def test_bins_of_one_width_lose_nothing_and_repeat_nothing(spark, windows):
    """Windows of no length, of a microsecond and of very different length, times before 1970 and at the ends of bins."""
    b = query()
    for n, window in zip("abc", windows):
        rows = [(i, i % 5, -30 + i) for i in range(60)]
        b.relation(n, spark.createDataFrame(rows, f"{n}_id int, v int, s long"), "timestamp_seconds(s)", [f"{n}_id", "v"], rid=f"{n}_id", window=window)
    q = b.where("a", "b", "a.v <= b.v").where("b", "c", "b.v <> c.v").select("a.a_id", "b.b_id", "c.c_id").build()
    for options in (execute.Options(), execute.Options(local="nested", tasks=2)):
        assert sorted(execute.probe_join(q, options=options).collect()) == sorted(baselines.native_join(q).collect())


@pytest.mark.parametrize("values", [False, True])
def test_the_last_hop_of_time_bins_compares_blocks_first(spark, small, values):
    """With predicates that always hold, what is left are the pairs that the last hop compares: those of blocks whose values or times are near."""
    b, n = query(), 1000
    for name, window in zip("ab", (2000, 2000 if values else 10)):
        rows = [(i, float(i * 7 % n), i) for i in range(n)]
        b.relation(name, spark.createDataFrame(rows, f"{name}_id int, v double, s long"), "timestamp_seconds(s)", [f"{name}_id", "v"], rid=f"{name}_id", window=window)
    p = Predicate("a", "b", "true", "theta", band=("v", "v", 5.0) if values else None)
    q = replace(b.build(), predicates=(p,))
    a, held = (execute.store(q, x).withColumn("_part", F.lit(1)).withColumn("_at", F.col("_key")["at"]) for x in "ab")
    held = held.withColumnsRenamed({"_part": "_own", "_at": "_store_at"}).drop("_key").withColumnRenamed("_expires", "_store_expires")
    rows = local_join.by_blocks(a, held, F.col("_part") == F.col("_own"), [p], [], "_own", ("_at", "_store_at", "_store_expires"))
    assert n * 10 < rows.count() < n * (11 + 2 * local_join.BLOCK_ROWS)
    plan = QUERIES["windowed_theta3"](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    assert sum("Join Inner" in line and "_until" in line for line in plan.splitlines()) == 3


@pytest.mark.parametrize("kind, size", [("double", 1), ("double", 16), ("float", 3), ("int", 3), ("decimal(20,3)", 3)])
def test_blocks_of_near_values_lose_nothing(spark, monkeypatch, kind, size):
    """Values that round to the width of the band, nulls, infinities and values that are no number; times that tie; inner results."""
    monkeypatch.setattr(local_join, "BLOCK_ROWS", size)
    odd = {"double": [float("nan"), float("inf"), -float("inf"), -1e-17, 1e300, 5.0, 0.0], "float": [float("nan"), -1e-9, 5.0, float("inf")]}.get(kind, [5, 0, -5])
    rnd, b = random.Random(5), query()
    for name, window in zip("abc", (20, 6, 45)):
        values = [None, *odd, *[rnd.randint(-20, 20) for _ in range(45)]]
        rows = [(i, None if v is None else str(v), rnd.randint(-20, 40)) for i, v in enumerate(values)]
        df = spark.createDataFrame(rows, f"{name}_id int, w string, s long").withColumn("v", F.col("w").cast(kind))
        b.relation(name, df, "timestamp_seconds(s)", [f"{name}_id", "v"], rid=f"{name}_id", window=window)
    q = b.where("a", "b", "a.v < b.v").within("b.v", "c.v", 5).select("a.a_id", "b.b_id", "c.c_id").build()
    want = sorted(baselines.native_join(q).collect())
    assert want and sorted(execute.probe_join(q).collect()) == want
    assert sorted(execute.tree_join(q, parse_tree("(a (b c))")).collect()) == want


def test_a_sweep_over_tasks_shuffles_rows_and_not_their_copies(spark, small, monkeypatch):
    """Each plan runs once for all numbers of tasks; no probe is repeated for its copies on the way."""
    frame, probes = type(spark.range(1)), []

    def observe(self, *a, f=frame.observe):
        probes.append(self._jdf.queryExecution().optimizedPlan().toString())
        return f(self, *a)

    monkeypatch.setattr(frame, "observe", observe)
    assert len(QUERIES["q2_sweep_tasks"](spark, small).collect()) == 8
    assert len(probes) == 5 * 4 + 4 * 2 and not any("Generate explode" in p for p in probes)


@pytest.mark.parametrize("tree", [flat_tree("abc"), left_deep("abc")])
@pytest.mark.parametrize("window", [None, 15])
def test_a_sweep_over_tasks_counts_what_single_runs_count(spark, monkeypatch, tree, window):
    """Rows and copies of physical copies, for hash, merge and broadcast joins; with lists of one task each, rows are lost."""
    rnd, b = random.Random(3), query()
    for n in "abc":
        rows = [(i, rnd.choice([None, *range(6)]), rnd.randint(0, 40)) for i in range(40)]
        b.relation(n, spark.createDataFrame(rows, f"{n}_id int, k int, s long"), "timestamp_seconds(s)", [f"{n}_id", "k"], rid=f"{n}_id", window=window)
    q = b.on("a.k", "b.k").on("b.k", "c.k").select("a.a_id", "b.b_id", "c.c_id").build()
    orders = given_orders(tree, {"a": ["a", "b", "c"], "b": ["b", "c", "a"], "c": ["c", "b", "a"]}) if not tree.inner() else None
    want = [(k, *measures.metered(q, tree, k, orders=orders)) for k in (1, 3)]
    assert want[0][1] == baselines.native_join(q).count() > 0
    assert sweep.swept(q, tree, (1, 3), orders) == want
    monkeypatch.setattr(sweep, "BROADCAST_ROWS", 0)
    assert sweep.swept(q, tree, (1, 3), orders) == want
    monkeypatch.setattr(sweep, "HASH_ROWS", 0)
    assert sweep.swept(q, tree, (1, 3), orders) == want
    monkeypatch.setattr(sweep, "destinations", lambda n: F.array(F.lit(0)))
    one, three = sweep.swept(q, tree, (1, 3), orders)
    assert one == want[0] and three[1] < want[1][1]


def test_central_probing_of_large_relations_can_spill(spark, small, monkeypatch):
    q = w.q3(spark, small, filtered=True)
    few = baselines.central_join(q)
    monkeypatch.setattr(baselines, "CENTRAL_ROWS", 100)
    many = baselines.central_join(q)
    plans = [df._jdf.queryExecution().executedPlan().toString() for df in (few, many)]
    assert "ShuffledHashJoin" in plans[0] and "SortMergeJoin" in plans[1] and "ShuffledHashJoin" not in plans[1]
    assert sorted(few.collect()) == sorted(many.collect()) != []


def test_similar_vectors_count_the_links_of_all_pairs(spark, small, monkeypatch):
    """As many links as the theta join has pairs, over one block a label or many, with copies and vectors that have none."""
    vectors = load(spark, small, "embeddings").select("vec_id", "label", "embedding")
    pairs = execute.probe_join(w.vector_pairs(spark, small, 0.3)).collect()
    want = Counter(x for p in pairs for x in p)
    for rows in (50_000, 20):
        monkeypatch.setattr(similarity, "BLOCK_ROWS", rows)
        got = similarity.similar_vectors(vectors, 0.3).collect()
        assert len(got) == vectors.count() and {r.vec_id: r.n_links for r in got if r.n_links} == want
    odd = spark.createDataFrame([(1, 0, [1.0, 0.0]), (2, 0, [1.0, 0.0]), (3, 0, [0.9, 0.1]), (4, 0, None), (5, 0, [float("nan"), 1.0]), (6, 0, [0.0, 0.0]), (7, None, [1.0, 0.0]), (8, 1, [1.0, 0.0]), (9, 0, [0.0, -1.0])], "vec_id long, label int, embedding array<float>")
    assert sorted(map(tuple, similarity.similar_vectors(odd, 0.3).collect())) == [(1, 1, 2), (2, 1, 2), (3, 3, 2), (4, 4, 0), (5, 5, 0), (6, 6, 0), (7, 7, 0), (8, 8, 0), (9, 9, 0)]


@pytest.mark.parametrize("rows", [25_000, 7])
def test_similar_texts_of_two_streams_over_blocks(spark, monkeypatch, rows):
    """Two streams with the same ids, few counters and several blocks: all pairs, and no word travels with a pair."""
    monkeypatch.setattr(similarity, "BLOCK_TEXTS", rows)
    monkeypatch.setattr(similarity, "SLOTS", 8)
    a = {i: {"w%d" % (x % (20 + i)) for x in range(i, i + 10 + i % 3)} for i in range(40)}
    b = {i: s ^ {"w%d" % i, "v"} for i, s in a.items()}
    sides = [spark.createDataFrame([(i, " ".join(sorted(s)), "x") for i, s in x.items()], "doc_id long, text string, lang string") for x in (a, b)]
    got = similarity.similar_texts(*sides, 0.7)
    assert "words" not in " ".join(c for c in got.columns)
    want = {(i, j) for i, s in a.items() for j, t in b.items() if len(s & t) >= 0.7 * len(s | t)}
    assert {tuple(r) for r in got.collect()} == want != set()
    assert not any("Join" in n and "words" in n for n in got._jdf.queryExecution().executedPlan().toString().splitlines())
