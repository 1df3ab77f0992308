"""Streams: equal to the replay, restartable, tolerant of late rows, bounded in state."""

import uuid

import pytest
from pyspark.sql import functions as F

from braidstream.operators import execute
from braidstream.plans.model import equi
from braidstream.plans.tree import parse_tree
from braidstream.sources import workloads as w
from braidstream.sources.tables import load, rate, replay_stream, zoned
from braidstream.streaming import native
from braidstream.streaming.incremental import Incremental, replay_in_batches

KINDS = {"v": "view", "k": "click", "p": "purchase"}
HALF_DAY = {n: 12 * 3600 for n in KINDS}


def found(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def folder(spark, small, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    zoned(load(spark, small, "events")).orderBy("ts").coalesce(1).write.mode("overwrite").option("maxRecordsPerFile", 400).parquet(path)
    return path


def streamed(spark, small, folder):
    stream = replay_stream(spark, folder, zoned(load(spark, small, "events")).schema, 1)
    q = w.event_types(spark, small, KINDS, HALF_DAY, [equi("v", "user_id", "k", "user_id"), equi("k", "user_id", "p", "user_id")])
    return q.with_frames({n: stream.select(F.col("event_id").alias(f"{n}_id"), "user_id", "value", "ts", "event_type") for n in KINDS})


def run(spark, df, tmp_path, name):
    query = df.writeStream.format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    query.awaitTermination()
    return found(spark.table(name))


@pytest.mark.parametrize("tree", ["(v k p)", "((v k) p)", "(v (k p))"])
def test_batches_equal_replay(spark, small, tree):
    q = w.funnel(spark, small)
    assert found(replay_in_batches(q, parse_tree(tree), 4, delay_s=3600)) == found(execute.probe_join(q))


@pytest.mark.parametrize("tree", ["(v k p)", "((v k) p)"])
def test_batches_equal_replay_without_equality(spark, small, tree):
    q = w.theta3(spark, small)
    want = found(execute.probe_join(q))
    assert want and found(replay_in_batches(q, parse_tree(tree), 3, delay_s=7200)) == want


@pytest.mark.parametrize("late", ["stored", "probes"])
@pytest.mark.parametrize("tree", ["(v k p)", "(v (k p))"])
def test_repeated_batches_change_nothing(spark, small, tree, late):
    """Every batch is processed twice, the second time by a new object; rows come out of order."""
    q = w.funnel(spark, small)
    assert found(replay_in_batches(q, parse_tree(tree), 3, delay_s=3600, late=late, repeat=(0, 1, 2))) == found(execute.probe_join(q))


def test_probes_kept_for_late_rows_without_equality(spark, small):
    q = w.theta3(spark, small)
    assert found(replay_in_batches(q, parse_tree("(v k p)"), 3, delay_s=7200, late="probes")) == found(execute.probe_join(q))


def test_incremental_stream_and_restart(spark, small, folder, tmp_path):
    q, want = streamed(spark, small, folder), found(execute.probe_join(w.funnel(spark, small)))
    inc = Incremental(spark, q, parse_tree("((v k) p)"), str(tmp_path / "run"), 3600)
    frames = {n: q.relation(n).df for n in q.names}
    inc.start(frames).awaitTermination()
    assert found(inc.results()) == want and inc.dropped == 0
    again = Incremental(spark, q, parse_tree("((v k) p)"), str(tmp_path / "run"), 3600)
    again.start(frames).awaitTermination()  # a new object over the same folder, nothing new
    assert found(again.results()) == want


def pair(spark, window=100):
    from braidstream.plans.model import query

    def rows(n, *data):
        return spark.createDataFrame(list(data), f"{n}_id int, k int, s long")

    b = query()
    for n in ("a", "b"):
        b.relation(n, rows(n, (0, 0, 0)), "timestamp_seconds(s)", [f"{n}_id", "k"], rid=f"{n}_id", window=window)
    return b.on("a.k", "b.k").select("a.a_id", "b.b_id").build(), rows


@pytest.mark.parametrize("late", ["stored", "probes"])
def test_a_repeated_batch_has_the_first_watermark(spark, tmp_path, late):
    """Delay zero: the first attempt's own rows must not make the second attempt's rows late."""
    q, rows = pair(spark)
    path = str(tmp_path / uuid.uuid4().hex)
    inc = Incremental(spark, q, parse_tree("(a b)"), path, late=late)
    inc.step(0, {"a": rows("a", (1, 1, 10)), "b": rows("b", (1, 1, 11))})
    second = {"a": rows("a", (2, 2, 20), (3, 3, 30)), "b": rows("b", (2, 2, 21), (3, 3, 31))}
    inc.step(1, second)
    assert found(inc.results()) == [(1, 1), (2, 2), (3, 3)] and inc.dropped == 0
    inc.step(1, second)
    assert found(inc.results()) == [(1, 1), (2, 2), (3, 3)] and inc.dropped == 0
    other = Incremental(spark, q, parse_tree("(a b)"), path, late=late)
    other.step(1, second)
    assert found(other.results()) == [(1, 1), (2, 2), (3, 3)] and other.dropped == 0
    other.step(2, {"a": rows("a", (4, 9, 5), (5, 5, 40)), "b": rows("b", (5, 5, 41))})  # 5 is older than the watermark 30
    assert found(other.results()) == [(1, 1), (2, 2), (3, 3), (5, 5)] and other.dropped == 1


@pytest.mark.parametrize("late", ["stored", "probes"])
@pytest.mark.parametrize("restart", [False, True])
def test_late_rows_within_and_beyond_the_delay(spark, tmp_path, late, restart):
    q, rows = pair(spark)
    path = str(tmp_path / uuid.uuid4().hex)
    inc = Incremental(spark, q, parse_tree("(a b)"), path, delay_s=10, late=late)

    def step(number, deltas):
        nonlocal inc
        if restart:
            inc = Incremental(spark, q, parse_tree("(a b)"), path, delay_s=10, late=late)
        inc.step(number, deltas)

    step(0, {"a": rows("a", (1, 1, 50)), "b": rows("b", (1, 9, 50))})
    step(1, {"a": rows("a", (2, 8, 60)), "b": rows("b", (2, 1, 45), (3, 1, 30))})  # 5 s late, and 20 s late
    assert found(inc.results()) == [(1, 2)]
    assert inc.dropped == 1
    step(2, {"a": rows("a", (3, 7, 1000)), "b": rows("b", (4, 7, 1001))})
    assert found(inc.results()) == [(1, 2), (3, 4)]
    step(3, {"a": rows("a", (4, 7, 1002)), "b": rows("b", (5, 6, 1003))})
    assert found(inc.results()) == [(1, 2), (3, 4), (4, 4)]
    assert {b for n, b in inc.retained() if n in ("a", "b")} == {2, 3}  # the others are out of every window: deleted
    step(3, {"a": rows("a", (4, 7, 1002)), "b": rows("b", (5, 6, 1003))})
    assert found(inc.results()) == [(1, 2), (3, 4), (4, 4)] and inc.dropped == 1


def test_native_cascade(spark, small, folder, tmp_path):
    q = streamed(spark, small, folder)
    out = run(spark, native.stream_cascade(q, ["v", "k", "p"], "1 day"), tmp_path, "cascade")
    assert out == found(execute.probe_join(w.funnel(spark, small)))
    with pytest.raises(ValueError):
        native.stream_cascade(q.with_windows({"v": None}), ["v", "k", "p"])


def test_native_cascade_without_equality(spark, small, folder, tmp_path):
    from braidstream.plans.model import JoinQuery, theta

    q = streamed(spark, small, folder).with_windows({"v": 1200, "k": 1200})
    two = JoinQuery(q.relations[:2], (theta("v", "k", "v.value < k.value"),), (("v", "v_id"), ("k", "k_id")))
    batch = w.event_types(spark, small, {"v": "view", "k": "click"}, {"v": 1200, "k": 1200}, [theta("v", "k", "v.value < k.value")])
    assert run(spark, native.stream_cascade(two, ["v", "k"], "1 day", tasks=3), tmp_path, "theta") == found(execute.probe_join(batch))


def test_colocated_operator(spark, small, folder, tmp_path):
    stream = replay_stream(spark, folder, zoned(load(spark, small, "events")).schema, 1).withWatermark("ts", "1 day")
    name = F.element_at(F.create_map(*[F.lit(x) for n, k in KINDS.items() for x in (k, n)]), F.col("event_type"))
    rows = stream.filter(F.col("event_type").isin(*KINDS.values())).select("user_id", name.alias("relation"), F.unix_micros("ts").alias("at"), F.col("event_id").alias("rid"), "value", "ts")
    out = run(spark, native.colocated_join(rows, "user_id", HALF_DAY), tmp_path, "colocated")
    want = found(execute.probe_join(w.funnel(spark, small)))
    assert out == want
    values = {r["event_id"]: r["value"] for r in load(spark, small, "events").select("event_id", "value").collect()}
    lower = lambda rows, met: rows["v_value"] < rows["k_value"] if {"v", "k"} <= met else rows.index == rows.index
    some = native.colocated_join(rows, "user_id", HALF_DAY, lower, {"value": "double"}, {"v": ["v", "k", "p"], "k": ["k", "v", "p"], "p": ["p", "k", "v"]})
    assert run(spark, some, tmp_path, "colocated_some") == [r for r in want if values[r[0]] < values[r[1]]]


def test_dedupe_and_rate(spark, small, folder, tmp_path):
    stream = replay_stream(spark, folder, zoned(load(spark, small, "events")).schema, 2)
    twice = stream.unionByName(stream)
    out = run(spark, native.dedupe(twice, ["event_id"], "ts", "1 day").select("event_id"), tmp_path, "dedupe")
    assert len(out) == 1000
    assert rate(spark, 5).isStreaming and native.with_delay(rate(spark, 5), "timestamp", "5 seconds").isStreaming


def test_facts_are_counted_from_files_where_observations_are_lost(spark, tmp_path, monkeypatch):
    """A plan that drops the observing node as empty must not lose watermarks, late rows or partitions."""
    from braidstream.streaming import incremental

    monkeypatch.setattr(incremental, "observed", lambda seen, *fields: None)
    q, rows = pair(spark)
    inc = Incremental(spark, q, parse_tree("(a b)"), str(tmp_path / uuid.uuid4().hex), delay_s=10)
    inc.step(0, {"a": rows("a", (1, 1, 50)), "b": rows("b", (1, 9, 50))})
    report = inc.step(1, {"a": rows("a", (2, 8, 60)), "b": rows("b", (2, 1, 45), (3, 1, 30))})
    assert found(inc.results()) == [(1, 2)] and inc.dropped == 1 and report.results == 1
    assert inc.retained() >= {("a", 0), ("a", 1), ("b", 0), ("b", 1)}
