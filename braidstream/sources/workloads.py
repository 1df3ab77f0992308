"""The experiment workloads on the given tables; each returns a ``JoinQuery`` that any executor can run.

Tables without a time get a synthetic arrival: 1995-01-01 plus the key in days (or minutes).
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from braidstream.functions.scalar import cosine, hashed_key, jaccard, tokens
from braidstream.plans.model import JoinQuery, Predicate, band, equi, flat, query, theta
from braidstream.sources.tables import load

EVENT_KINDS = ("signup", "view", "click", "purchase", "error")


def by_key(key: str, unit: str = "DAY") -> str:
    return f"timestampadd({unit}, cast({key} AS INT), TIMESTAMP_NTZ '1995-01-01 00:00:00')"


LINE_ID = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]


def q3(spark: SparkSession, sf_dir: str, filtered: bool = False, priced: bool = False) -> JoinQuery:
    """customer - orders - lineitem, a chain; ``filtered`` adds the segment and date selections."""
    t = {n: load(spark, sf_dir, n) for n in ("customer", "orders", "lineitem")}
    price = ["l_extendedprice", "l_discount"] if priced else []
    cut = "TIMESTAMP_NTZ '1998-03-15 00:00:00'"
    b = query()
    b.relation("c", t["customer"], by_key("c_custkey"), ["c_custkey"], rid="c_custkey", where="c_mktsegment = 'BUILDING'" if filtered else None)
    b.relation("o", t["orders"], "o_orderdate", ["o_orderkey", "o_custkey"], rid="o_orderkey", where=f"o_orderdate < {cut}" if filtered else None)
    b.relation("l", t["lineitem"], "l_shipdate", [*LINE_ID, *price], where=f"l_shipdate > {cut}" if filtered else None)
    b.on("c.c_custkey", "o.o_custkey").on("o.o_orderkey", "l.l_orderkey")
    return b.select("c.c_custkey", "o.o_orderkey", "l.l_partkey", "l.l_suppkey", "l.l_linenumber", *[f"l.{c}" for c in price]).build()


def scaled(q: JoinQuery, factor: int, keys: dict[str, list[str]]) -> JoinQuery:
    """The query over ``factor`` copies of every relation whose keys are moved apart, so copies join among themselves only.

    Keys are whole numbers; copy i has the key times ``factor`` plus i. Arrivals stay those of the original.
    """

    def copied(r) -> DataFrame:
        at = r.df.withColumn("_arrival", F.expr(r.arrival)).withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))))
        return at.withColumns({k: F.col(k) * factor + F.col("_copy") for k in keys.get(r.name, [])}).drop("_copy")

    return replace(q, relations=tuple(replace(r, df=copied(r), arrival="_arrival") for r in q.relations))


def two_way(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """orders - lineitem."""
    b = query()
    b.relation("o", load(spark, sf_dir, "orders"), "o_orderdate", ["o_orderkey"], rid="o_orderkey")
    b.relation("l", load(spark, sf_dir, "lineitem"), "l_shipdate", LINE_ID)
    return b.on("o.o_orderkey", "l.l_orderkey").select("o.o_orderkey", "l.l_partkey", "l.l_suppkey", "l.l_linenumber").build()


def partsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of part and supplier that were ever shipped, with the earliest shipping."""
    pairs = load(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey"))
    return pairs.agg(F.min("l_shipdate").alias("ps_arrival"), F.min("l_extendedprice").alias("ps_cost"))


def q2(spark: SparkSession, sf_dir: str, filtered: bool = False) -> JoinQuery:
    """part - partsupp - supplier - nation - region, a chain of five."""
    t = {n: load(spark, sf_dir, n) for n in ("part", "supplier", "nation", "region")}
    b = query()
    b.relation("p", t["part"], by_key("p_partkey"), ["p_partkey"], rid="p_partkey", where="p_size = 15" if filtered else None)
    b.relation("ps", partsupp(spark, sf_dir), "ps_arrival", ["ps_partkey", "ps_suppkey", "ps_cost"])
    b.relation("s", t["supplier"], by_key("s_suppkey"), ["s_suppkey", "s_nationkey"], rid="s_suppkey")
    b.relation("n", t["nation"], by_key("n_nationkey"), ["n_nationkey", "n_name", "n_regionkey"], rid="n_nationkey")
    b.relation("r", t["region"], by_key("r_regionkey"), ["r_regionkey", "r_name"], rid="r_regionkey", where="r_name = 'EUROPE'" if filtered else None)
    b.on("p.p_partkey", "ps.ps_partkey").on("ps.ps_suppkey", "s.s_suppkey").on("s.s_nationkey", "n.n_nationkey").on("n.n_regionkey", "r.r_regionkey")
    return b.select("p.p_partkey", "s.s_suppkey", "n.n_name", "r.r_name", "ps.ps_cost").build()


def q5(spark: SparkSession, sf_dir: str, priced: bool = False) -> JoinQuery:
    """customer, orders, lineitem, supplier, nation, region: cyclic, customer and supplier share a nation."""
    t = {n: load(spark, sf_dir, n) for n in ("customer", "orders", "lineitem", "supplier", "nation", "region")}
    price = ["l_extendedprice", "l_discount"] if priced else []
    b = query()
    b.relation("c", t["customer"], by_key("c_custkey"), ["c_custkey", "c_nationkey"], rid="c_custkey")
    b.relation("o", t["orders"], "o_orderdate", ["o_orderkey", "o_custkey"], rid="o_orderkey")
    b.relation("l", t["lineitem"], "l_shipdate", [*LINE_ID, *price])
    b.relation("s", t["supplier"], by_key("s_suppkey"), ["s_suppkey", "s_nationkey"], rid="s_suppkey")
    b.relation("n", t["nation"], by_key("n_nationkey"), ["n_nationkey", "n_name", "n_regionkey"], rid="n_nationkey")
    b.relation("r", t["region"], by_key("r_regionkey"), ["r_regionkey"], rid="r_regionkey")
    b.on("c.c_custkey", "o.o_custkey").on("o.o_orderkey", "l.l_orderkey").on("l.l_suppkey", "s.s_suppkey")
    b.on("c.c_nationkey", "s.s_nationkey").on("s.s_nationkey", "n.n_nationkey").on("n.n_regionkey", "r.r_regionkey")
    return b.select("c.c_custkey", "o.o_orderkey", "l.l_linenumber", "l.l_partkey", "s.s_suppkey", "n.n_name", *[f"l.{c}" for c in price]).build()


def chain(spark: SparkSession, sf_dir: str, fanouts: list[float], rows: int | None = None, windows: dict[str, float] | None = None) -> JoinQuery:
    """Copies of ``events`` in a chain; edge i joins hashed keys over a domain of rows / fanout."""
    events = load(spark, sf_dir, "events")
    rows = rows or events.count()
    names = [f"r{i}" for i in range(len(fanouts) + 1)]
    b = query()
    for i, name in enumerate(names):
        keys = {}
        if i:
            keys["lk"] = hashed_key(f"r{i}L", F.col("event_id"), int(rows / fanouts[i - 1]))
        if i < len(fanouts):
            keys["rk"] = hashed_key(f"r{i}R", F.col("event_id"), int(rows / fanouts[i]))
        df = events.select(F.col("event_id").alias(f"id{i}"), "ts", *[c.alias(k) for k, c in keys.items()])
        b.relation(name, df, "ts", [f"id{i}", *keys], rid=f"id{i}", window=(windows or {}).get(name))
    for i in range(len(fanouts)):
        b.on(f"r{i}.rk", f"r{i + 1}.lk")
    return b.select(*[f"r{i}.id{i}" for i in range(len(names))]).build()


def event_types(spark: SparkSession, sf_dir: str, kinds: dict[str, str], windows: dict[str, float | None], predicates: list[Predicate], columns=("event_id", "user_id", "value")) -> JoinQuery:
    """Streams of ``events`` by type; ``kinds`` maps a relation's name to its type."""
    events = load(spark, sf_dir, "events")
    b = query()
    for name, kind in kinds.items():
        df = events.select(*[F.col(c).alias(c if c != "event_id" else f"{name}_id") for c in columns], "ts", "event_type")
        own = [c if c != "event_id" else f"{name}_id" for c in columns]
        b.relation(name, df, "ts", own, rid=f"{name}_id", window=windows.get(name), where=f"event_type = '{kind}'")
    q = b.select(*[f"{n}.{n}_id" for n in kinds]).build()
    return JoinQuery(q.relations, tuple(predicates), q.output)


HOUR = 3600


def funnel(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """view - click - purchase of one user within twelve hours."""
    w = {n: 12 * HOUR for n in ("v", "k", "p")}
    return event_types(spark, sf_dir, {"v": "view", "k": "click", "p": "purchase"}, w, [equi("v", "user_id", "k", "user_id"), equi("k", "user_id", "p", "user_id")])


def theta3(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """An inequality and a band with windows of different size."""
    w = {"v": 2 * HOUR, "k": HOUR, "p": 3 * HOUR}
    return event_types(spark, sf_dir, {"v": "view", "k": "click", "p": "purchase"}, w, [theta("v", "k", "v.value < k.value", "inequality"), band("k", "value", "p", "value", 5)])


def funnel4(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """signup - view - click - purchase of one user, windows of a day and of two."""
    w = {"g": 48 * HOUR, "v": 24 * HOUR, "k": 24 * HOUR, "p": 24 * HOUR}
    kinds = {"g": "signup", "v": "view", "k": "click", "p": "purchase"}
    return event_types(spark, sf_dir, kinds, w, [equi("g", "user_id", "v", "user_id"), equi("v", "user_id", "k", "user_id"), equi("k", "user_id", "p", "user_id")])


def monitoring(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """Errors near purchases of the same user with close values, within a day."""
    w = {"e": 24 * HOUR, "p": 24 * HOUR}
    return event_types(spark, sf_dir, {"e": "error", "p": "purchase"}, w, [equi("e", "user_id", "p", "user_id"), band("e", "value", "p", "value", 5)])


def text_pairs(spark: SparkSession, sf_dir: str, threshold: float = 0.5) -> JoinQuery:
    """Two streams of texts, the first ten sources and the others, similar by word sets, same language.

    As a plain theta join; ``operators.similarity`` has the prefix filter for large inputs.
    """
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", tokens(F.col("text")).alias("words"))
    b = query()
    for name, sources in (("a", "length(source) = 4"), ("b", "length(source) > 4")):
        df = docs.filter(sources).select(F.col("doc_id").alias(f"{name}_id"), "lang", "words")
        b.relation(name, df, by_key(f"{name}_id", "MINUTE"), [f"{name}_id", "lang", "words"], rid=f"{name}_id")
    q = b.select("a.a_id", "b.b_id").build()
    similar = Predicate("a", "b", f"jaccard(a.words, b.words) >= {threshold}", "similarity", udf=lambda: jaccard(F.col(flat("a", "words")), F.col(flat("b", "words"))) >= threshold)
    return JoinQuery(q.relations, (equi("a", "lang", "b", "lang"), similar), q.output)


def vector_pairs(spark: SparkSession, sf_dir: str, threshold: float) -> JoinQuery:
    """Pairs of vectors with one label and a cosine of at least ``threshold``, each pair once."""
    vectors = load(spark, sf_dir, "embeddings")
    b = query()
    for name in ("a", "b"):
        df = vectors.select(F.col("vec_id").alias(f"{name}_id"), "label", "embedding")
        b.relation(name, df, by_key(f"{name}_id", "MINUTE"), [f"{name}_id", "label", "embedding"], rid=f"{name}_id")
    q = b.select("a.a_id", "b.b_id").build()
    close = Predicate("a", "b", f"cosine(a.embedding, b.embedding) >= {threshold}", "similarity", udf=lambda: cosine(F.col(flat("a", "embedding")), F.col(flat("b", "embedding"))) >= threshold)
    return JoinQuery(q.relations, (equi("a", "label", "b", "label"), theta("a", "b", "a.a_id < b.b_id", "inequality"), close), q.output)


def dialogue(spark: SparkSession, sf_dir: str) -> JoinQuery:
    """A user's turn and the assistant's next one."""
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    b = query()
    for name, role in (("u", "user"), ("m", "assistant")):
        df = turns.filter(F.col("role") == role).select("conv_id", F.col("turn").alias(f"{name}_turn"))
        b.relation(name, df, by_key(f"{name}_turn", "MINUTE"), ["conv_id", f"{name}_turn"])
    q = b.select("u.conv_id", "u.u_turn", "m.m_turn").build()
    return JoinQuery(q.relations, (equi("u", "conv_id", "m", "conv_id"), theta("u", "m", "m.m_turn = u.u_turn + 1")), q.output)
