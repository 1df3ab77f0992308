"""Measured statistics: sizes, rates and selectivities, exact, sketched or sampled."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from braidstream.functions.arrival import micros
from braidstream.plans.model import JoinQuery, Predicate, Stats, flat


_RANGE = 1 << 50


def measure(q: JoinQuery, approximate: bool = False) -> Stats:
    """One aggregate per relation: rows, arrival span and distinct values of the join columns.

    An equality's selectivity is 1 / the larger number of distinct values; other predicates
    are sampled. ``approximate`` uses sketches for the distinct counts.
    """
    distinct = F.approx_count_distinct if approximate else F.count_distinct
    size, rate, values = {}, {}, {}
    for r in q.relations:
        rows = r.df.filter(r.where) if r.where else r.df
        columns = sorted({c for p in q.predicates if p.equi for n, c in zip((p.left, p.right), p.equi) if n == r.name})
        at = micros(F.expr(r.arrival))
        found = rows.agg(F.count("*").alias("_n"), ((F.max(at) - F.min(at)) / 1e6).alias("_span"), *[distinct(c).alias(c) for c in columns]).first()
        size[r.name] = float(found["_n"])
        rate[r.name] = found["_n"] / found["_span"] if found["_span"] else 0.0
        values |= {(r.name, c): found[c] for c in columns}
    selectivity: dict[frozenset[str], float] = {}
    for p in q.predicates:
        if p.equi:
            f = 1 / max(1, values[p.left, p.equi[0]], values[p.right, p.equi[1]])
        else:
            f = sampled_selectivity(q, p)
        selectivity[p.pair] = selectivity.get(p.pair, 1.0) * f
    return Stats(size, selectivity, rate)


def planned(q: JoinQuery, size: dict[str, float] | None = None) -> Stats:
    """Sizes from Catalyst's own plan statistics, without running anything: bytes over the width of a row. Known ones can be given.

    An equality with the row id of a relation finds one of its rows; another one is taken to have as many values as the
    root of the smaller side's rows; of other predicates one pair in ten thousand is taken to hold.
    """
    size = dict(size or {})
    for r in q.relations:
        if r.name in size:
            continue
        rows = (r.df.filter(r.where) if r.where else r.df).select(*r.columns)
        plan = rows._jdf.queryExecution().optimizedPlan()
        width = 8 + rows._jdf.schema().defaultSize()
        size[r.name] = max(1.0, float(str(plan.stats().sizeInBytes())) / width)
    rids = {r.name: r.rid for r in q.relations}
    selectivity: dict[frozenset[str], float] = {}
    for p in q.predicates:
        f = 1e-4
        if p.equi:
            keys = [n for n, c in zip((p.left, p.right), p.equi) if rids[n] == c]
            f = 1 / max(1.0, max((size[n] for n in keys), default=min(size[p.left], size[p.right]) ** 0.5))
        selectivity[p.pair] = selectivity.get(p.pair, 1.0) * f
    return Stats(size, selectivity)


def hash_sample(df: DataFrame, columns: list[str], rows: int, total: float) -> DataFrame:
    """About ``rows`` rows by a hash, the same on every run."""
    share = min(1.0, rows / max(total, 1.0))
    return df.filter(F.pmod(F.xxhash64(*columns), F.lit(_RANGE)) < int(share * _RANGE) + 1).limit(4 * rows)  # rows that are equal are drawn together


def sampled_selectivity(q: JoinQuery, p: Predicate, rows: int = 1_000) -> float:
    """The share of pairs of two bounded samples that satisfy a predicate."""
    sides = []
    for name in (p.left, p.right):
        r = q.relation(name)
        df = (r.df.filter(r.where) if r.where else r.df).select(*[F.col(c).alias(flat(name, c)) for c in r.columns])
        sides.append(hash_sample(df, df.columns, rows, df.count()))
    pairs = sides[0].crossJoin(sides[1]).agg(F.count("*").alias("n"), F.count_if(p.column()).alias("hits")).first()
    return max(pairs["hits"], 0.5) / max(pairs["n"], 1)


def pair_selectivity(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    """Exact selectivity of an equality, from value counts: no pair is formed."""
    a = left.groupBy(F.col(left_key).alias("k")).agg(F.count("*").alias("a"))
    b = right.groupBy(F.col(right_key).alias("k")).agg(F.count("*").alias("b"))
    pairs = a.join(b, "k").agg(F.coalesce(F.sum(F.col("a") * F.col("b")), F.lit(0)).cast("long").alias("pairs"))
    total = left.agg(F.count("*").alias("n_left")).crossJoin(right.agg(F.count("*").alias("n_right")))
    return pairs.crossJoin(total)


def sketched_pairs(left: DataFrame, right: DataFrame, left_key: str, right_key: str, buckets: int = 16_384, rows: int = 7) -> DataFrame:
    """Join size from signed bucket sums of either side, a synopsis of fixed size: the median of independent rows.

    Sides are summarized apart, so the sketches can be kept per relation and combined later.
    """

    def summary(df: DataFrame, key: str, name: str) -> DataFrame:
        numbers = F.explode(F.array(*[F.lit(i) for i in range(rows)])).alias("row")
        signed = df.select(F.col(key).alias("k"), numbers).withColumns({"bucket": F.pmod(F.xxhash64("k", "row"), F.lit(buckets)), "sign": 1 - 2 * F.pmod(F.xxhash64("row", "k", F.lit("sign")), F.lit(2))})
        return signed.filter("k IS NOT NULL").groupBy("row", "bucket").agg(F.sum("sign").alias(name))

    products = summary(left, left_key, "a").join(summary(right, right_key, "b"), ["row", "bucket"])
    per_row = products.groupBy("row").agg(F.sum(F.col("a") * F.col("b")).alias("pairs"))
    return per_row.agg(F.percentile("pairs", 0.5).cast("long").alias("pairs"))
