"""Connected components of a link table, by alternating large-star and small-star steps.

Every step replaces links by links to the smallest neighbour, through a grouped minimum and a
join. A node with a huge degree is pre-aggregated in the grouping and never gathered in the join: the few
nodes that hold more than a thousandth of all links are sent to the links (``meet``), the others are joined
by key. Each step is written to the checkpoint folder; nothing reaches the driver but two numbers that tell
whether a round changed anything.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from braidstream.llm.common import checkpointed

MOST_ROUNDS = 60
#: A key is hot if it has more rows than this, and more than this share of all of them.
LEAST_HOT, HOT_SHARE = 64, 1_000


def hot_limit(rows: int) -> int:
    """Rows of a key above which it is hot; at most ``HOT_SHARE`` keys can be."""
    return max(LEAST_HOT, rows // HOT_SHARE)


def meet(rows: DataFrame, facts: DataFrame, key: str, limit: int) -> DataFrame:
    """``rows`` with the fact of their key; ``facts`` has one row for each key, and in ``n`` how many ``rows`` it has.

    Facts of hot keys are broadcast (their number is bounded, see ``hot_limit``), so rows of a hot key stay where they are.
    """
    hot = F.broadcast(facts.filter(F.col("n") > limit).drop("n"))
    cold = rows.join(hot.select(key), key, "left_anti").join(facts.filter(F.col("n") <= limit).drop("n"), key)
    return rows.join(hot, key).unionByName(cold)


def _signature(links: DataFrame) -> tuple[int, int]:
    row = links.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
    return row["n"], row["x"] or 0


def _large_star(links: DataFrame, n: int) -> DataFrame:
    """Tie every larger neighbour of a node to the node's smallest neighbour (or itself)."""
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("n"))
    return meet(both.filter("b > a"), least, "a", hot_limit(2 * n)).select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    """Tie the smaller neighbours of a node and the node itself to the smallest of them."""
    n = links.count()
    down = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n"))
    moved = meet(down, least, "a", hot_limit(n)).select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()


def components(links: DataFrame) -> DataFrame:
    """``node, root`` for every node with a link; the root is the smallest node reachable and has no row."""
    links = checkpointed(links.select("a", "b").filter("a <> b"))
    before = _signature(links)
    for _ in range(MOST_ROUNDS):
        if not before[0]:
            break
        links = checkpointed(_small_star(checkpointed(_large_star(links, before[0]))))
        after = _signature(links)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components did not settle in {MOST_ROUNDS} rounds")
    return links.select(F.col("a").alias("node"), F.col("b").alias("root"))
