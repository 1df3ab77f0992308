"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Each rule is a boolean expression that is true for a bad document. On a sample of rows (drawn by a hash, about
``SAMPLE_ROWS``) one aggregation counts which rules reject the same rows, so that a rule's selectivity
is known among the rows that reach it; its cost is the least of several timed passes over the sample, less a pass
without a rule, rounded to a power of two so that noise rarely decides. The order takes, again and again,
the rule that rejects most of the rows left for its cost, inside one ``CASE``, so that a document pays
only for the rules up to its first rejection. Order never changes a verdict. Figures that several rules
share are computed once per row.

Repetition is found without leaving the row: a document's five-word windows are hashed to 64 bits;
only if some hash occurs twice are the windows sorted, and the words that repeated windows cover
are counted from the gaps between their positions.

Defined results: a null text has no words, fails the base rules and is not kept; very long texts are read whole;
rules of equal worth keep their order by name; empty tables give no rows; repeated rows each give their row;
other columns are never read, whatever their names.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rows of the sample, about (at most twice as many), timed passes, and seconds under which costs count as equal.
SAMPLE_ROWS, PASSES, RESOLUTION = 4_000, 3, 0.01
_RANGE = 1 << 40
WINDOW = 5
#: The white space between words, and the characters that count as symbols.
SPACE = " \t\n\x0b\x0c\r"
SPACE_CLASS = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rule:
    """``bad`` is an SQL expression over the columns of ``with_figures``, true for bad documents."""

    name: str
    bad: str


#: The cascade's own rules, beside the base verdict.
RULES = (
    Rule("symbol_heavy", "n_symbols > 0.1 * word_chars"),
    Rule("duplicate_lines", "n_dup_lines > 0.3 * n_lines"),
    Rule("long_words", "word_chars > 15 * n_words"),
    Rule("short_words", "word_chars < 2 * n_words"),
    Rule("shouting", "length(regexp_replace(body, '[^A-Z]+', '')) > 0.5 * word_chars"),
    Rule("digit_heavy", "length(regexp_replace(body, '[^0-9]+', '')) > 0.3 * word_chars"),
    Rule("few_letters", "length(regexp_replace(body, '[^\\\\p{L}]+', '')) < 0.6 * word_chars"),
    Rule("bullet_lines", "size(filter(lines, x -> x rlike '^[-*\\u2022]')) > 0.9 * n_lines"),
    Rule("cut_lines", "size(filter(lines, x -> endswith(x, '...') OR endswith(x, '\\u2026'))) > 0.3 * n_lines"),
)


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, with the value computed once: a lambda would compute an outer expression for each element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeated_words(words: Column) -> Column:
    """Words inside five-word windows that occur twice or more, the first occurrence included."""

    def hashes(w: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.size(w) - (WINDOW - 1)), lambda i: F.xxhash64(*[F.element_at(w, i + j) for j in range(WINDOW)]))

    def repeats(placed: Column) -> Column:
        """Positions whose hash stands next to its equal in the sorted order."""

        def same(x: Column, at: Column) -> Column:
            return F.coalesce(F.get(placed, at)["h"] == x["h"], F.lit(False))

        return F.transform(F.filter(placed, lambda x, k: same(x, k - 1) | same(x, k + 1)), lambda x: x["i"])

    def covered(positions: Column) -> Column:
        start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-WINDOW).alias("last"))
        step = lambda s, i: F.struct((s["n"] + F.least(F.lit(WINDOW), i - s["last"])).alias("n"), i.alias("last"))
        return F.aggregate(F.sort_array(positions), start, step, lambda s: s["n"])

    def count(h: Column) -> Column:
        placed = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(covered(_let(placed, repeats)))

    return F.when(F.size(words) <= WINDOW, F.lit(0).cast("long")).otherwise(_let(words, lambda w: _let(hashes(w), count)))


def with_figures(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The figures that rules can use: words, lines, and their counts."""
    text = F.coalesce(F.col(text_column), F.lit(""))
    words = F.array_remove(F.split("text", SPACE_CLASS), "")
    lines = F.filter(F.split("text", "\n"), lambda x: F.translate(x, SPACE, "") != "")
    rows = docs.select(F.col(id_column).alias("doc_id"), text.alias("text"))
    rows = rows.withColumns({"words": words, "lines": lines, "body": F.translate("text", SPACE, "")})
    return rows.withColumns({
        "n_words": F.size("words").cast("long"),
        "n_lines": F.size("lines").cast("long"),
        "word_chars": F.length("body").cast("long"),
        "n_symbols": (F.length("body") - F.length(F.translate("body", SYMBOLS, ""))).cast("long"),
        "n_dup_lines": (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long"),
        "n_repeat_words": repeated_words(F.col("words")),
    })


BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def best_order(masks: dict[int, int], cost: list[float]) -> list[tuple[int, float]]:
    """Rules, as places in ``cost``, by rejections among the rows left per cost, with their share of those rows.

    ``masks`` counts rows by the set of rules that reject them, as bits.
    """
    out, left = [], dict(masks)
    todo = list(range(len(cost)))
    while todo:
        total = max(1, sum(left.values()))
        share = {i: sum(n for m, n in left.items() if m >> i & 1) / total for i in todo}
        best = min(todo, key=lambda i: (-share[i] / cost[i], cost[i], i))
        out.append((best, share[best]))
        todo.remove(best)
        left = {m: n for m, n in left.items() if not m >> best & 1}
    return out


def measured(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_column: str = "doc_id", text_column: str = "text") -> list[dict]:
    """Each rule's share of rejected rows among those that reach it, and its cost in seconds on the sample, best first."""
    rules = tuple(sorted(rules, key=lambda r: r.name))
    rows = docs.count()
    if not rows or not rules:
        return [{"rule": r, "rejects": 0.0, "seconds": 0.0} for r in rules]
    rate = int(_RANGE * min(1.0, SAMPLE_ROWS / rows)) + 1
    drawn = docs.filter(F.pmod(F.xxhash64(id_column, F.monotonically_increasing_id()), F.lit(_RANGE)) < rate).limit(2 * SAMPLE_ROWS)
    figures = with_figures(drawn, id_column, text_column).withColumn("base_failed", base_failed()).drop("words", "n_repeat_words", "text")
    sample = figures.filter(~F.col("base_failed")).persist()

    def timed(condition: str) -> float:
        began = time.perf_counter()
        sample.agg(F.count_if(F.expr(condition))).collect()
        return time.perf_counter() - began

    try:
        hits = [F.when(F.expr(r.bad), F.lit(1 << i)).otherwise(F.lit(0)) for i, r in enumerate(rules)]
        masks = {r["mask"]: r["count"] for r in sample.select(sum(hits, F.lit(0)).alias("mask")).groupBy("mask").count().collect()}
        bare = min(timed("n_words >= 0") for _ in range(PASSES))
        cost = [2.0 ** round(math.log2(max(min(timed(r.bad) for _ in range(PASSES)) - bare, RESOLUTION))) for r in rules]
    finally:
        sample.unpersist()
    return [{"rule": rules[i], "rejects": share, "seconds": cost[i]} for i, share in best_order(masks, cost)]


def first_rejection(rules: list[Rule]) -> Column:
    """The name of the first rule that rejects, null if none does; later rules are not evaluated."""
    out = None
    for rule in rules:
        out = F.when(F.expr(rule.bad), rule.name) if out is None else out.when(F.expr(rule.bad), rule.name)
    return F.lit(None).cast("string") if out is None else out


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES, order: list[Rule] | None = None, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Base figures, base verdict, the first rule that rejects and whether the document is kept."""
    order = order or [m["rule"] for m in measured(docs, rules, id_column, text_column)]
    rows = with_figures(docs, id_column, text_column)
    rows = rows.withColumn("base_failed", base_failed())
    rows = rows.withColumn("rejected_by", F.when(F.col("base_failed"), "base").otherwise(first_rejection(order)))
    return rows.select("doc_id", *BASE, "base_failed", F.col("rejected_by").isNull().alias("kept"), "rejected_by")
