"""Bounded samples of labelled documents, the same at every size of the corpus."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_RANGE = 1 << 40


def sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int, usable, longest: int | None = None) -> DataFrame:
    """About ``per_class`` documents of either class, as ``doc_id, text, label, weight``.

    The weight is how many labelled documents of its class a drawn one stands for.

    Rows are drawn by a hash of the id against a rate from the class's count, so that the sample has
    the same expected size whatever the corpus holds. ``usable`` is the condition on ``doc_id`` that
    admits a row to training; null texts, and those of more than ``longest`` characters if given, are not drawn. Labels
    that are null or neither 0 nor 1 are not used; of repeated labels of one document one is.
    """
    known = labels.select("doc_id", F.col(label).cast("int").alias("label")).filter(F.col("label").isin(0, 1) & usable)
    counts = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    rate, weight = F.lit(0), F.lit(1.0)
    for value in (0, 1):
        if counts.get(value):
            rate = F.when(F.col("label") == value, F.lit(min(_RANGE, int(_RANGE * per_class / counts[value])))).otherwise(rate)
            weight = F.when(F.col("label") == value, F.lit(max(1.0, counts[value] / per_class))).otherwise(weight)
    drawn = known.filter(F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(_RANGE)) < rate)
    drawn = drawn.groupBy(F.col("doc_id").alias("drawn")).agg(F.max("label").alias("label"))
    texts = docs.select("doc_id", "text").filter(F.col("text").isNotNull())
    if longest:
        texts = texts.filter(F.length("text") <= longest)
    # at most about two classes of per_class ids: a bounded side
    return texts.join(F.broadcast(drawn), F.col("doc_id") == F.col("drawn")).select("doc_id", "text", "label", weight.alias("weight"))
