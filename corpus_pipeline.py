"""A corpus pipeline of five stages: quality, language, near-duplicates, secrets, packing.

Every stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame. The first four return the columns
of ``docs``, whatever further columns there are and however they are called; the last returns the packed pieces.

In every stage an empty table gives no rows, repeated rows are decided each by itself (but see near-duplicates), very
long texts are read whole, nulls in other columns stay as they are, and decisions depend on a row's text (and on its id
where rows are told apart) only. Null, empty and blank texts: see the stages.
"""

from __future__ import annotations

from braidstream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from braidstream.llm import best_fit_pack, cross_parse, quality_qda, secret_scan, simhash_ring
from braidstream.llm.common import checkpointed, table

SEQUENCE = 2048


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go; all stay if the labels are too few for a classifier.

    Null and empty texts are scored like a text without words; equal texts have equal scores, so ties stay or go together.
    Null labels and labels of unknown documents are not learned from.
    """
    model = quality_qda.train(docs, table(spark, sf_dir, "labels"))
    return docs if isinstance(model, float) else quality_qda.keep_good(docs, model)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language cannot be told go.

    These are null, empty and letterless texts, and those for which two languages need (almost) equally few phrases. With no
    labelled language at all nothing can be told and every document goes.
    """
    return cross_parse.keep_known(docs, cross_parse.train(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component stays: the one with the smallest id, a null id being larger than all.

    Null and blank texts have one fingerprint and are one component. Of rows that repeat id and text one stays;
    rows that share an id but not the text are documents of their own.
    """
    return simhash_ring.keep_one(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in the texts, and the length column follows.

    All rows stay, repeated ones too. Null and empty texts stay as they are, with a null or zero length; overlapping spans
    are masked as one.
    """
    masked = secret_scan.redact(docs)
    return masked.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else masked


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What is left is packed into sequences.

    Null and empty texts are one closing id each; texts beyond a sequence are cut; equal lengths keep the order of their rows.
    """
    return best_fit_pack.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), SEQUENCE)


STAGES = [
    ("quality", quality),
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("secrets", secrets),
    ("packing", packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each stage's rows are written before the next reads them."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = checkpointed(docs)
    return docs


ORACLE_SQL = None
