"""Queries of the corpus operators, one for each, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from braidstream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from braidstream.llm import best_fit_pack, cross_parse, dictionary_toxicity, norm_topk, piece_codec, quality_qda, rule_cascade, secret_scan, simhash_ring, url_filter
from braidstream.llm.common import table


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of every document: counts of the fixed patterns, digest and all spans."""
    return secret_scan.scan(table(spark, sf_dir, "documents"))


def op7_simhash_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and near-duplicate component of every document."""
    return simhash_ring.group(table(spark, sf_dir, "documents"))


def op8_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """SentencePiece ids of every document and their decoding, as digests."""
    return piece_codec.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op10_best_fit_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of at most 2048 tokens."""
    return best_fit_pack.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2048)


def op2_cross_parse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document; a quarter of the documents is held out of the learning texts."""
    docs = table(spark, sf_dir, "documents")
    return cross_parse.identify(docs, cross_parse.train(docs))


def op3_norm_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five highest inner products of every fiftieth vector with all others."""
    return norm_topk.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, k=5, scale=256)


def op4_quality_qda(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document; a quarter of the labels is held out of the fit."""
    docs = table(spark, sf_dir, "documents")
    return quality_qda.score(docs, quality_qda.train(docs, table(spark, sf_dir, "labels")))


def op5_dictionary_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity score of every document; a fifth of the labels is held out of the fit."""
    docs = table(spark, sf_dir, "documents")
    return dictionary_toxicity.score(docs, dictionary_toxicity.train(docs, table(spark, sf_dir, "labels")))


def op6_rule_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word and line figures of every document, the base verdict and the cascade's verdict."""
    return rule_cascade.judge(table(spark, sf_dir, "documents")).drop("rejected_by")


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host, path, rule and verdict of every page's url."""
    return url_filter.judge(table(spark, sf_dir, "pages"), url_filter.default_list(spark))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_secret_scan": op1_secret_scan,
    "op2_cross_parse": op2_cross_parse,
    "op3_norm_topk": op3_norm_topk,
    "op4_quality_qda": op4_quality_qda,
    "op5_dictionary_toxicity": op5_dictionary_toxicity,
    "op6_rule_cascade": op6_rule_cascade,
    "op7_simhash_ring": op7_simhash_ring,
    "op8_piece_codec": op8_piece_codec,
    "op9_url_filter": op9_url_filter,
    "op10_best_fit_pack": op10_best_fit_pack,
}
OP3_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS w
  FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id,
    CAST(list_sum(list_transform(list_zip(q.w, c.w), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY rank <= 5
"""

OP6_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (
  SELECT doc_id, t, regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g') AS body,
    list_filter(string_split_regex(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
    list_filter(string_split(t, chr(10)), lambda x: regexp_replace(x, '[\x20\x09-\x0D]+', '', 'g') <> '') AS lines
  FROM d),
windows AS (
  SELECT doc_id, i, words[i:i + 4] AS gram
  FROM (SELECT doc_id, words, unnest(range(1, len(words) - 3)) AS i FROM w)),
twice AS (SELECT doc_id, i FROM windows QUALIFY count(*) OVER (PARTITION BY doc_id, gram) > 1),
covered AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM twice, range(0, 5) AS r(j) GROUP BY doc_id),
f AS (
  SELECT w.doc_id, body, lines, len(words) AS n_words, len(lines) AS n_lines, length(body) AS word_chars,
    length(body) - length(regexp_replace(body, '[#*$%&|<>]', '', 'g')) AS n_symbols,
    len(lines) - len(list_distinct(lines)) AS n_dup_lines, coalesce(covered.n, 0) AS n_repeat_words
  FROM w LEFT JOIN covered ON w.doc_id = covered.doc_id),
b AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM f)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT (base_failed
    OR n_symbols > 0.1 * word_chars OR n_dup_lines > 0.3 * n_lines
    OR word_chars > 15 * n_words OR word_chars < 2 * n_words
    OR length(regexp_replace(body, '[^A-Z]+', '', 'g')) > 0.5 * word_chars
    OR length(regexp_replace(body, '[^0-9]+', '', 'g')) > 0.3 * word_chars
    OR length(regexp_replace(body, '[^\p{L}]+', '', 'g')) < 0.6 * word_chars
    OR len(list_filter(lines, lambda x: regexp_matches(x, '^[-*\x{2022}]'))) > 0.9 * n_lines
    OR len(list_filter(lines, lambda x: x LIKE '%...' OR x LIKE '%' || chr(8230))) > 0.3 * n_lines) AS kept
FROM b
"""

OP9_SQL = r"""
WITH u AS (
  SELECT page_id,
    translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path
  FROM pages),
r AS (
  SELECT *, CASE
    WHEN (host = 'www.example.com' OR host LIKE '%.www.example.com') AND path LIKE '/en/%' THEN 'www.example.com/en/'
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/en/%' THEN 'example.com/en/'
    WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/es/%' THEN 'net/es/'
    WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/fr/%' THEN 'net/fr/'
    WHEN (host = 'com' OR host LIKE '%.com') AND path LIKE '/%' THEN 'com/' END AS rule
  FROM u)
SELECT page_id, host, path, rule, CASE
  WHEN rule IN ('www.example.com/en/', 'com/') THEN 'allow'
  WHEN rule IS NOT NULL THEN 'block'
  WHEN regexp_matches(host, '(^|\.)(adult-x|ads-track|casino-win|cheap-pills|free-bets|spam-farm)(-([0-9]|[1-9][0-9]{1,2}|[1-4][0-9]{3}))?\.example\.(com|net|org)$') THEN 'block'
  ELSE 'allow' END AS verdict
FROM r
"""

ORACLE_SQL: dict[str, str] = {"op3_norm_topk": OP3_SQL, "op6_rule_cascade": OP6_SQL, "op9_url_filter": OP9_SQL}
