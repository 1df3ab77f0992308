"""URL filter: host and path rules, then a blocklist held as a cascade of Bloom filters.

The cascade is built over the complete universe of keys that the corpus can ask for: every host
of the table and all parent domains. Level one holds the listed keys of the universe; level two
the unlisted keys that level one lets through by mistake; level three the listed keys that level
two lets through, and so on until a level makes no mistake. A key of the universe is listed if
and only if the first level that rejects it has an even number (counting from one), or none rejects it
and the number of levels is odd. Membership is thus exact, needs no join, and is decided by a
few bits per listed key.

A key is hashed once, by two built-in 64-bit hashes; all bit positions of all levels follow from the two
in array operations. Filters are built by aggregation: each batch of keys combines its bits into words of 32 bits,
and words are combined with ``bit_or`` before anything reaches the driver. The size of the cascade
is known from the counts before it is built; above ``LARGEST_BYTES`` (it is then too large to
send to every worker) the flagged keys are joined to the rows instead, with the same result. If keys still
pass after ``MOST_LEVELS`` levels, which takes equal hashes of a listed and an unlisted key, the join decides as well.

Defined results: a null url or one without ``://`` has an empty host and an empty path, fits no
rule and is allowed by the list; of rules that fit with equal lengths the first given wins; very long urls are
read whole; null keys of the list are ignored, repeated ones count once; repeated rows each give their row; an
empty table gives no rows; other columns are never read, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from braidstream.llm.common import checkpointed

#: Verdict, host and path of each rule.
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
#: The default blocklist: site names and their numbered mirrors under each of the domains.
BLOCKED_NAMES = ("adult-x", "ads-track", "casino-win", "cheap-pills", "free-bets", "spam-farm")
BLOCKED_UNDER = ("example.com", "example.net", "example.org")
MIRRORS = 5_000
LARGEST_BYTES = 32 << 20
MOST_LEVELS = 64

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def default_list(spark: SparkSession) -> DataFrame:
    """The default blocklist as a table: every name with its mirrors ``name-0`` and so on, under every domain."""
    names, under = (F.explode(F.array(*map(F.lit, values))) for values in (BLOCKED_NAMES, BLOCKED_UNDER))
    sites = spark.range(-1, MIRRORS).select(F.when(F.col("id") < 0, "").otherwise(F.concat(F.lit("-"), "id")).alias("mirror"))
    return sites.select("mirror", names.alias("name")).select("mirror", "name", under.alias("under")).select(F.concat("name", "mirror", F.lit("."), "under").alias("key"))


def host_of(url: Column) -> Column:
    found = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(found, UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def longest_rule(host: Column, path: Column, rules: tuple[tuple[str, str, str], ...]) -> tuple[Column, Column]:
    """The rule that fits with the longest host and path, and its verdict; null if none fits."""
    name = verdict = None
    for decision, at, start in sorted(rules, key=lambda r: -len(r[1] + r[2])):
        fits = ((host == at) | host.endswith(f".{at}")) & path.startswith(start)
        name = F.when(fits, at + start) if name is None else name.when(fits, at + start)
        verdict = F.when(fits, decision) if verdict is None else verdict.when(fits, decision)
    if name is None:
        return F.lit(None).cast("string"), F.lit(None).cast("string")
    return name, verdict


def key_hashes(key: Column) -> list[Column]:
    """The two hashes of a key, ``h`` and ``g``."""
    return [F.xxhash64(key).alias("h"), F.xxhash64(key, F.lit("second")).alias("g")]


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def positions(h: np.ndarray, g: np.ndarray, number: int, bits: int, hashes: int) -> np.ndarray:
    """Bit positions of keys in a level, one column for each hash."""
    turn = np.uint64((2 * number + 1) * 0x9E3779B97F4A7C15 % (1 << 64))
    start, step = _mixed(h.astype(np.uint64) + turn), _mixed(g.astype(np.uint64) ^ turn) | np.uint64(1)
    return (start[:, None] + np.arange(hashes, dtype=np.uint64) * step[:, None]) % np.uint64(bits)


@dataclass
class Level:
    """One Bloom filter: number of bits, number of hashes, words of 32 bits."""

    bits: int
    hashes: int
    words: np.ndarray


@dataclass
class Cascade:
    levels: list[Level] = field(default_factory=list)

    def depth(self, h: np.ndarray, g: np.ndarray) -> np.ndarray:
        """How many levels in a row hold each key."""
        out = np.zeros(len(h), np.int64)
        left = np.arange(len(h))
        for number, level in enumerate(self.levels):
            at = positions(h[left], g[left], number, level.bits, level.hashes)
            held = ((level.words[(at >> np.uint64(5)).astype(np.int64)] >> (at & np.uint64(31)).astype(np.uint32)) & 1).all(axis=1)
            left = left[held]
            out[left] += 1
        return out

    def listed(self, h: np.ndarray, g: np.ndarray) -> np.ndarray:
        return self.depth(h, g) % 2 == 1

    @property
    def size_bytes(self) -> int:
        return sum(level.words.nbytes for level in self.levels)


def shape(keys: int, rate: float) -> tuple[int, int]:
    """Bits and hashes for a false positive rate."""
    hashes = max(1, round(-math.log2(rate)))
    return max(64, math.ceil(keys * hashes / math.log(2))), hashes


def build_level(keys: DataFrame, number: int, count: int, rate: float) -> Level:
    """The Bloom filter of hashed ``keys``: words are combined in batches and in Spark, only they reach the driver."""
    bits, hashes = shape(count, rate)

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.unique(positions(batch["h"].to_numpy(), batch["g"].to_numpy(), number, bits, hashes))
            word, first = np.unique(at >> np.uint64(5), return_index=True)
            ones = np.left_shift(np.int64(1), (at & np.uint64(31)).astype(np.int64))
            yield pa.RecordBatch.from_pydict({"word": word.astype(np.int64), "bits": np.bitwise_or.reduceat(ones, first) if len(at) else ones})

    words = keys.select("h", "g").mapInArrow(combine, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits"))
    out = np.zeros((bits + 31) // 32, np.int64)
    found = words.toArrow()
    out[found["word"].to_numpy()] = found["bits"].to_numpy()
    return Level(bits, hashes, out.astype(np.uint32))


def passing(keys: DataFrame, cascade: Cascade) -> DataFrame:
    """Keys that every level so far holds."""

    @F.pandas_udf("boolean")
    def through(h: pd.Series, g: pd.Series) -> pd.Series:
        return pd.Series(cascade.depth(h.to_numpy(), g.to_numpy()) == len(cascade.levels))

    return keys.filter(through("h", "g")) if cascade.levels else keys


def tails_of(host: str) -> Column:
    """The host and its parent domains."""
    parts = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))


def flagged_keys(hosts: DataFrame, listed: DataFrame) -> DataFrame:
    """The universe: every host and parent domain once, with the flag ``listed``."""
    universe = hosts.filter(F.col("host") != "").select("host").distinct().select(F.explode(tails_of("host")).alias("key"))
    both = universe.withColumn("listed", F.lit(0)).unionByName(listed.select("key").withColumn("listed", F.lit(1)))
    known = both.filter("key IS NOT NULL").groupBy("key").agg(F.max("listed").alias("listed"), F.min("listed").alias("asked"))
    return known.filter("asked = 0").select("key", *key_hashes(F.col("key")), (F.col("listed") == 1).alias("listed"))


def build(keys: DataFrame) -> Cascade | None:
    """The cascade of a flagged universe, or None if it would exceed ``LARGEST_BYTES`` or does not end."""
    counts = {r["listed"]: r["n"] for r in keys.groupBy("listed").agg(F.count("*").alias("n")).collect()}
    inside, outside = counts.get(True, 0), counts.get(False, 0)
    cascade = Cascade()
    if not inside:
        return cascade
    rate = min(0.5, max(1e-6, inside / max(outside, 1) / math.sqrt(2)))
    if 4 * shape(inside, rate)[0] / 8 > LARGEST_BYTES:  # the levels below take less than three times the first
        return None
    pending = keys.filter("listed").select("h", "g"), keys.filter("not listed").select("h", "g")
    count = inside
    while count:
        if len(cascade.levels) == MOST_LEVELS:
            return None
        number = len(cascade.levels)
        cascade.levels.append(build_level(passing(pending[number % 2], cascade), number, count, rate))
        rate = 0.5
        count = passing(pending[(number + 1) % 2], cascade).count()
    return cascade


def judge(pages: DataFrame, listed: DataFrame, rules=RULES, id_column: str = "page_id", url_column: str = "url") -> DataFrame:
    """Host, path, rule and verdict of every url; ``listed`` has the blocked hosts and domains in ``key``."""
    url = F.col(url_column)
    rows = pages.select(F.col(id_column).alias("page_id"), host_of(url).alias("host"), path_of(url).alias("path"))
    keys = checkpointed(flagged_keys(rows, listed))
    cascade = build(keys)
    if cascade is None:
        bad = rows.select("host").distinct().select("host", F.explode(tails_of("host")).alias("key")).join(keys.filter("listed"), "key", "left_semi").select("host").distinct()
        rows = rows.join(bad.withColumn("in_list", F.lit(True)), "host", "left").withColumn("in_list", F.coalesce("in_list", F.lit(False)))
    else:

        @F.pandas_udf("boolean")
        def in_list(hashes: pd.Series) -> pd.Series:
            """Whether the host or a parent domain is listed; every host has one pair of hashes at least."""
            sizes = hashes.map(len).to_numpy() // 2
            pairs = np.concatenate(hashes.to_list()).reshape(-1, 2) if len(hashes) else np.zeros((0, 2), np.int64)
            found = cascade.listed(pairs[:, 0], pairs[:, 1])
            return pd.Series(np.logical_or.reduceat(found, np.cumsum(sizes) - sizes) if len(hashes) else found)

        hashes = F.flatten(F.transform(tails_of("host"), lambda t: F.array(*key_hashes(t))))
        rows = rows.withColumn("in_list", (F.col("host") != "") & in_list(hashes))
    name, verdict = longest_rule(F.col("host"), F.col("path"), rules)
    method = F.when(F.col("in_list"), "block").otherwise("allow")
    return rows.select("page_id", "host", "path", name.alias("rule"), F.coalesce(verdict, method).alias("verdict"))
