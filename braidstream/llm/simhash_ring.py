"""SimHash near-duplicates with pigeonring filtering.

A document's fingerprint has bit i set if more than half of the 64-bit hashes of its word shingles
have it. Two fingerprints link at ``DISTANCE`` or fewer differing bits. The 64 bits are a ring of
``SEGMENTS`` segments; if two fingerprints differ in at most d bits, then some segment starts a
chain round the ring in which the first l segments together differ in at most floor(l * d / m)
bits, for every l. For d = 3 and m = 4 the budgets are 0, 1, 2, 3: the first segment is equal and
the second differs in at most one bit. Candidates therefore meet on 32 bits (segment and successor, the
probing side with at most one bit of the successor turned), then pass the rest of the chain, then the full
check. A pair is reported only by its first valid start, so no duplicates arise.

The nodes are distinct fingerprints, so hot groups of copies collapse in a pre-aggregated ``groupBy``
before any candidate is made. Many near copies of one text can still share a 32-bit key. Where more than
``DENSE`` fingerprints do, no pairs are made: each fingerprint of the key names all values within two bits
of its other 32 bits, a probe with a turned bit those within one. A value within one bit of some fingerprint p
of the key makes p at most three bits from all that name it, so each is linked to the smallest
such p; and any two that are near enough share such a value. The links are fewer, the components the same.
Components come from star contraction (see ``components``); the id of one is found by a grouped minimum.

Defined results: a null or blank text has fingerprint zero, linked like any other; a text with
fewer words than a shingle is one shingle; very long texts are hashed whole, in blocks; a null id counts
for a component's id only if it has no other; empty tables give no rows; repeated rows each give
their row; other columns are never read, whatever their names.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from braidstream.llm.common import checkpointed, map_batches
from braidstream.llm.components import components, hot_limit, meet

WORDS, SEED = 3, 42
DISTANCE, SEGMENTS = 3, 4
WIDTH = 64 // SEGMENTS
#: Fingerprints that share a 32-bit key from which on their pairs are not made, and keys of that kind at most.
DENSE, MOST_DENSE = 1_024, 100_000
#: Hashes whose bits are counted at a time.
BLOCK = 1 << 15


def fingerprint(text: bytes, words: int = WORDS) -> int:
    """The 64-bit fingerprint of a UTF-8 text, as a signed number.

    ``bytes.split`` cuts at exactly space and the control characters 9 to 13, and ``bytes.lower``
    changes A-Z only.
    """
    found = text.lower().split()
    if not found:
        return 0
    if len(found) <= words:
        shingles = [b" ".join(found)]
    else:
        shingles = map(b" ".join, zip(*(found[i:] for i in range(words))))
    digest = xxhash.xxh64_digest
    raw = b"".join([digest(s, SEED) for s in shingles])
    counts = np.zeros(64, np.int64)
    for at in range(0, len(raw), 8 * BLOCK):
        block = np.frombuffer(raw[at : at + 8 * BLOCK], np.uint8).reshape(-1, 8)
        counts += np.unpackbits(block, axis=1).sum(axis=0, dtype=np.uint32)
    bits = (2 * counts > len(raw) // 8).astype(np.uint8)
    return int(np.packbits(bits).view(">i8")[0])


def fingerprints(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", words: int = WORDS) -> DataFrame:
    """``doc_id, fp`` for every row."""

    def make():
        return lambda rows: {"doc_id": rows["doc_id"], "fp": [fingerprint(t or b"", words) for t in rows["text"]]}

    rows = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).cast("binary").alias("text"))
    return map_batches(rows, ["doc_id", "text"], "doc_id long, fp long", make)


def _turned(fp: Column, start: int) -> Column:
    """The ring read from segment ``start``: that segment in the lowest bits."""
    by = WIDTH * start
    return fp if not by else F.shiftrightunsigned(fp, by).bitwiseOR(F.shiftleft(fp, 64 - by))


def _chain(difference: Column, start: int) -> Column:
    """Whether the chain from ``start`` keeps to its budgets."""
    turned = _turned(difference, start)
    held = F.lit(True)
    for length in range(1, SEGMENTS + 1):
        mask = (1 << (WIDTH * length)) - 1
        part = turned if length == SEGMENTS else turned.bitwiseAND(F.lit(mask))
        held = held & (F.bit_count(part) <= length * DISTANCE // SEGMENTS)
    return held


def _within(bits: int) -> list[int]:
    """All masks of 32 bits with at most ``bits`` (one or two) set."""
    ones = [1 << i for i in range(2 * WIDTH)]
    return [0, *ones, *([a | b for a, b in combinations(ones, 2)] if bits > 1 else [])]


def links(nodes: DataFrame) -> DataFrame:
    """Pairs ``a, b`` of fingerprints that connect all that differ in at most ``DISTANCE`` bits; ``nodes`` has distinct ``fp``.

    Without dense keys these are exactly the pairs within the distance.
    """
    low = (1 << (2 * WIDTH)) - 1
    starts = F.array(*[F.struct(F.lit(s).alias("start"), _turned(F.col("fp"), s).bitwiseAND(F.lit(low)).alias("key")) for s in range(SEGMENTS)])
    index = nodes.select("fp", F.inline(starts))
    limit = max(DENSE, SEGMENTS * nodes.count() // MOST_DENSE)
    dense = checkpointed(index.groupBy("start", "key").agg(F.count("*").alias("n")).filter(F.col("n") > limit))
    held = dense.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    keys = F.broadcast(dense.select("start", "key"))  # at most MOST_DENSE of all keys have so many fingerprints
    turns = F.array(F.lit(0).cast("long"), *[F.lit(1 << bit).cast("long") for bit in range(WIDTH, 2 * WIDTH)])
    probe = index.select(F.col("fp").alias("other_fp"), "start", F.col("key").alias("own"), F.explode(F.transform(turns, lambda t: F.col("key").bitwiseXOR(t))).alias("key"))
    if not held:
        return _pairs(index, probe)
    thin = _pairs(index.join(keys, ["start", "key"], "left_anti"), probe.join(keys, ["start", "key"], "left_anti"))
    rest = lambda fp: F.coalesce(*[F.when(F.col("start") == s, F.shiftrightunsigned(_turned(F.col(fp), s), 2 * WIDTH)) for s in range(SEGMENTS)])
    near = F.explode(F.array(*[F.struct(F.lit(m).cast("long").alias("mask"), F.lit(m.bit_count() < 2).alias("one")) for m in _within(2)])).alias("m")
    own = index.join(keys, ["start", "key"], "left_semi").select("start", "key", rest("fp").alias("rest"), "fp", near)
    own = own.select(F.struct("start", "key", F.col("rest").bitwiseXOR(F.col("m.mask")).alias("value")).alias("hub"), "fp", F.when(F.col("m.one"), F.col("fp")).alias("anchor"))
    one = F.explode(F.array(*[F.lit(m).cast("long") for m in _within(1)])).alias("mask")
    turned = probe.filter("key <> own").join(keys, ["start", "key"], "left_semi").select("start", "key", rest("other_fp").alias("rest"), F.col("other_fp").alias("fp"), one)
    turned = turned.select(F.struct("start", "key", F.col("rest").bitwiseXOR(F.col("mask")).alias("value")).alias("hub"), "fp", F.lit(None).cast("long").alias("anchor"))
    named = own.unionByName(turned)
    hubs = named.groupBy("hub").agg(F.min("anchor").alias("p"), F.count("*").alias("n")).filter("p IS NOT NULL AND n > 1")
    tied = meet(named.select("hub", "fp"), hubs, "hub", hot_limit(len(_within(2)) * held))
    return thin.unionByName(tied.filter("p <> fp").select(F.col("p").alias("a"), F.col("fp").alias("b")).distinct())


def _pairs(index: DataFrame, probe: DataFrame) -> DataFrame:
    """Pairs of the ring filter."""
    pairs = index.join(probe.drop("own"), ["start", "key"]).filter("fp < other_fp")
    difference = F.col("fp").bitwiseXOR(F.col("other_fp"))
    first = F.lit(False)
    for s in range(SEGMENTS):
        here = (F.col("start") == s) & _chain(difference, s)
        for earlier in range(s):
            here = here & ~_chain(difference, earlier)
        first = first | here
    return pairs.filter(first & (F.bit_count(difference) <= DISTANCE)).select(F.col("fp").alias("a"), F.col("other_fp").alias("b"))


def labelled(prints: DataFrame) -> DataFrame:
    """``fp, n, component_id`` for every distinct fingerprint of a written ``doc_id, fp`` table; ``n`` is its documents."""
    nodes = checkpointed(prints.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")))
    roots = components(links(nodes.select("fp"))).withColumnRenamed("node", "fp")
    members = checkpointed(nodes.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp")))
    ids = members.groupBy("root").agg(F.min("least").alias("component_id"), F.count("*").alias("n"))
    rows = meet(members.select("root", "fp", F.col("n").alias("documents")), ids, "root", hot_limit(members.count()))
    return checkpointed(rows.select("fp", F.col("documents").alias("n"), "component_id"))


def _with_component(prints: DataFrame) -> DataFrame:
    """``doc_id, fp, component_id``; documents of one fingerprint may be a third of all."""
    return meet(prints, labelled(prints), "fp", hot_limit(prints.count()))


def group(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Fingerprint and component of every document."""
    prints = checkpointed(fingerprints(docs, id_column, text_column))
    return _with_component(prints).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """``docs`` with one document of each component: the one with the smallest id (a null id is larger than all).

    Where ids repeat, a document is an id with a fingerprint, and of rows that share both one stays; the
    fingerprints then travel with the rows. Null and blank texts are one group. Columns keep their names,
    order and values, whatever they are called.
    """
    mark = "_winner_"
    while any(c.startswith(mark) for c in docs.columns):
        mark = "_" + mark
    prints = checkpointed(fingerprints(docs, id_column, text_column))
    winners = _with_component(prints).filter("doc_id <=> component_id").select(F.col("doc_id").alias(mark + "id"), F.col("fp").alias(mark + "fp"))
    same = F.col(id_column).eqNullSafe(F.col(mark + "id"))
    if prints.groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1").isEmpty():
        return docs.join(winners, same, "left_semi")
    own = mark + "own"
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def make():
        return lambda rows: rows | {own: [fingerprint((t or "").encode()) for t in rows[text_column]]}

    marked = map_batches(docs, docs.columns, f"{schema}, {own} long", make)
    kept = marked.join(winners, same & (F.col(own) == F.col(mark + "fp")), "left_semi")
    return kept.dropDuplicates([id_column, own]).drop(own)
