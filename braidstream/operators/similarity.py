"""Similarity theta joins whose candidates come from filters instead of all pairs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from braidstream.functions.scalar import tokens
from braidstream.sources.tables import written

#: Counters of words, by hash: two words of one counter pass for more frequent than they are, which costs candidates only.
SLOTS = 1 << 22
#: Bits of a set's signature, by 64.
SIGNATURE = 8
#: Slots of ids by hash, for a semi-join of bounded size.
ID_SLOTS = 1 << 18
#: Texts in pairs that pass the filters, up to which one block holds them for the last check.
BLOCK_TEXTS = 25_000
#: Vectors of one label that are compared with as many others at once.
BLOCK_ROWS = 50_000
#: Products that are held at once.
PRODUCTS = 1 << 23


def similar_texts(left: DataFrame, right: DataFrame, threshold: float, below: str | None = None) -> DataFrame:
    """``a_id, b_id`` of texts of two streams in one language whose word sets have at least the given similarity.

    With ``below`` only pairs whose left value of that column is less than the right one. Words are hashed and ordered by how
    many texts hold them, rarest first, as counted in ``SLOTS`` counters. Two sets of similarity t share a word among the first
    ``n - ceil(t * n) + 1`` of either, so only those words are joined. A pair is a candidate if the sizes differ by at most a factor
    of t and a shared word is so early that what can still follow suffices for t on both sides; the first shared word is earliest
    on both, so a pair that fails at all words fails at that. Signatures (for each bit, whether an odd number of words falls on it)
    differ in no more bits than the sets do in words. Texts in pairs that pass are dealt over blocks, every two blocks meet in one
    task, and there the sets are compared, as 64-bit hashes of words: no set travels with a pair.
    """
    extra = ["doc_id", *([below] if below else [])]
    kinds = ", ".join(f"{c} {left.schema[c].dataType.simpleString()}" for c in extra)

    def sets(texts: DataFrame) -> DataFrame:
        return texts.select(*extra, "lang", tokens(F.col("text")).alias("words")).filter((F.size("words") > 0) & F.col("lang").isNotNull())

    def hashed(texts: DataFrame) -> DataFrame:
        return sets(texts).select(*extra, F.transform("words", lambda x: F.xxhash64("lang", x)).alias("words"))

    def of(texts: DataFrame, side: str) -> DataFrame:
        return texts.select(*[F.col(c).alias(f"{side}_{c.removeprefix('doc_')}") for c in texts.columns])

    streams = [left] if left is right else [left, right]
    counts = _word_counts([hashed(x) for x in streams])
    table = left.sparkSession.sparkContext.broadcast(counts)
    postings = [hashed(x).mapInArrow(lambda batches: _prefixes(batches, table.value, threshold), f"{kinds}, n long, at long, word long") for x in streams]
    a, b = of(postings[0], "a"), of(postings[-1], "b").withColumnRenamed("b_word", "a_word")
    needed = F.ceil(threshold / (1 + threshold) * (F.col("a_n") + F.col("b_n")) - 1e-9)
    follows = F.least(F.col("a_n") - F.col("a_at"), F.col("b_n") - F.col("b_at"))
    near = (F.least("a_n", "b_n") >= threshold * F.greatest("a_n", "b_n") - 1e-9) & (follows >= needed)
    if below:
        near = near & (F.col(f"a_{below}") < F.col(f"b_{below}"))
    pairs = a.join(b, "a_word").filter(near).select("a_id", "b_id").distinct()
    bits = ", ".join(f"s{i} long" for i in range(SIGNATURE))
    signed = [hashed(x).mapInArrow(_signatures, f"{kinds}, n long, {bits}").drop(*extra[1:]) for x in streams]
    differ = sum((F.bit_count(F.col(f"a_s{i}").bitwiseXOR(F.col(f"b_s{i}"))) for i in range(1, SIGNATURE)), F.bit_count(F.col("a_s0").bitwiseXOR(F.col("b_s0"))))
    both = pairs.join(of(signed[0], "a"), "a_id").join(of(signed[-1], "b"), "b_id")
    close = both.filter(differ <= (1 - threshold) / (1 + threshold) * (F.col("a_n") + F.col("b_n")) + 1e-9).select("a_id", "b_id")
    close = written(close)
    ids = close.select(F.explode(F.array("a_id", "b_id")).alias("id")).distinct().count()
    blocks = max(1, -(-ids // BLOCK_TEXTS))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks))
    met = close.select("a_id", "b_id", F.least(block("a_id"), block("b_id")).alias("i"), F.greatest(block("a_id"), block("b_id")).alias("j"))
    named = [_named(x, close, ["a_id", "b_id"] if len(streams) == 1 else [f"{s}_id"]) for x, s in zip(streams, "ab")]
    held = [hashed(x).select(F.lit(k).alias("side"), "doc_id", "words", block("doc_id").alias("own"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("other")) for k, x in enumerate(named)]
    held = (held[0] if len(held) == 1 else held[0].unionByName(held[1])).select("side", "doc_id", "words", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    kinds = f"a_id {left.schema['doc_id'].dataType.simpleString()}, b_id {right.schema['doc_id'].dataType.simpleString()}"
    last = len(streams) - 1
    return met.groupBy("i", "j").cogroup(held.groupBy("i", "j")).applyInArrow(lambda x, y: _similar(x, y, last, threshold), kinds)


def _similar(pairs: pa.Table, held: pa.Table, last: int, threshold: float) -> pa.Table:
    """The pairs that are similar, by the sets of the two blocks that they lie in."""
    words = held["words"].combine_chunks() if held.num_rows else None
    values, ends = (words.flatten().to_numpy(), np.concatenate([[0], np.cumsum(np.diff(words.offsets.to_numpy()))])) if held.num_rows else (None, None)
    place = {x: i for i, x in enumerate(zip(held["side"].to_pylist(), held["doc_id"].to_pylist()))}
    kept = []
    for a, b in zip(pairs["a_id"].to_pylist(), pairs["b_id"].to_pylist()):
        x, y = (values[ends[i] : ends[i + 1]] for i in (place[0, a], place[last, b]))
        common = len(np.intersect1d(x, y, assume_unique=True))
        kept.append(common >= threshold * (len(x) + len(y) - common) - 1e-9)
    return pairs.select(["a_id", "b_id"]).filter(pa.array(kept, pa.bool_()))


def _named(texts: DataFrame, pairs: DataFrame, columns: list[str]) -> DataFrame:
    """The texts that pairs name, and those whose id falls on the same of ``ID_SLOTS`` slots: no others need to travel."""
    slots = pairs.select(F.explode(F.array(*[F.pmod(F.xxhash64(c), F.lit(ID_SLOTS)) for c in columns])).alias("_slot")).distinct()
    return texts.withColumn("_slot", F.pmod(F.xxhash64("doc_id"), F.lit(ID_SLOTS))).join(F.broadcast(slots), "_slot", "left_semi").drop("_slot")


def _word_counts(streams: list[DataFrame]) -> np.ndarray:
    """How many sets hold a word, by the word's counter."""
    slots = [x.select(F.explode("words").alias("word")).select(F.pmod("word", F.lit(SLOTS)).cast("int").alias("slot")) for x in streams]
    found = (slots[0] if len(slots) == 1 else slots[0].unionByName(slots[1])).groupBy("slot").agg(F.least(F.count("*"), F.lit((1 << 31) - 1)).cast("int").alias("n")).toArrow()
    counts = np.zeros(SLOTS, np.int32)
    counts[found["slot"].to_numpy()] = found["n"].to_numpy()
    return counts


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All words of a batch's sets, the set of each, and the sizes of the sets."""
    words = batch.column("words")
    sizes = np.diff(words.offsets.to_numpy())
    return words.flatten().to_numpy(), np.repeat(np.arange(len(sizes)), sizes), sizes


def _prefixes(batches, counts: np.ndarray, threshold: float):
    """The words of each set that a similar one must share one of, with their places (from 0)."""
    for batch in batches:
        words, row, sizes = _flat(batch)
        order = np.lexsort((words, counts[np.mod(words, len(counts))], row))
        words, starts = words[order], np.cumsum(sizes) - sizes
        at = np.arange(len(words)) - starts[row]
        kept = np.flatnonzero(at < (sizes - np.ceil(threshold * sizes - 1e-9) + 1)[row])
        columns = [c for c in batch.schema.names if c != "words"]
        out = [batch.column(c).take(pa.array(row[kept])) for c in columns]
        yield pa.RecordBatch.from_arrays([*out, pa.array(sizes[row[kept]].astype(np.int64)), pa.array(at[kept]), pa.array(words[kept])], names=[*columns, "n", "at", "word"])


def _signatures(batches):
    for batch in batches:
        words, row, sizes = _flat(batch)
        width = 64 * SIGNATURE
        odd = np.bincount(row * width + np.mod(words, width), minlength=len(sizes) * width).astype(np.uint8).reshape(len(sizes), width) & 1
        parts = np.packbits(odd, axis=1).view(np.int64)
        columns = [c for c in batch.schema.names if c != "words"]
        yield pa.RecordBatch.from_arrays([*map(batch.column, columns), pa.array(sizes.astype(np.int64)), *(pa.array(np.ascontiguousarray(parts[:, i])) for i in range(SIGNATURE))], names=[*columns, "n", *(f"s{i}" for i in range(SIGNATURE))])


def similar_vectors(vectors: DataFrame, threshold: float) -> DataFrame:
    """``vec_id, class_id, n_links``: for each vector the smallest id among its copies, and how many others of its label are similar.

    Copies (one label, equal components) are one class and compared once. The classes of a label are dealt over blocks, every two
    blocks of a label meet in one task, and a task multiplies them in double precision, so all pairs are compared and none is a row.
    Vectors that are null, of no length, or hold null or non-finite components have no links, as have those without a label.
    """
    classes = vectors.groupBy("label", "embedding").agg(F.min("vec_id").alias("class_id"), F.count("*").alias("copies"))
    sound = F.coalesce(F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False)) & F.exists("embedding", lambda x: x != 0)
    some = classes.filter(F.col("label").isNotNull() & sound).withColumn("width", F.size("embedding"))
    blocks = some.groupBy("label", "width").agg(F.ceil(F.count("*") / BLOCK_ROWS).alias("blocks"))
    dealt = some.join(blocks, ["label", "width"]).withColumn("block", F.pmod(F.xxhash64("class_id"), F.col("blocks")))
    met = dealt.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    met = met.select("label", "width", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "class_id", "copies", "embedding")
    links = met.groupBy("label", "width", "i", "j").applyInArrow(lambda rows: _links(rows, threshold), "class_id long, n long").groupBy("class_id").agg(F.sum("n").alias("n"))
    counted = classes.join(links, "class_id", "left").withColumn("n_links", F.coalesce("n", F.lit(0)).cast("long"))
    member = F.col("v.label").eqNullSafe(F.col("c.label")) & F.col("v.embedding").eqNullSafe(F.col("c.embedding"))
    return vectors.alias("v").join(counted.alias("c"), member).select("v.vec_id", "c.class_id", "c.n_links")


def _links(rows: pa.Table, threshold: float) -> pa.Table:
    """Links of each class of one block with the other one, counted in copies; within a block also those among its own copies."""
    ids, copies, block = (rows[c].to_numpy() for c in ("class_id", "copies", "block"))
    i, j = rows["i"][0].as_py(), rows["j"][0].as_py()
    units = rows["embedding"].combine_chunks().flatten().to_numpy().astype(np.float64).reshape(len(ids), -1)
    units /= np.abs(units).max(axis=1, keepdims=True)  # no square over- or underflows
    units /= np.sqrt((units * units).sum(axis=1, keepdims=True))
    n = np.zeros(len(ids))  # whole numbers
    left, right = np.flatnonzero(block == i), np.flatnonzero(block == j)
    step = max(1, PRODUCTS // max(1, len(right)))
    for at in range(0, len(left), step):
        some = left[at : at + step]
        near = (units[some] @ units[right].T >= threshold).astype(np.float64)
        n[some] += near @ copies[right]
        if i != j:
            n[right] += copies[some] @ near
    if i == j:
        n -= 1  # each one with itself
    return pa.table({"class_id": ids, "n": n.astype(np.int64)})
