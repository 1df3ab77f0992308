"""Exact inner-product search over norm-sorted vectors.

Components are scaled and rounded down to whole numbers, so scores are exact integers: sums of doubles
where the product of two lengths shows that no partial sum leaves 2**53, sums of 64-bit integers up to
2**63, and Python's integers beyond. Doubles serve only for bounds.

1. The vectors are written once in descending order of length: dealt by ranges of length (a hash of the id parts
   equal lengths, so that copies of one vector do not meet in one task) and sorted within each.
2. A rotation from the singular vectors of a bounded sample puts most of every inner product into the
   first ``HEAD`` rotated components; it changes no score and its choice no result. For each query a first
   threshold comes from the ``SEEDS`` longest vectors.
3. Queries are taken in blocks of bounded bytes, one after another, each sent to every task and freed after its
   pass. A pass reads only vectors long enough to reach some threshold of the block (a filter on the
   sorted length column that skips row groups). A task takes its vectors from long to short: a chunk whose longest
   vector cannot reach a query's threshold by length times length ends the task for that query; within a
   chunk the partial sum over the head plus the product of the residual lengths bounds the score
   (Cauchy-Schwarz), and only pairs whose bound reaches the threshold are scored. Thresholds rise as
   better vectors are found. A task returns at most k rows per query.

Defined results: vectors that are null or hold null or non-finite components, and rows without an id, take no part;
a score beyond 64 bits raises an error; shorter vectors count as padded with zeros; an empty
table gives no rows; ties go to the smaller id; rows that repeat an id are candidates of their own,
but never of a query with that id; other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from braidstream.llm.common import checkpointed, drop, written

HEAD, SEEDS, CHUNK = 16, 256, 2_048
#: Bytes, as doubles, of the queries of a block and of the sample for the rotation.
BLOCK_BYTES, SAMPLE_BYTES = 32 << 20, 8 << 20
#: Pairs whose bounds are held at a time.
TILE = 1 << 21
_RANGE = 1 << 40
#: Added to every bound, in proportion, for the rounding of doubles.
SLACK = 1e-6
#: No score is lower.
LEAST = np.iinfo(np.int64).min
EXACT = 2.0**53


def participants(rows: DataFrame, id_column: str, vector_column: str, scale: int) -> DataFrame:
    """``vec_id, v, width, norm`` of the vectors that take part; ``norm`` is the length after scaling."""
    bad: Column = F.exists(vector_column, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    held = rows.filter(F.col(id_column).isNotNull() & F.col(vector_column).isNotNull() & ~bad)
    held = held.select(F.col(id_column).cast("long").alias("vec_id"), F.col(vector_column).alias("v"))

    def squared(x: Column) -> Column:
        y = scale * x.cast("double")
        whole = F.when(F.abs(y) < 2.0**62, F.floor(y).cast("double")).otherwise(y)  # larger doubles are whole
        return whole * whole

    return held.select("vec_id", "v", F.size("v").alias("width"), F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + squared(x))).alias("norm"))


def matrix(column: pa.Array, width: int, scale: int) -> np.ndarray:
    """Lists as rows of a matrix of scaled whole numbers, padded with zeros."""
    lengths = column.value_lengths().to_numpy(zero_copy_only=False)
    flat = np.floor(scale * column.flatten().to_numpy(zero_copy_only=False).astype(np.float64))
    if len(lengths) and (lengths == width).all():
        return flat.reshape(-1, width)
    out = np.zeros((len(lengths), width))
    ends = np.cumsum(lengths)
    for i, (end, n) in enumerate(zip(ends, lengths)):
        out[i, :n] = flat[end - n : end]
    return out


def inner(a: np.ndarray, b: np.ndarray, largest: float) -> np.ndarray:
    """Inner products of rows as 64-bit integers; ``largest`` bounds the product of two lengths."""
    if largest < EXACT:
        return np.einsum("ij,ij->i", a, b).astype(np.int64)
    if largest < 2.0**62 and max(np.abs(a).max(initial=0.0), np.abs(b).max(initial=0.0)) < 2.0**62:
        return np.einsum("ij,ij->i", a.astype(np.int64), b.astype(np.int64))
    out = [sum(int(x) * int(y) for x, y in zip(p, q)) for p, q in zip(a, b)]
    if any(not LEAST < s < -LEAST for s in out):
        raise OverflowError("an inner product is beyond 64 bits")
    return np.array(out, np.int64)


@dataclass
class Queries:
    """A block of queries: ids, whole vectors, rotated heads, residual and full lengths, thresholds."""

    ids: np.ndarray
    whole: np.ndarray
    heads: np.ndarray
    rest: np.ndarray
    length: np.ndarray
    threshold: np.ndarray

    def shortest(self) -> float:
        """The least length of a vector that can reach some threshold."""
        need = np.where(self.threshold > 0, self.threshold / np.maximum(self.length, 1e-300), 0.0)
        return float(need.min(initial=np.inf)) * (1 - SLACK) - SLACK


def parts(x: np.ndarray, rotation: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rotated heads, lengths of the residuals and of the vectors."""
    heads = x @ rotation
    square = np.square(x).sum(axis=1)
    return heads, np.sqrt(np.maximum(0.0, square - np.square(heads).sum(axis=1))), np.sqrt(square)


def best(query: np.ndarray, score: np.ndarray, key: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best rows of each query, by score and then smaller id."""
    order = np.lexsort((key, -score, query))
    query, score, key = query[order], score[order], key[order]
    first = np.r_[True, query[1:] != query[:-1]] if len(query) else np.zeros(0, bool)
    start = np.flatnonzero(first)
    place = np.arange(len(query)) - np.repeat(start, np.diff(np.r_[start, len(query)]))
    keep = place < k
    return query[keep], score[keep], key[keep]


class Search:
    """The running k best of a block of queries over batches of vectors."""

    def __init__(self, queries: Queries, rotation: np.ndarray, k: int):
        self.q, self.rotation, self.k = queries, rotation, k
        self.limit = queries.threshold.copy()
        self.held = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64))

    def alive(self, longest: float) -> np.ndarray:
        """Queries that a vector of this length can still serve."""
        return np.flatnonzero(self.q.length * longest * (1 + SLACK) + SLACK >= self.limit)

    def add(self, ids: np.ndarray, x: np.ndarray) -> None:
        """Look through more vectors, from long to short."""
        heads, rest, length = parts(x, self.rotation)
        order = np.argsort(-length, kind="stable")
        ids, x, heads, rest, length = ids[order], x[order], heads[order], rest[order], length[order]
        for at in range(0, len(ids), CHUNK):
            cut = slice(at, at + CHUNK)
            alive = self.alive(length[at])
            if not len(alive):
                break
            for some in np.array_split(alive, -(-len(alive) * CHUNK // TILE)):
                self._chunk(some, ids[cut], x[cut], heads[cut], rest[cut], length[at])

    def _chunk(self, some: np.ndarray, ids: np.ndarray, x: np.ndarray, heads: np.ndarray, rest: np.ndarray, longest: float) -> None:
        bound = self.q.heads[some] @ heads.T
        bound += np.outer(self.q.rest[some], rest)
        slack = SLACK * (1 + self.q.length[some] * longest)
        at, row = np.nonzero(bound + slack[:, None] >= self.limit[some][:, None])
        for i in range(0, len(at), TILE // 16):
            a, r = some[at[i : i + TILE // 16]], row[i : i + TILE // 16]
            score = inner(self.q.whole[a], x[r], self.q.length[a].max() * longest)
            good = (score >= self.limit[a]) & (self.q.ids[a] != ids[r])
            if good.any():
                self.held = best(np.r_[self.held[0], a[good]], np.r_[self.held[1], score[good]], np.r_[self.held[2], ids[r[good]]], self.k)
                query, score, _ = self.held
                last = np.flatnonzero(np.r_[query[1:] != query[:-1], True])
                full = np.bincount(query, minlength=len(self.limit))[query[last]] == self.k
                self.limit[query[last[full]]] = np.maximum(self.limit[query[last[full]]], score[last[full]])


def by_length(vectors: DataFrame) -> tuple[DataFrame, str]:
    """The vectors as a table in descending order of length, and its path."""
    dealt = vectors.withColumn("spread", F.xxhash64("vec_id", F.monotonically_increasing_id()))
    return written(dealt.repartitionByRange(F.col("norm").desc(), "spread").sortWithinPartitions(F.col("norm").desc()).drop("spread"))


def search(rows: DataFrame, queries: Column, k: int = 5, scale: int = 256, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """The ``k`` best of all other rows for every row that satisfies ``queries``, a condition on ``vec_id``."""
    spark = rows.sparkSession
    vectors, path = by_length(participants(rows, id_column, vector_column, scale))
    facts = vectors.agg(F.count("*").alias("n"), F.max("width").alias("width"), F.count(F.when(queries, 1)).alias("asked")).first()
    if not facts["asked"]:
        drop(spark, path)
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    width = max(1, facts["width"])
    rate = min(_RANGE, int(_RANGE * max(HEAD, SAMPLE_BYTES // (8 * width)) / facts["n"]))
    drawn = vectors.filter(F.pmod(F.xxhash64("vec_id"), F.lit(_RANGE)) < rate).select("v").limit(2 * SAMPLE_BYTES // (8 * width) + HEAD).toArrow()
    longest = vectors.orderBy(F.col("norm").desc(), "vec_id").limit(SEEDS).select("vec_id", "v").toArrow()
    seeds = longest["vec_id"].to_numpy(), matrix(longest["v"].combine_chunks(), width, scale)
    sampled = matrix(drawn["v"].combine_chunks(), width, scale) if drawn.num_rows else seeds[1]
    _, turned = np.linalg.eigh(sampled.T @ sampled)
    rotation = turned[:, ::-1][:, : min(HEAD, width)]

    def compare(block: Queries) -> DataFrame:
        """One pass over the vectors, kept as the k best of each query of the block."""
        sent = spark.sparkContext.broadcast((block, rotation))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own, turn = sent.value
            found = Search(own, turn, k)
            for batch in batches:  # in descending order of length within a file
                if len(found.alive(batch["norm"][0].as_py() * (1 + SLACK))):
                    found.add(batch["vec_id"].to_numpy(), matrix(batch["v"], width, scale))
            query, score, key = found.held
            yield pa.RecordBatch.from_pydict({"query_id": own.ids[query], "vec_id": key, "score": score})

        near = vectors.filter(F.col("norm") >= block.shortest()).select("vec_id", "v", "norm")
        place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))
        found = near.mapInArrow(run, "query_id long, vec_id long, score long").withColumn("rank", place).filter(F.col("rank") <= k)
        try:
            return checkpointed(found.select("query_id", "rank", "vec_id", "score"))
        finally:
            sent.destroy()

    blocks, out = -(-facts["asked"] * 8 * width // BLOCK_BYTES), None
    for number in range(blocks):
        asked = vectors.filter(queries & (F.pmod(F.xxhash64("vec_id", F.lit("block")), F.lit(blocks)) == number)).select("vec_id", "v").toArrow()
        ids, whole = asked["vec_id"].to_numpy(), matrix(asked["v"].combine_chunks(), width, scale) if asked.num_rows else np.zeros((0, width))
        block = Queries(ids, whole, *parts(whole, rotation), np.full(len(ids), LEAST))
        first = Search(block, rotation, k)
        first.add(*seeds)
        block.threshold = first.limit
        found = compare(block)
        out = found if out is None else out.unionByName(found)
    drop(spark, path)
    return out
