"""Best-fit packing of token sequences with certified bin counts.

1. Every document becomes its ids and a closing id; only documents longer than a sequence are cut,
   into pieces of a full sequence and a rest. Full pieces are sequences of their own.
2. The rests are dealt to partitions of about ``GROUP_PIECES`` pieces by a hash of a row number,
   so that no document, source or group of copies decides the size of a partition, and every
   partition is packed by best-fit decreasing.
3. The partition's bin count is compared with the largest of a family of lower bounds from
   dual-feasible functions. Where the two are equal, the count is certified as optimal.
4. Partitions with a gap give up the pieces of all their open bins (certified ones only those of
   their emptiest bin); pieces given up by neighbouring partitions meet in a new, again bounded,
   group and are packed afresh by best-fit decreasing. A group keeps what it had unless the new
   packing needs fewer bins. Every further round pairs more distant partitions; rounds end when no gap
   is left, when one saved no bin, or after ``MOST_ROUNDS``.

``certificate`` holds a finished packing against the same bounds over all its pieces, which need only
the number of pieces of each length.

Only numbers move between partitions, never ids or texts; the numbers are written once to the
checkpoint folder, so a lost executor does not repeat the tokenization.

Defined results: a null text counts as empty and is one closing id; very long texts are tokenized whole and
cut into pieces; pieces of equal length keep the order of their rows; repeated rows are pieces of
their own; an empty table gives no rows; other columns are never read, whatever their names.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from braidstream.llm.common import checkpointed, map_batches, releasable
from braidstream.llm.word_tokens import tokenizer

#: Pieces that one packing task holds, about.
GROUP_PIECES = 25_000
#: Exchange rounds at most; round r packs what 2**r neighbouring partitions gave up.
MOST_ROUNDS = 6
CLOSING = np.zeros(1, "<u4").tobytes()

releasable(__name__, tokenizer.cache_clear)

PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def piece_rows(docs: DataFrame, vocabulary: str, capacity: int, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The pieces of every document, without their ids: place, length and checksum."""

    def make():
        model = tokenizer(vocabulary)

        def work(rows: dict[str, list]) -> dict[str, list]:
            out: dict[str, list] = {k.split()[0]: [] for k in PIECE.split(", ")}
            for key, ids in zip(rows[id_column], model.encode([t or "" for t in rows[text_column]])):
                ids += CLOSING
                for number, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    for name, value in zip(out, (key, number, at // 4, len(part) // 4, zlib.crc32(part))):
                        out[name].append(value)
            return out

        return work

    return map_batches(docs, [id_column, text_column], PIECE, make)


def best_fit(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Best-fit decreasing: the bin of each size. Open bins stand in lists by their free space,
    and a bit mask of the spaces in use finds the tightest that fits."""
    free: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask = bins = 0
    out = np.empty(len(sizes), np.int64)
    for i in np.argsort(-sizes, kind="stable").tolist():
        size = int(sizes[i])
        if fitting := mask >> size:
            space = size + (fitting & -fitting).bit_length() - 1
            at = free[space].pop()
            if not free[space]:
                mask ^= 1 << space
        else:
            space, at = capacity, bins
            bins += 1
        out[i] = at
        if rest := space - size:
            free[rest].append(at)
            mask |= 1 << rest
    return out


def lower_bound(sizes: np.ndarray, capacity: int) -> int:
    """The largest of two families of dual-feasible bounds on the number of bins.

    One counts, for each threshold a, the sizes that exclude each other and what the others need
    beyond the room left beside them; the other rounds sizes to multiples of 1/k.
    """
    return bound_of_counts(np.bincount(sizes, minlength=capacity + 1), capacity)


def bound_of_counts(count: np.ndarray, capacity: int) -> int:
    """The same from the number of pieces of each size."""
    if not count.any():
        return 0
    value = np.arange(capacity + 1)
    above, volume = np.cumsum(count[::-1])[::-1], np.cumsum((count * value)[::-1])[::-1]
    best = -(-int(volume[0]) // capacity)
    half = capacity // 2 + 1
    for a in range(1, capacity // 2 + 1):
        alone = int(above[capacity - a + 1]) if a else 0
        large = int(above[half]) - alone  # over half, yet with room for a
        large_volume = int(volume[half] - volume[capacity - a + 1])
        small_volume = int(volume[a] - volume[half])
        more = -(-max(0, small_volume - (capacity * large - large_volume)) // capacity)
        best = max(best, alone + large + more)
    for k in range(1, 33):
        scaled = value * (k + 1)
        exact = scaled % capacity == 0
        weight = np.where(exact, value * k, scaled // capacity * capacity)  # in units of 1 / (k * capacity)
        best = max(best, -(-int((count * weight).sum()) // (k * capacity)))
    return best


def offsets(bins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Place of each piece in its bin, without gaps."""
    order = np.argsort(bins, kind="stable")
    ends = np.cumsum(sizes[order])
    starts = ends - sizes[order]
    first = np.r_[True, bins[order][1:] != bins[order][:-1]] if len(order) else np.zeros(0, bool)
    base = starts[first][np.cumsum(first) - 1] if len(order) else starts
    out = np.empty(len(sizes), np.int64)
    out[order] = starts - base
    return out


def pack_group(sizes: np.ndarray, old: np.ndarray | None, capacity: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Bins of a group's pieces, which pieces it gives up, and its gap to the lower bound."""
    bins, bound = best_fit(sizes, capacity), lower_bound(sizes, capacity)
    found = int(bins.max()) + 1
    if old is not None:
        _, kept = np.unique(old, return_inverse=True)
        if kept.max() + 1 <= found:
            bins, found = kept.astype(np.int64), int(kept.max()) + 1
    filled = np.bincount(bins, weights=sizes, minlength=found)
    gap = found - bound
    given = filled < capacity if gap else filled == filled.min()
    return bins, given[bins] & (filled < capacity)[bins], gap


def repack(rows: DataFrame, capacity: int, round_number: int) -> DataFrame:
    """One round of packing within ``box``; ``open`` marks what the next round may take, ``gap`` is the box's."""
    fields = f"{PIECE}, row_no long, shard long, box long, sequence_id long, offset long, open boolean, gap long, saved long"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        sizes = pdf["length"].to_numpy(np.int64)
        old = pdf["sequence_id"].to_numpy(np.int64) if round_number else None
        bins, given, gap = pack_group(sizes, old, capacity)
        base = (round_number << 56) + (int(pdf["box"].iloc[0]) << 26)
        saved = len(np.unique(old)) - int(bins.max()) - 1 if round_number else 0
        return pdf.assign(sequence_id=base + bins, offset=offsets(bins, sizes), open=given, gap=gap, saved=saved)

    return rows.groupBy("box").applyInPandas(run, fields).select(*[f.split()[0] for f in fields.split(", ")])


def pack(docs: DataFrame, vocabulary: str, capacity: int = 2048, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Every piece of every document with its sequence and its place there."""
    rows = checkpointed(piece_rows(docs, vocabulary, capacity, id_column, text_column).withColumn("row_no", F.monotonically_increasing_id()))
    shards = -(-rows.filter(F.col("length") < capacity).count() // GROUP_PIECES) or 1
    full = rows.filter(F.col("length") == capacity).withColumns({"sequence_id": -1 - F.col("row_no"), "offset": F.lit(0).cast("long")})
    moving = rows.filter(F.col("length") < capacity).withColumn("shard", F.pmod(F.xxhash64("row_no"), F.lit(shards)))
    unset = F.lit(None).cast("long")
    moving = moving.withColumns({"box": F.col("shard"), "sequence_id": unset, "offset": unset, "open": F.lit(True), "gap": unset, "saved": unset})
    placed, done = checkpointed(repack(moving, capacity, 0)), [full]
    for r in range(1, MOST_ROUNDS + 1):
        boxes = placed.groupBy("box").agg(F.max("gap").alias("gap"), F.max("saved").alias("saved"))
        left = boxes.agg(F.sum("gap").alias("gap"), F.sum("saved").alias("saved"), F.count("*").alias("boxes")).first()
        if left["boxes"] <= 1 or not left["gap"] or (r > 1 and not left["saved"]):
            break
        done.append(placed.filter(~F.col("open")))
        again = placed.filter("open").withColumn("box", F.shiftright("shard", r) if r == 1 else F.pmod("shard", F.lit(-(-shards // 2**r))))
        placed = checkpointed(repack(again, capacity, r))
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    out = placed.select(*columns)
    for part in done:
        out = out.unionByName(part.select(*columns))
    return out


def certificate(packed: DataFrame, capacity: int = 2048) -> DataFrame:
    """One row: sequences of a packing, the lower bound for all its pieces, and the gap between the two."""
    counts = np.zeros(capacity + 1, np.int64)
    for row in packed.groupBy("length").agg(F.count("*").alias("n")).collect():  # at most one row for each length
        counts[row["length"]] = row["n"]
    bound = F.lit(bound_of_counts(counts, capacity)).cast("long")
    used = packed.groupBy("sequence_id").agg(F.sum("length").alias("filled")).agg(F.count("*").alias("sequences"))
    return used.select("sequences", bound.alias("bound"), (F.col("sequences") - bound).alias("gap"))
