"""Column functions for keys, texts and vectors that executors and workloads share."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def hashed_key(salt: str, value: Column, domain: int) -> Column:
    """A key in ``[0, domain)`` from the first 32 bits of an md5, the same in any SQL engine."""
    digest = F.md5(F.concat(F.lit(f"{salt}:"), value.cast("string")).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") % domain


def tokens(text: Column) -> Column:
    """Distinct lower-case words."""
    return F.array_distinct(F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda t: t != ""))


def jaccard(a: Column, b: Column) -> Column:
    """Similarity of two arrays of distinct tokens; 0 if both are empty."""
    common = F.size(F.array_intersect(a, b))
    total = F.size(a) + F.size(b) - common
    return F.when(total > 0, common / total).otherwise(F.lit(0.0))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def copies(size: Column, capacity: float) -> Column:
    """Tasks that a store of ``size`` rows needs if a task holds ``capacity``."""
    return F.greatest(F.lit(1), F.ceil(size / F.lit(float(capacity)))).cast("long")


def json_field(column: Column, path: str, kind: str = "long") -> Column:
    return F.get_json_object(column, path).cast(kind)


def bin_of(value: Column, width: float) -> Column:
    return F.floor(value / F.lit(float(width))).cast("long")
