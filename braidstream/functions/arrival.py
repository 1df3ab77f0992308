"""Arrival order and window algebra on composite rows.

Two system columns travel with every row: ``_key``, the order key of its latest component, and
``_expires``, the earliest time at which one of its components leaves its window. Under extension
the key only grows and the expiry only shrinks, so a partial result that is not alive can be
dropped at any hop without changing the final result.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

KEY, EXPIRES = "_key", "_expires"
FOREVER = (1 << 63) - 1


def micros(timestamp: Column) -> Column:
    """Microseconds of a timestamp since 1970 as the clock shows it, whatever the session's zone."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), timestamp.cast("timestamp_ntz"))


def order_key(arrival_us: Column, position: int, rid: Column) -> Column:
    return F.struct(arrival_us.alias("at"), F.lit(position).alias("rel"), rid.cast("long").alias("rid"))


def expiry(arrival_us: Column, window: float | None) -> Column:
    """The first moment at which the row is out of its window."""
    return F.lit(FOREVER) if window is None else arrival_us + F.lit(int(window * 1_000_000))


def earlier(a: Column, b: Column) -> Column:
    """Whether key ``a`` comes before key ``b`` in the total order."""
    return a < b


def alive(key: Column, expires: Column) -> Column:
    """Whether all components are within their windows when the latest one arrives."""
    return key["at"] < expires


def combine(key_a: Column, key_b: Column, expires_a: Column, expires_b: Column) -> tuple[Column, Column]:
    """Key and expiry of two rows put together."""
    return F.greatest(key_a, key_b), F.least(expires_a, expires_b)
