"""How a hop joins partial results with a store.

``auto`` leaves the choice to Catalyst; ``hash``, ``merge`` and ``broadcast`` are hints; ``range`` bins a band
predicate, so that only neighbouring bins meet. Three ways deal a store over numbered tasks: ``placed`` puts a stored row
into a random task and sends a copy of every probe to each, where equalities are looked up; ``nested`` does the
same and compares every pair within a task, for any predicate, where rows that a window or an equality keeps apart
lie in different blocks, as many as there are values; ``keyed`` places by the columns of an equality
and sends a probe to one task. A meter sees the probes on their way to the tasks.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from braidstream.functions.scalar import bin_of
from braidstream.operators.placement import TASK, keyed_task, place_random, route_broadcast
from braidstream.plans.model import Predicate, flat

#: Ways with numbered tasks.
BY_TASK = ("placed", "nested", "keyed")
HINTS = {"hash": "shuffle_hash", "merge": "merge", "broadcast": "broadcast", "replicate": "shuffle_replicate_nl"}
#: Estimated comparisons of one nested hop above which it is refused.
MOST_COMPARISONS = 10**13
#: Bytes by Catalyst's statistics up to which a side of a join by tasks may be broadcast.
BROADCAST_BYTES = 1 << 18
#: Rows of a block of a store's part (see ``by_blocks``).
BLOCK_ROWS = 16
#: Types whose values a double holds without loss.
DOUBLES = ("byte", "short", "integer", "float", "double")


def conjunction(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts) if parts else F.lit(True)


def residual(p: Predicate) -> Column:
    """The predicate in a form that is no join key: both sides of an equality mention both relations, and null keys never match."""
    if p.kind != "equi" or not p.equi:
        return p.column()
    a, b = F.col(flat(p.left, p.equi[0])), F.col(flat(p.right, p.equi[1]))
    return a.isNotNull() & b.isNotNull() & (F.least(a, b) == F.greatest(a, b))


def refuse_if_quadratic(left_rows: float, right_rows: float) -> None:
    """A nested loop over huge inputs needs a bin, a band or a key first."""
    if left_rows * right_rows > MOST_COMPARISONS:
        raise ValueError(f"a nested loop of {left_rows:.3g} x {right_rows:.3g} rows; give a band, an equality or a window")


def join(partial: DataFrame, store: DataFrame, predicates: list[Predicate], more: list[Column], local: str = "auto", tasks: int = 1, store_rid: Column | None = None, meter: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Rows of ``partial`` with rows of ``store`` under the predicates and the further conditions."""
    if local in BY_TASK:
        probes, held = _dealt(partial, store, predicates, local, tasks, store_rid)
        probes = meter(probes) if meter else probes
        if local == "nested" and (columns := _sides(probes, held, predicates)):
            probes, held = (df.withColumn(b, block(c)) for df, b, c in zip((probes, held), ("_probe_block", "_block"), zip(*columns)))
            more = [F.col("_probe_block") == F.col("_block"), *more]
        form = residual if local == "nested" else Predicate.column
        late = [p for p in predicates if p.udf]  # a Python function over both sides runs after the join
        condition = (F.col("_probe_task") == F.col(TASK)) & conjunction([*(form(p) for p in predicates if not p.udf), *more])
        rows = probes.join(_unless_small(partial, held, tasks), condition).drop("_probe_task", TASK, "_probe_block", "_block")
        return rows.filter(conjunction([p.column() for p in late])) if late else rows
    if local == "range" and (banded := next((p for p in predicates if p.band), None)):
        return _binned(partial, store, banded, predicates, more)
    if any(p.udf for p in predicates):  # a Python function over both sides runs after the join
        keys = [p for p in predicates if not p.udf]
        rows = partial.join(store, conjunction([*(p.column() for p in keys), *more]))
        return rows.filter(conjunction([p.column() for p in predicates if p.udf]))
    side = store.hint(HINTS[local]) if local in HINTS else store
    return partial.join(side, conjunction([*(p.column() for p in predicates), *more]))


def planned_bytes(df: DataFrame) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _unless_small(partial: DataFrame, held: DataFrame, tasks: int) -> DataFrame:
    """The store, sorted and merged with its probes unless either side is small.

    Catalyst counts neither the copies of probes nor what compressed files become in memory, and so would broadcast
    tables that the driver can't hold.
    """
    return held if min(planned_bytes(partial) * tasks, planned_bytes(held)) <= BROADCAST_BYTES else held.hint(HINTS["merge"])


def _sides(partial: DataFrame, store: DataFrame, predicates: list[Predicate]) -> list[tuple[str, str]]:
    """The columns of equalities on either side, where both have one type: equal values have equal hashes then."""
    out = []
    for p in predicates:
        if p.equi:
            left, right = flat(p.left, p.equi[0]), flat(p.right, p.equi[1])
            own, other = (left, right) if left in partial.columns else (right, left)
            if partial.schema[own].dataType == store.schema[other].dataType:
                out.append((own, other))
    return out


def block(columns: tuple[str, ...]) -> Column:
    """The block of a row in its task, by its values in equalities; with a null among them it is in none, as it equals nothing."""
    return F.when(conjunction([F.col(c).isNotNull() for c in columns]), F.xxhash64(*columns))


def _dealt(partial: DataFrame, store: DataFrame, predicates: list[Predicate], local: str, tasks: int, store_rid: Column) -> tuple[DataFrame, DataFrame]:
    """Probes with the task that each copy goes to, and the store's rows with theirs."""
    if local != "keyed":
        return route_broadcast(partial, tasks).withColumnRenamed(TASK, "_probe_task"), place_random(store, store_rid, tasks)
    equal = next((p for p in predicates if p.equi), None)
    if equal is None:
        raise ValueError("no equality to route by")
    left, right = flat(equal.left, equal.equi[0]), flat(equal.right, equal.equi[1])
    own, other = (left, right) if left in partial.columns else (right, left)
    return partial.withColumn("_probe_task", keyed_task([F.col(own)], tasks)), store.withColumn(TASK, keyed_task([F.col(other)], tasks))


def _binned(partial: DataFrame, store: DataFrame, banded: Predicate, predicates: list[Predicate], more: list[Column]) -> DataFrame:
    """Equality of bins of the band's width; the probe goes to its own bin and both neighbours."""
    left, right = flat(banded.left, banded.band[0]), flat(banded.right, banded.band[1])
    probe, stored = (left, right) if left in partial.columns else (right, left)
    width = max(banded.band[2], 1e-9)
    near = F.explode(F.sequence(bin_of(F.col(probe), width) - 1, bin_of(F.col(probe), width) + 1))
    rows = partial.filter(F.col(probe).isNotNull()).withColumn("_bin", near)
    held = store.filter(F.col(stored).isNotNull()).withColumn("_store_bin", bin_of(F.col(stored), width))
    condition = (F.col("_bin") == F.col("_store_bin")) & conjunction([*(p.column() for p in predicates), *more])
    return rows.join(held, condition).drop("_bin", "_store_bin")


def by_blocks(partial: DataFrame, store: DataFrame, same: Column, predicates: list[Predicate], more: list[Column], part: str, times: tuple[str, str, str]) -> DataFrame:
    """``join`` where the rows of a part of the store (those with one value of the column ``part``) lie in blocks of a few rows.

    A part is sorted by a band's value, or else by arrival, and cut into blocks, with the bounds of their times and values. A probe is
    compared with the bounds of the part's blocks and only then with the rows of those that can match; every pair is still tested.
    ``times`` are the columns with a probe's arrival and a stored row's arrival and expiry.
    """
    at, arrival, expires = times
    near = next((c for p in predicates if (c := _banded(partial, store, p))), None)
    sort, reach = (near[1], near[2]) if near else (arrival, None)
    rank = F.row_number().over(Window.partitionBy(part).orderBy(sort))
    bounds = {"_from": F.min(arrival), "_until": F.max(expires)} | ({"_least": F.min(sort) - reach, "_most": F.max(sort) + reach} if near else {})
    rows = F.collect_list(F.struct(*[c for c in store.columns if c != part])).alias("_rows")
    blocks = store.repartition(part).withColumn("_block", F.floor((rank - 1) / F.lit(BLOCK_ROWS)))
    blocks = blocks.groupBy(part, "_block").agg(rows, *[c.alias(n) for n, c in bounds.items()]).drop("_block")
    bounded = [F.col(near[0]).between(F.col("_least"), F.col("_most"))] if near else []
    pairs = partial.join(blocks, conjunction([same, *bounded, F.col("_from") <= F.col(at), F.col(at) < F.col("_until")]))
    pairs = pairs.select(*partial.columns, part, F.inline("_rows"))
    return pairs.filter(conjunction([*(p.column() for p in predicates), *more]))


def _banded(partial: DataFrame, store: DataFrame, p: Predicate) -> tuple[str, str, Column] | None:
    """The columns of a band in the partial results and in the store, and how far equal values may lie apart, if doubles hold both without loss.

    A difference is rounded before it is compared with the width, so they can lie a little further apart.
    """
    if not p.band:
        return None
    left, right = flat(p.left, p.band[0]), flat(p.right, p.band[1])
    probe, stored = (left, right) if left in partial.columns else (right, left)
    if any(df.schema[c].dataType.typeName() not in DOUBLES for df, c in ((partial, probe), (store, stored))):
        return None
    return probe, stored, F.lit(p.band[2] * (1 + 1e-6))


def theta_join(left: DataFrame, right: DataFrame, condition: str | Column, n_tasks: int) -> DataFrame:
    """Two plain frames under any condition: the left side is copied to the tasks over which the right one lies."""
    held = place_random(right, F.struct(*right.columns).cast("string"), n_tasks)
    copies = route_broadcast(left, n_tasks).withColumnRenamed(TASK, "_probe_task")
    condition = F.expr(condition) if isinstance(condition, str) else condition
    return copies.join(held, (F.col("_probe_task") == F.col(TASK)) & condition).drop("_probe_task", TASK)

