"""The replay executor: probe chains, probe joins and trees of them over DataFrames.

A result is made once: in the chain of its latest component, which meets only rows earlier than
itself. The order is a condition of every hop, so a batch run gives exactly the rows that a stream would.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from braidstream.functions.arrival import EXPIRES, FOREVER, KEY, alive, earlier, expiry, micros, order_key
from braidstream.operators import local_join
from braidstream.plans.cost import join_size
from braidstream.plans.model import JoinQuery, Relation, Resources, Stats, flat
from braidstream.plans.probe_order import greedy_orders
from braidstream.plans.statistics import planned
from braidstream.plans.tree import Fused, Leaf, Node, flat_tree
from braidstream.sources.tables import written

Orders = dict[Node, tuple[Node, ...]]


@dataclass(frozen=True)
class Options:
    """How hops join (see ``chosen_local`` and ``local_join``), over how many tasks, how inner results are
    kept (``write``, ``persist`` or ``inline``), and what sees the probes that are sent to tasks."""

    local: str = "auto"
    tasks: int = 4
    keep: str = "write"
    meter: Callable[[DataFrame], DataFrame] | None = None


def store(q: JoinQuery, name: str) -> DataFrame:
    """The store of a relation: its selection, the needed columns, order key and expiry.

    Without a row id the needed columns are hashed, so that no other column is read; rows that are equal in
    them are interchangeable, and only rows of different relations are ever compared by their keys.
    """
    r: Relation = q.relation(name)
    rows = r.df.filter(r.where) if r.where else r.df
    rid = F.expr(r.rid) if r.rid else F.xxhash64(*r.columns)
    at = micros(F.expr(r.arrival))
    return rows.select(*[F.col(c).alias(flat(name, c)) for c in r.columns], order_key(at, q.position(name), rid).alias(KEY), expiry(at, r.window).alias(EXPIRES))


def time_bin(at: Column, width: int) -> Column:
    """The number of the span of ``width`` micros that holds ``at``, in whole-number arithmetic."""
    return ((at - F.pmod(at, F.lit(width))) / F.lit(width)).cast("long")


def chosen_local(q: JoinQuery, met: tuple[str, ...], target: Node, local: str) -> str:
    """``auto`` picks time bins where a hop has windows but no equality, value bins for a band without windows, and
    otherwise leaves the choice to Catalyst."""
    predicates = q.between(met, target.leaves)
    if local != "auto" or any(p.equi for p in predicates):
        return local
    if all(q.relation(n).window is not None for n in target.leaves):
        return "time"
    return "range" if any(p.band for p in predicates) else local


def bin_width(q: JoinQuery, names) -> int:
    """The largest window of some relations in micros."""
    return max(1, int(max(q.relation(n).window for n in names) * 1_000_000))


def in_bins(q: JoinQuery, target: Node, local: str) -> bool:
    """Whether a nested join can keep a task's rows by time: every component of what it meets has a window."""
    return local == "nested" and all(q.relation(n).window is not None for n in target.leaves)


def hop(q: JoinQuery, partial: DataFrame, met: tuple[str, ...], held: DataFrame, target: Node, options: Options) -> DataFrame:
    """Extend partial results by the rows of a store that came earlier, match, and share a window.

    With ``time`` bins a stored row lies in all bins that its time in the store touches, two at most as they are as wide as the
    target's largest window, so work grows with the bins and not with their square. Partial results, of which there can be many
    more, go to one bin. ``nested`` joins of windowed stores have the same bins within each task.
    """
    held = held.withColumnsRenamed({KEY: "_store_key", EXPIRES: "_store_expires"})
    conditions = [earlier(F.col("_store_key"), F.col(KEY))]
    windowed = any(q.relation(n).window is not None for n in (*met, *target.leaves))
    if windowed:
        conditions.append(alive(F.col(KEY), F.least(EXPIRES, "_store_expires")))
    local = chosen_local(q, met, target, options.local)
    if local == "time" or in_bins(q, target, local):
        wide = bin_width(q, target.leaves)
        partial = partial.withColumn("_probe_bin", time_bin(F.col(KEY)["at"], wide))
        held = held.withColumn("_time_bin", F.explode(bins_touched(F.col("_store_key")["at"], F.col("_store_expires"), wide)))
        conditions.insert(0, F.col("_probe_bin") == F.col("_time_bin"))
    rows = local_join.join(partial, held, q.between(met, target.leaves), conditions, local, options.tasks, F.col("_store_key"), options.meter)
    if windowed:
        rows = rows.withColumn(EXPIRES, F.least(EXPIRES, "_store_expires"))
    return rows.drop("_store_key", "_store_expires", "_time_bin", "_probe_bin")


def bins_touched(at: Column, expires: Column, width: int) -> Column:
    """The bins in which a row is in its store."""
    return F.sequence(time_bin(at, width), time_bin(F.greatest(at, expires - 1), width))


def shared_width(q: JoinQuery, order: tuple[Node, ...], options: Options) -> int | None:
    """One width of bins for a chain all of whose hops have time bins: its partial results then stay where they are made.

    It is the same for all chains of an operator, so they can read the same shuffled stores.
    """
    seen = order[0].leaves
    for target in order[1:]:
        if chosen_local(q, seen, target, options.local) != "time":
            return None
        seen = (*seen, *target.leaves)
    return bin_width(q, [n for n in seen if q.relation(n).window is not None])


def came_first(q: JoinQuery, start: Node, target: Node) -> Column:
    """``earlier`` for a row of ``target`` and a partial result of the chain from ``start``.

    Between two relations it needs their times only: where these tie, the positions decide.
    """
    at, stored = F.col("_at"), F.col("_store_at")
    if isinstance(start, Leaf) and isinstance(target, Leaf):
        return stored <= at if q.position(target.name) < q.position(start.name) else stored < at
    return (stored < at) | ((stored == at) & earlier(F.col("_store_key"), F.col(KEY)))


def binned_hop(q: JoinQuery, rows: DataFrame, start: Node, met: tuple[str, ...], held: DataFrame, target: Node, width: int, last: bool) -> DataFrame:
    """A hop of a chain with time bins of one width, over the tasks of which both sides lie.

    In the last hop, which has most pairs, the rows of a bin lie in blocks, and most blocks are left out as a whole. Earlier hops
    are plain joins, as their partial results then come sorted by their bins, for the next one.
    """
    held = held.withColumnsRenamed({KEY: "_store_key", EXPIRES: "_store_expires"}).withColumn("_store_at", F.col("_store_key")["at"])
    held = held.withColumn("_time_bin", F.explode(bins_touched(F.col("_store_at"), F.col("_store_expires"), width)))
    predicates = q.between(met, target.leaves)
    first, same = came_first(q, start, target), F.col("_probe_bin") == F.col("_time_bin")
    alive_then = F.col("_at") < F.col("_store_expires")
    if last:
        held = held if isinstance(target, Fused) or isinstance(start, Fused) else held.drop("_store_key")
        rows = local_join.by_blocks(rows, held, same, predicates, [first, alive_then], "_time_bin", ("_at", "_store_at", "_store_expires"))
    else:
        rows = local_join.join(rows, held, predicates, [same, first, alive_then])
    rows = rows.withColumn(EXPIRES, F.least(EXPIRES, "_store_expires"))
    return rows.drop("_store_key", "_store_expires", "_store_at", "_time_bin")


def probe_chain(q: JoinQuery, frames: dict[Node, DataFrame], order: tuple[Node, ...], options: Options = Options(), observer: Callable[[int, DataFrame], DataFrame] | None = None) -> DataFrame:
    """Results whose latest component comes from ``order[0]``; ``observer`` sees the partials before each hop."""
    start, rows, met, width = order[0], frames[order[0]], order[0].leaves, shared_width(q, order, options)
    for i, target in enumerate(order[1:], 1):
        if observer:
            rows = observer(i, rows)
        if width and i == 1:
            rows = rows.filter(alive(F.col(KEY), F.col(EXPIRES))).withColumn("_at", F.col(KEY)["at"])
            rows = rows.withColumn("_probe_bin", time_bin(F.col("_at"), width))
        if width:
            rows = binned_hop(q, rows, start, met, frames[target], target, width, i == len(order) - 1)
        else:
            rows = hop(q, rows, met, frames[target], target, options)
        met = (*met, *target.leaves)
    return rows.drop("_at", "_probe_bin")


def chains(q: JoinQuery, node: Fused, frames: dict[Node, DataFrame], orders: Orders, options: Options = Options()) -> dict[Node, DataFrame]:
    """One chain for each child of an operator."""
    return {c: probe_chain(q, frames, orders[c], options) for c in node.children}


def merged(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def materialize(df: DataFrame, keep: str) -> DataFrame:
    """Keep an inner result as a store: several chains read it."""
    return {"write": written, "persist": lambda d: d.persist(), "inline": lambda d: d}[keep](df)


def even_stats(q: JoinQuery) -> Stats:
    """Stand-in statistics for streams and for plans that shall not depend on data: equal sizes, selective predicates."""
    return Stats({n: 1e6 for n in q.names}, {e: 1e-6 for e in q.edges()})


def counted_stats(q: JoinQuery) -> Stats:
    """Sizes as they are, equalities as if to a key, other predicates as if they held for every pair: for guards."""
    size = {r.name: float((r.df.filter(r.where) if r.where else r.df).count()) for r in q.relations}
    keyed = {p.pair for p in q.predicates if p.equi}
    return Stats(size, {e: 1 / max(1.0, *(size[n] for n in e)) if e in keyed else 1.0 for e in q.edges()})


def guard(q: JoinQuery, orders: Orders, options: Options, stats: Stats | None) -> None:
    """Refuse hops that would compare all pairs of huge sides: those without an equality, a window or a band to bin by.

    Without statistics the relations are counted, but only if there is such a hop.
    """
    for order in orders.values():
        met = order[0].leaves
        for target in order[1:]:
            predicates = q.between(met, target.leaves)
            free = options.local == "nested" or not any(p.equi for p in predicates)
            local = chosen_local(q, met, target, options.local)
            if free and local not in ("time", "range") and not in_bins(q, target, local):
                stats = stats or counted_stats(q)
                local_join.refuse_if_quadratic(join_size(met, stats), join_size(target.leaves, stats))
            met = (*met, *target.leaves)


def chosen_orders(node: Fused, stats: Stats, resources: Resources, orders: Callable | dict | None) -> Orders:
    if isinstance(orders, dict):
        return orders
    return (orders or greedy_orders)(node, stats, resources)


def frames_of(q: JoinQuery, node: Fused, stats: Stats | None, resources: Resources, options: Options, orders: Callable | None = None) -> dict[Node, DataFrame]:
    """The stores of an operator's children; inner results are computed and kept first."""
    out: dict[Node, DataFrame] = {}
    for child in node.children:
        if isinstance(child, Leaf):
            out[child] = store(q, child.name)
        else:
            out[child] = materialize(operator(q, child, stats, resources, options, orders), options.keep)
    return out


def operator(q: JoinQuery, node: Fused, stats: Stats | None, resources: Resources, options: Options, orders: Callable | dict | None = None) -> DataFrame:
    """All composite rows of one operator."""
    chosen = chosen_orders(node, stats or planned(q), resources, orders)
    guard(q, chosen, options, stats)
    frames = frames_of(q, node, stats, resources, options, orders if callable(orders) else None)
    return merged(list(chains(q, node, frames, chosen, options).values()))


def project(q: JoinQuery, rows: DataFrame) -> DataFrame:
    return rows.select(*[F.col(flat(r, c)).alias(c) for r, c in q.columns()])


def tree_join(q: JoinQuery, tree: Fused, stats: Stats | None = None, resources: Resources | None = None, options: Options = Options(), orders: Callable | dict | None = None) -> DataFrame:
    """The query's rows by a tree of probe joins."""
    return project(q, operator(q, tree, stats, resources or Resources(options.tasks), options, orders))


def probe_join(q: JoinQuery, stats: Stats | None = None, resources: Resources | None = None, options: Options = Options(), orders: Callable | dict | None = None) -> DataFrame:
    """The query's rows by one operator over all relations."""
    return tree_join(q, flat_tree(q.names), stats, resources, options, orders)


def fused_join(q: JoinQuery) -> DataFrame:
    """All results in one pass, with the latest component as ``anchor``: same rows, one scan per input.

    The order condition only decides which chain makes a result, so without chains a plain join with
    the windows is enough, and the anchor is read off the keys.
    """
    rows, met = None, ()
    for name in connected_order(q):
        held = store(q, name).withColumnsRenamed({KEY: f"_key_{name}", EXPIRES: f"_expires_{name}"})
        if rows is None:
            rows = held
        else:
            rows = local_join.join(rows, held, q.between(met, (name,)), [])
        met = (*met, name)
    latest = F.greatest(*[F.col(f"_key_{n}") for n in q.names])
    expires = F.least(*[F.col(f"_expires_{n}") for n in q.names]) if len(q.names) > 1 else F.lit(FOREVER)
    if any(r.window is not None for r in q.relations):
        rows = rows.filter(latest["at"] < expires)
    names = F.array(*[F.lit(n) for n in q.names])
    return rows.withColumn("anchor", F.element_at(names, latest["rel"] + 1))


def connected_order(q: JoinQuery) -> list[str]:
    """The relations in an order in which each one has a predicate with an earlier one, if the graph allows."""
    out = [q.names[0]]
    while len(out) < len(q.names):
        near = [n for n in q.names if n not in out and q.between(out, (n,))]
        out.append((near or [n for n in q.names if n not in out])[0])
    return out


def observed_chain(q: JoinQuery, frames: dict[Node, DataFrame], order: tuple[Node, ...], options: Options = Options()) -> tuple[DataFrame, list[Observation]]:
    """A chain whose partials before each hop are counted while it runs (an estimate under retries)."""
    seen: list[Observation] = []

    def observer(i: int, rows: DataFrame) -> DataFrame:
        seen.append(Observation(f"hop_{order[0]}_{i}"))
        return rows.observe(seen[-1], F.count(F.lit(1)).alias("partials"))

    return probe_chain(q, frames, order, options, observer), seen
