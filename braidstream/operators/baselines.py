"""The methods that the probe join is compared with."""

from __future__ import annotations

import math
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from braidstream.functions.arrival import EXPIRES, KEY
from braidstream.operators import execute, local_join
from braidstream.operators.execute import Options, project, store, tree_join
from braidstream.plans.model import JoinQuery, Resources, Stats, flat
from braidstream.plans.statistics import planned
from braidstream.plans.tree import left_deep


def native_join(q: JoinQuery) -> DataFrame:
    """Plain joins in the user's order; Catalyst decides the rest. Also the brute-force definition of the result."""
    return project(q, execute.fused_join(q))


def cascade(q: JoinQuery, order=None, stats: Stats | None = None, options: Options = Options()) -> DataFrame:
    """Left-deep binary joins, every intermediate result materialized."""
    return tree_join(q, left_deep(order or execute.connected_order(q)), stats, None, options)


def biclique_join(q: JoinQuery, n_r: int, n_s: int) -> DataFrame:
    """Two relations, each stored once over its own units; a tuple probes all units of the other side."""
    return _biclique(q, n_r, n_s, "nested")


def _biclique(q: JoinQuery, n_r: int, n_s: int, local: str, meter=None) -> DataFrame:
    if len(q.names) != 2:
        raise ValueError("the biclique joins two relations")
    r, s = q.names
    frames = {n: store(q, n) for n in q.names}
    parts = [execute.hop(q, frames[a], (a,), frames[b], execute.Leaf(b), Options(local=local, tasks=n, meter=meter)) for a, b, n in ((r, s, n_s), (s, r, n_r))]
    return project(q, execute.merged(parts))


def biclique_groups(q: JoinQuery, n_r: int, n_s: int) -> DataFrame:
    """The biclique for an equality: units by key, so a probe goes to one unit of the other side."""
    return _biclique(q, n_r, n_s, "keyed")


#: Rows of the largest relation, by Catalyst's statistics, up to which one task holds hash indexes in memory.
CENTRAL_ROWS = 500_000


def central_join(q: JoinQuery) -> DataFrame:
    """Iterative probing in one task: with hash indexes while they fit into memory, else with sorted ones, which can spill."""
    one = q.with_frames({r.name: r.df.coalesce(1) for r in q.relations})
    local = "hash" if max(planned(q).size.values()) <= CENTRAL_ROWS else "merge"
    return execute.probe_join(one, None, Resources(1), Options(local=local, tasks=1)).coalesce(1)


def choose_shares(p: int, sizes: dict[str, float]) -> dict[str, int]:
    """Shares whose product is at most ``p`` and whose rows per cell are least, over all such products."""
    names = list(sizes)

    def products(k: int, most: int) -> Iterator[tuple[int, ...]]:
        """Tuples of k numbers whose product is at most ``most``: as many as there are, not most to the power k."""
        if not k:
            yield ()
            return
        for first in range(1, most + 1):
            for rest in products(k - 1, most // first):
                yield (first, *rest)

    best = min(products(len(names), p), key=lambda shares: (sum(sizes[n] / s for n, s in zip(names, shares)), shares))
    return dict(zip(names, best))


def key_classes(q: JoinQuery) -> list[frozenset[tuple[str, str]]]:
    """Columns that equalities tie together, class by class: the dimensions of a hypercube by keys."""
    classes: list[frozenset[tuple[str, str]]] = []
    for p in q.predicates:
        if p.equi:
            pair = frozenset({(p.left, p.equi[0]), (p.right, p.equi[1])})
            near = [c for c in classes if c & pair]
            classes = [c for c in classes if c not in near] + [pair.union(*near)]
    return sorted(classes, key=sorted)


def coordinates(q: JoinQuery, shares: dict[str, int] | list[int]) -> dict[str, list[tuple[int, Column | None]]]:
    """For each relation its place in every dimension: a share and the row's own number there, or None if it is copied along it.

    ``shares`` by relation give every relation a dimension of its own, with a hash of the row id; a list of them gives one
    to every class of equal columns, so that a relation is copied only along those that it has no column of.
    """
    out: dict[str, list[tuple[int, Column | None]]] = {}
    for name in q.names:
        if isinstance(shares, dict):
            own = {n: F.col(f"_key_{name}")["rid"] for n in q.names if n == name}
            out[name] = [(shares[n], own.get(n)) for n in q.names]
        else:
            columns = [next((F.col(flat(r, c)) for r, c in sorted(k) if r == name), None) for k in key_classes(q)]
            out[name] = list(zip(shares, columns, strict=True))
    return out


def hypercube_join(q: JoinQuery, shares: dict[str, int] | list[int]) -> DataFrame:
    """Each row is sent once to all cells of a hypercube that could hold a partner (see ``coordinates``); cells join by themselves."""
    rows, met, places = None, (), coordinates(q, shares)
    cells = [f"_cell_{i}" for i in range(len(places[q.names[0]]))]
    for name in execute.connected_order(q):
        held = store(q, name).withColumnsRenamed({KEY: f"_key_{name}", EXPIRES: f"_expires_{name}"})
        for cell, (share, own) in zip(cells, places[name]):
            number = F.explode(F.sequence(F.lit(0), F.lit(share - 1))) if own is None else F.pmod(F.xxhash64(own), F.lit(share)).cast("int")
            held = held.withColumn(cell, number)
        if rows is None:
            rows = held
        else:
            right = held.withColumnsRenamed({c: f"{c}_r" for c in cells})
            same = [F.col(c) == F.col(f"{c}_r") for c in cells]
            rows = local_join.join(rows, right, q.between(met, (name,)), same).drop(*[f"{c}_r" for c in cells])
        met = (*met, name)
    latest = F.greatest(*[F.col(f"_key_{n}") for n in q.names])
    if any(r.window is not None for r in q.relations):
        rows = rows.filter(latest["at"] < F.least(*[F.col(f"_expires_{n}") for n in q.names]))
    return project(q, rows)


def hypercube_copies(q: JoinQuery, shares: dict[str, int] | list[int]) -> DataFrame:
    """Rows that every relation sends: its size times the shares along which it is copied."""
    parts, places = [], coordinates(q, shares)
    for n in q.names:
        factor = math.prod(share for share, own in places[n] if own is None)
        parts.append(store(q, n).agg(F.count("*").alias("stored")).select(F.lit(n).alias("relation"), "stored", (F.col("stored") * factor).alias("copies")))
    return execute.merged(parts)
