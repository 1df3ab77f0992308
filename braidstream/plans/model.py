"""The query model: relations with windows, pairwise predicates, join graphs.

A query joins relations under a conjunction of predicates, each over one pair of relations. Every
row has an arrival time; rows are ordered by ``(arrival, position of the relation, row id)``, which
is total even where arrivals tie. A relation's window admits a row at time t only if it arrived
strictly later than ``t - window``; no window means the full history.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEPARATOR = "__"
KINDS = ("equi", "band", "inequality", "similarity", "udf", "theta")


@dataclass(frozen=True)
class Relation:
    """A named input. ``arrival`` is an SQL expression for a timestamp, ``rid`` one for a row id that
    is unique in the relation (by default a hash of the needed columns), ``where`` a selection that is
    applied before anything is stored, ``window`` seconds or None."""

    name: str
    df: DataFrame
    arrival: str
    columns: tuple[str, ...]
    window: float | None = None
    where: str | None = None
    rid: str | None = None


@dataclass(frozen=True)
class Predicate:
    """A condition over two relations, as SQL with ``relation.column`` names.

    ``equi`` names the two columns of an equality, ``band`` two numeric columns and a width; both let
    executors avoid comparing all pairs. ``udf`` builds a boolean column from a function instead of SQL.
    """

    left: str
    right: str
    expr: str
    kind: str = "theta"
    equi: tuple[str, str] | None = None
    band: tuple[str, str, float] | None = None
    udf: Callable[[], Column] | None = field(default=None, compare=False)

    @property
    def pair(self) -> frozenset[str]:
        return frozenset((self.left, self.right))

    def column(self) -> Column:
        return self.udf() if self.udf else F.expr(flat_names(self.expr, (self.left, self.right)))


def flat(relation: str, column: str) -> str:
    """The name of a relation's column in a composite row."""
    return f"{relation}{SEPARATOR}{column}"


def flat_names(expr: str, relations: Iterable[str]) -> str:
    """Turn ``relation.column`` into the flat names of composite rows."""
    names = "|".join(map(re.escape, relations))
    return re.sub(rf"\b({names})\.(\w+)", lambda m: flat(m[1], m[2]), expr)


def equi(left: str, left_column: str, right: str, right_column: str) -> Predicate:
    return Predicate(left, right, f"{left}.{left_column} = {right}.{right_column}", "equi", equi=(left_column, right_column))


def band(left: str, left_column: str, right: str, right_column: str, width: float) -> Predicate:
    return Predicate(left, right, f"abs({left}.{left_column} - {right}.{right_column}) <= {width}", "band", band=(left_column, right_column, width))


def theta(left: str, right: str, expr: str, kind: str = "theta") -> Predicate:
    return Predicate(left, right, expr, kind)


def udf_predicate(left: str, left_column: str, right: str, right_column: str, fn: Callable) -> Predicate:
    """Any computable condition: ``fn`` is a boolean pandas UDF over one column of either side."""
    build = lambda: fn(F.col(flat(left, left_column)), F.col(flat(right, right_column)))
    return Predicate(left, right, f"udf({left}.{left_column}, {right}.{right_column})", "udf", udf=build)


@dataclass(frozen=True)
class JoinQuery:
    """Relations in a fixed order, predicates, and the columns of the result."""

    relations: tuple[Relation, ...]
    predicates: tuple[Predicate, ...]
    output: tuple[tuple[str, str], ...] = ()

    def __post_init__(self):
        if len(self.relations) < 2:
            raise ValueError("a join needs at least two relations")
        if len(set(self.names)) != len(self.names):
            raise ValueError("relation names must differ")
        for p in self.predicates:
            if p.left == p.right or not p.pair <= set(self.names):
                raise ValueError(f"a predicate needs two different known relations: {p.expr}")
            if p.kind not in KINDS:
                raise ValueError(f"unknown kind of predicate: {p.kind}")
        for r in self.relations:
            if r.window is not None and r.window < 0:
                raise ValueError(f"negative window: {r.name}")

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(r.name for r in self.relations)

    def relation(self, name: str) -> Relation:
        return next(r for r in self.relations if r.name == name)

    def position(self, name: str) -> int:
        return self.names.index(name)

    def between(self, some: Iterable[str], others: Iterable[str]) -> list[Predicate]:
        """Predicates with one side in either set."""
        a, b = set(some), set(others)
        return [p for p in self.predicates if (p.left in a and p.right in b) or (p.left in b and p.right in a)]

    def edges(self) -> set[frozenset[str]]:
        return {p.pair for p in self.predicates}

    def neighbours(self, name: str) -> set[str]:
        return {n for e in self.edges() if name in e for n in e if n != name}

    def is_connected(self, some: Iterable[str] | None = None) -> bool:
        names = set(some if some is not None else self.names)
        seen, todo = set(), [next(iter(names))]
        while todo:
            at = todo.pop()
            if at not in seen:
                seen.add(at)
                todo += [n for n in self.neighbours(at) if n in names]
        return seen == names

    def is_cyclic(self) -> bool:
        return self.is_connected() and len(self.edges()) > len(self.names) - 1

    def is_chain(self) -> bool:
        """Whether the join graph is a path."""
        degrees = [len(self.neighbours(n)) for n in self.names]
        return self.is_connected() and len(self.edges()) == len(self.names) - 1 and max(degrees) <= 2

    def chain_order(self) -> tuple[str, ...]:
        """The relations along the path, from the end that comes first in the query."""
        if not self.is_chain():
            raise ValueError("the join graph is not a chain")
        at = next(n for n in self.names if len(self.neighbours(n)) == 1)
        out = [at]
        while following := [n for n in self.neighbours(out[-1]) if n not in out]:
            out.append(following[0])
        return tuple(out)

    def columns(self) -> tuple[tuple[str, str], ...]:
        return self.output or tuple((r.name, c) for r in self.relations for c in r.columns)

    def with_windows(self, windows: dict[str, float | None]) -> JoinQuery:
        return replace(self, relations=tuple(replace(r, window=windows.get(r.name, r.window)) for r in self.relations))

    def with_frames(self, frames: dict[str, DataFrame]) -> JoinQuery:
        return replace(self, relations=tuple(replace(r, df=frames.get(r.name, r.df)) for r in self.relations))


class QueryBuilder:
    """Step by step: ``query().relation(...).on(...).where(...).select(...).build()``."""

    def __init__(self):
        self._relations: list[Relation] = []
        self._predicates: list[Predicate] = []
        self._output: list[tuple[str, str]] = []

    def relation(self, name: str, df: DataFrame, arrival: str, columns: Iterable[str], **more) -> QueryBuilder:
        self._relations.append(Relation(name, df, arrival, tuple(columns), **more))
        return self

    def on(self, left: str, right: str) -> QueryBuilder:
        """An equality of two ``relation.column`` names."""
        (a, x), (b, y) = left.split("."), right.split(".")
        self._predicates.append(equi(a, x, b, y))
        return self

    def where(self, left: str, right: str, expr: str, kind: str = "theta") -> QueryBuilder:
        self._predicates.append(theta(left, right, expr, kind))
        return self

    def within(self, left: str, right: str, width: float) -> QueryBuilder:
        (a, x), (b, y) = left.split("."), right.split(".")
        self._predicates.append(band(a, x, b, y, width))
        return self

    def select(self, *names: str) -> QueryBuilder:
        self._output += [tuple(n.split(".", 1)) for n in names]
        return self

    def build(self) -> JoinQuery:
        return JoinQuery(tuple(self._relations), tuple(self._predicates), tuple(self._output))


def query() -> QueryBuilder:
    return QueryBuilder()


@dataclass(frozen=True)
class Stats:
    """Sizes per relation (or arrival rates times windows) and selectivities per pair."""

    size: dict[str, float]
    selectivity: dict[frozenset[str], float]
    rate: dict[str, float] = field(default_factory=dict)

    def between(self, a: str, b: str) -> float:
        return self.selectivity.get(frozenset((a, b)), 1.0)


@dataclass(frozen=True)
class Resources:
    """Tasks per store: fixed (one number or one per relation), or from a task's capacity in rows."""

    parallelism: dict[str, int] | int = 1
    task_capacity: float | None = None
    budget: float | None = None
