"""Native Structured Streaming: watermarks, stream-stream cascades and a co-located multi-way operator."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from braidstream.functions.arrival import micros
from braidstream.operators.placement import random_task
from braidstream.plans.model import JoinQuery, flat

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def with_delay(df: DataFrame, column: str, delay: str) -> DataFrame:
    """Rows may come late by ``delay``; state is kept that much longer."""
    return df.withWatermark(column, delay)


def dedupe(df: DataFrame, keys: list[str], column: str, delay: str) -> DataFrame:
    """Drop repeats of a key that lie within the delay of each other."""
    return df.withWatermark(column, delay).dropDuplicatesWithinWatermark(keys)


def stream_cascade(q: JoinQuery, order: list[str], delay: str = "0 seconds", tasks: int = 4) -> DataFrame:
    """A cascade of stream-stream joins in append mode; every relation needs a window.

    Spark joins streams only by an equality. Where a pair has none, routing supplies it: the new
    side lies over ``tasks`` by a hash and the other side is copied to each of them. After each join one
    event-time column is left; the others go on as micros.
    """
    windows = {r.name: r.window for r in q.relations}
    if None in windows.values():
        raise ValueError("a stream-stream join needs finite windows")

    def side(name: str) -> DataFrame:
        r = q.relation(name)
        rows = r.df.filter(r.where) if r.where else r.df
        at = F.expr(r.arrival)
        return rows.select(*[F.col(c).alias(flat(name, c)) for c in r.columns], at.alias(f"_time_{name}"), micros(at).alias(f"_us_{name}")).withWatermark(f"_time_{name}", delay)

    rows, met, clock = side(order[0]), [order[0]], order[0]
    for name in order[1:]:
        right = side(name)
        predicates = q.between(met, (name,))
        if any(p.equi for p in predicates):
            conditions = [p.column() for p in predicates]
        else:
            right = right.withColumn("_task", random_task(F.col(f"_us_{name}"), tasks))
            numbers = F.array(*[F.lit(i) for i in range(tasks)])
            rows = rows.withColumn("_probe_task", F.explode(numbers))
            conditions = [F.col("_probe_task") == F.col("_task"), *(p.column() for p in predicates)]
        left_time, right_time = F.col(f"_time_{clock}"), F.col(f"_time_{name}")
        conditions += [right_time < left_time + seconds(windows[clock]), left_time < right_time + seconds(windows[name])]
        rows = rows.join(right, reduce(lambda a, b: a & b, conditions)).drop("_task", "_probe_task", f"_time_{name}")
        met.append(name)
    last = F.greatest(*[F.col(f"_us_{n}") for n in met])
    alive = F.least(*[F.col(f"_us_{n}") + F.lit(int(windows[n] * 1_000_000)) for n in met])
    return rows.filter(last < alive).select(*[F.col(flat(r, c)).alias(c) for r, c in q.columns()])


def seconds(n: float):
    return F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(n))


#: Tells which rows of a frame of chosen rows, with columns ``relation_column``, may stand together; gets the relations chosen so far.
Matches = Callable[[pd.DataFrame, frozenset[str]], "pd.Series"]


class ProbeProcessor(StatefulProcessor):
    """All stores of a multi-way join in the state of one key: each batch of rows is stored and probes the others.

    Input rows have ``relation``, ``at`` (micros), ``rid`` and the ``columns``. A new combination has a new row; it is made
    for the last relation, in the order of ``windows``, that has one: rows new there, all rows of the relations before
    it, stored rows of those behind. Probes are frames that grow store by store along ``orders``, never single rows. New
    rows are appended to the state; a store is written anew only when most of its rows are out of their window and the
    delay, so a batch costs in proportion to what is alive.
    """

    def __init__(self, windows: dict[str, float], columns: dict[str, str], matches: Matches | None = None, orders: dict[str, list[str]] | None = None):
        self.windows, self.columns, self.matches = {n: int(w * 1_000_000) for n, w in windows.items()}, columns, matches
        self.orders = orders or {n: [n, *(m for m in windows if m != n)] for n in windows}
        self.fields = ["at", "rid", *columns]

    def init(self, handle: StatefulProcessorHandle) -> None:
        schema = ", ".join(["at long", "rid long", *(f"{c} {t}" for c, t in self.columns.items())])
        self.stores = {n: handle.getListState(f"store_{n}", schema) for n in self.windows}

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        names = list(self.windows)
        came = pd.concat(list(rows), ignore_index=True)
        new = {n: came.loc[came["relation"] == n, self.fields].reset_index(drop=True) for n in names}
        old = {n: pd.DataFrame(list(s.get()), columns=self.fields).astype(new[n].dtypes.to_dict()) for n, s in self.stores.items()}
        every = {n: pd.concat([old[n], new[n]], ignore_index=True) for n in names}
        out = []
        for i, n in enumerate(names):
            if len(new[n]):
                sides = {m: every[m] if j < i else new[m] if j == i else old[m] for j, m in enumerate(names)}
                out.append(self.probe(self.orders[n], sides))
        limit = timer_values.getCurrentWatermarkInMs() * 1000
        for n, s in self.stores.items():
            alive = every[n][every[n]["at"] > limit - self.windows[n]]
            if 2 * len(alive) < len(every[n]):
                s.put(list(alive.itertuples(index=False, name=None)))
            elif len(new[n]):
                s.appendList(list(new[n].itertuples(index=False, name=None)))
        found = pd.concat(out, ignore_index=True) if out else pd.DataFrame(columns=[f"{n}_rid" for n in names])
        yield found[[f"{n}_rid" for n in names]].astype("int64")

    def probe(self, order: list[str], sides: dict[str, pd.DataFrame]) -> pd.DataFrame:
        """Combinations of one row from each side, pruned at every store."""
        rows, met = None, []
        for n in order:
            side = sides[n].add_prefix(f"{n}_")
            rows = side if rows is None else rows.merge(side, how="cross")
            met.append(n)
            latest = rows[[f"{m}_at" for m in met]].max(axis=1)
            expires = pd.concat([rows[f"{m}_at"] + self.windows[m] for m in met], axis=1).min(axis=1)
            rows = rows[latest < expires]
            if self.matches and len(rows):
                rows = rows[self.matches(rows, frozenset(met))]
        return rows

    def close(self) -> None:
        pass


def colocated_join(rows: DataFrame, key: str, windows: dict[str, float], matches: Matches | None = None, columns: dict[str, str] | None = None, orders: dict[str, list[str]] | None = None) -> DataFrame:
    """The multi-way join of one tagged stream with ``relation, at, rid``, further ``columns`` and a watermark, by a shared key or cell."""
    schema = ", ".join(f"{n}_rid long" for n in windows)
    return rows.groupBy(key).transformWithStateInPandas(ProbeProcessor(windows, columns or {}, matches, orders), schema, "Append", "EventTime")
