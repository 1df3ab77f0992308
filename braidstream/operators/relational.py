"""The operators around the join methods: lazy functions over DataFrames."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from braidstream.functions.scalar import bin_of


def select_where(df: DataFrame, columns: Sequence[str], condition: str) -> DataFrame:
    """Selection and projection; both reach the scan."""
    return df.filter(condition).select(*columns)


def equi_join(left: DataFrame, right: DataFrame, on: str | list[str] | Column, how: str = "inner", hint: str | None = None) -> DataFrame:
    return left.join(right.hint(hint) if hint else right, on, how)


def band_join(left: DataFrame, right: DataFrame, left_column: str, right_column: str, width: float) -> DataFrame:
    """Pairs within ``width``: the left side goes to its bin and both neighbours."""
    bins = F.explode(F.sequence(bin_of(F.col(left_column), width) - 1, bin_of(F.col(left_column), width) + 1))
    a = left.filter(F.col(left_column).isNotNull()).withColumn("_bin", bins)
    b = right.filter(F.col(right_column).isNotNull()).withColumn("_bin", bin_of(F.col(right_column), width))
    return a.join(b, "_bin").filter(F.abs(F.col(left_column) - F.col(right_column)) <= width).drop("_bin")


def overlap_join(left: DataFrame, right: DataFrame, left_span: tuple[str, str], right_span: tuple[str, str], width: float, keys: Sequence[tuple[str, str]] = ()) -> DataFrame:
    """Pairs of spans that share a point, of rows equal in ``keys`` (left and right columns); a pair is kept in the first bin that both have.

    Keys join together with the bins, so rows of different keys never meet.
    """
    def binned(df: DataFrame, span: tuple[str, str], name: str) -> DataFrame:
        whole = df.filter(F.col(span[0]) <= F.col(span[1]))
        return whole.withColumn("_first" + name, bin_of(F.col(span[0]), width)).withColumn("_bin", F.explode(F.sequence(bin_of(F.col(span[0]), width), bin_of(F.col(span[1]), width))))

    a, b = binned(left, left_span, "_l"), binned(right, right_span, "_r").withColumnRenamed("_bin", "_right_bin")
    same = F.col("_bin") == F.col("_right_bin")
    for x, y in keys:
        same = same & (F.col(x) == F.col(y))
    rows = a.join(b, same).drop("_right_bin")
    meet = (F.col(left_span[0]) <= F.col(right_span[1])) & (F.col(right_span[0]) <= F.col(left_span[1]))
    return rows.filter(meet & (F.col("_bin") == F.greatest("_first_l", "_first_r"))).drop("_bin", "_first_l", "_first_r")


def asof_join(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, take: Sequence[str]) -> DataFrame:
    """Each left row with the latest right row of the same key at or before its time; no pair is ever formed."""
    fields = F.struct(right_time, *take)
    a = left.select(F.col(by).alias("_by"), F.col(left_time).alias("_at"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(fields).schema[0].dataType).alias("_held"))
    b = right.select(F.col(by).alias("_by"), F.col(right_time).alias("_at"), F.lit(0).alias("_side"), F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("_row"), fields.alias("_held"))
    upto = Window.partitionBy("_by").orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    rows = a.unionByName(b).withColumn("_held", F.last("_held", ignorenulls=True).over(upto)).filter("_side = 1")
    return rows.select("_row.*", *[F.col(f"_held.{c}").alias(c) for c in take])


def has_partner(left: DataFrame, right: DataFrame, condition: Column | str) -> DataFrame:
    return left.join(right, condition, "left_semi")


def no_partner(left: DataFrame, right: DataFrame, condition: Column | str) -> DataFrame:
    return left.join(right, condition, "left_anti")


def outer_join(left: DataFrame, right: DataFrame, on: Column | str | list[str], side: str = "left") -> DataFrame:
    return left.join(right, on, side)


def cross(left: DataFrame, right: DataFrame, max_rows: int) -> DataFrame:
    """The full product, refused where it would exceed ``max_rows``."""
    n = left.count() * right.count()
    if n > max_rows:
        raise ValueError(f"a product of {n} rows; at most {max_rows} are allowed")
    return left.crossJoin(right)


def aggregate(df: DataFrame, keys: Sequence[str], **aggregates: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*[c.alias(n) for n, c in aggregates.items()])


def count_distinct(df: DataFrame, keys: Sequence[str], column: str, approximate: bool = False) -> DataFrame:
    f = F.approx_count_distinct(column) if approximate else F.count_distinct(column)
    return df.groupBy(*keys).agg(f.alias("n_distinct"))


def multi_level(df: DataFrame, kind: str, keys: Sequence[str], **aggregates: Column) -> DataFrame:
    """``rollup`` or ``cube`` with the level of each row."""
    return getattr(df, kind)(*keys).agg(F.grouping_id().alias("level"), *[c.alias(n) for n, c in aggregates.items()])


def quantiles(df: DataFrame, column: str, at: Sequence[float], keys: Sequence[str] = (), approximate: bool = False) -> DataFrame:
    f = F.percentile_approx if approximate else F.percentile
    return df.groupBy(*keys).agg(f(column, list(at)).alias("q")).select(*keys, *[F.col("q")[i].alias(f"p{str(p)[2:]}") for i, p in enumerate(at)])


def rank_by(df: DataFrame, partition: Sequence[str], order: Sequence, kind: str = "row_number", name: str = "rank") -> DataFrame:
    f = F.ntile(4) if kind == "ntile" else getattr(F, kind)()
    return df.withColumn(name, f.over(Window.partitionBy(*partition).orderBy(*order)))


def neighbours(df: DataFrame, partition: Sequence[str], order: Sequence, column: str) -> DataFrame:
    """The column's value in the row before and after."""
    w = Window.partitionBy(*partition).orderBy(*order)
    return df.withColumns({f"{column}_before": F.lag(column).over(w), f"{column}_after": F.lead(column).over(w)})


def running(df: DataFrame, partition: Sequence[str], order: Sequence, value: Column, name: str, rows_before: int | None = None) -> DataFrame:
    w = Window.partitionBy(*partition).orderBy(*order)
    first = Window.unboundedPreceding if rows_before is None else -rows_before
    return df.withColumn(name, value.over(w.rowsBetween(first, 0)))


def in_range(df: DataFrame, partition: Sequence[str], seconds_column: str, before: int, name: str) -> DataFrame:
    """How many rows lie at most ``before`` units earlier, the row itself included."""
    w = Window.partitionBy(*partition).orderBy(seconds_column).rangeBetween(-before, 0)
    return df.withColumn(name, F.count(F.lit(1)).over(w))


def top_k(df: DataFrame, order: Sequence, k: int, by: Sequence[str] = ()) -> DataFrame:
    """The first k rows, of all or of each group."""
    if not by:
        return df.orderBy(*order).limit(k)
    return rank_by(df, by, order, name="_place").filter(F.col("_place") <= k).drop("_place")


def union_all(*frames: DataFrame) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def minus(left: DataFrame, right: DataFrame, distinct: bool = False) -> DataFrame:
    return left.subtract(right) if distinct else left.exceptAll(right)


def intersect(left: DataFrame, right: DataFrame, distinct: bool = True) -> DataFrame:
    return left.intersect(right) if distinct else left.intersectAll(right)


def arrival_rate(df: DataFrame, time: str, size: str, slide: str | None = None, gap: str | None = None, keys: Sequence[str] = ()) -> DataFrame:
    """Rows per tumbling, sliding or session window, for batches and streams alike."""
    w = F.session_window(time, gap) if gap else F.window(time, size, slide) if slide else F.window(time, size)
    return df.groupBy(*keys, w.alias("w")).agg(F.count("*").alias("n")).select(*keys, F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "n")


@pandas_udf(T.BooleanType())
def close_values(a: pd.Series, b: pd.Series) -> pd.Series:
    """An arbitrary predicate in Python: values within five of each other."""
    return (a - b).abs() <= 5


@pandas_udf(T.DoubleType())
def spread(v: pd.Series) -> float:
    """A user aggregate: the distance from the smallest to the largest value."""
    return float(v.max() - v.min())


@udtf(returnType=T.StructType([T.StructField("task", T.IntegerType())]))
class RouteTasks:
    """A table function that lists the tasks of a store; ``explode`` does the same inside the JVM."""

    def eval(self, n: int):
        for task in range(n):
            yield (task,)
