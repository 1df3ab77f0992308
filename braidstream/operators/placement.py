"""Stores over tasks, and the routing of partial results to them.

"Random" placement is a hash of the row id: balanced whatever the attributes look like, and the same
when a lost task is run again. Placement by attributes sends equal values to one task, and a probe that
knows them to that task only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TASK = "_task"


def random_task(rid: Column, n: int) -> Column:
    return F.pmod(F.xxhash64(rid), F.lit(n)).cast("int")


def keyed_task(attributes: list[Column], n: int) -> Column:
    return F.pmod(F.xxhash64(*attributes), F.lit(n)).cast("int")


def place_random(df: DataFrame, rid: Column, n: int) -> DataFrame:
    """Every row in one task, evenly."""
    return df.withColumn(TASK, random_task(rid, n))


def place_by_key(df: DataFrame, attributes: list[str], n: int) -> DataFrame:
    """Every row in the task of its attributes."""
    return df.withColumn(TASK, keyed_task([F.col(a) for a in attributes], n))


def route_broadcast(df: DataFrame, n: int) -> DataFrame:
    """A copy of every row for each task."""
    return df.withColumn(TASK, F.explode(F.sequence(F.lit(0), F.lit(n - 1))))


def route_keyed(df: DataFrame, attributes: list[str], n: int) -> DataFrame:
    """One copy, for the task that holds the attributes' values."""
    return place_by_key(df, attributes, n)


def route_random(df: DataFrame, rid: Column, n: int) -> DataFrame:
    """One copy for one task: right for storing, loses results when probing a store of several tasks."""
    return place_random(df, rid, n)


def route_udtf_tasks(df: DataFrame, n: int) -> DataFrame:
    """As ``route_broadcast``, by a Python table function; ``explode`` stays in the JVM and is the better choice."""
    from braidstream.operators.relational import RouteTasks

    spark = df.sparkSession
    spark.udtf.register("route_tasks", RouteTasks)
    return spark.sql(f"SELECT r.*, t.task FROM {{rows}} r, LATERAL route_tasks({int(n)}) t", rows=df)


def task_sizes(store: DataFrame) -> DataFrame:
    """One row with a map from task to stored rows."""
    counts = store.groupBy(TASK).agg(F.count("*").alias("n"))
    return counts.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(TASK, "n")))).alias("sizes"))
