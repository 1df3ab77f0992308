"""Tables, replayed streams and sinks."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from contextlib import contextmanager
from uuid import uuid4

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def zoned(df: DataFrame) -> DataFrame:
    """Timestamps without a time zone as timestamps, which watermarks need (the session's zone should be UTC)."""
    naive = {f.name: F.col(f.name).cast("timestamp") for f in df.schema.fields if isinstance(f.dataType, T.TimestampNTZType)}
    return df.withColumns(naive) if naive else df


def load_as(spark: SparkSession, fmt: str, path: str, schema: str | T.StructType, **options) -> DataFrame:
    """A csv, json or parquet input with a stated schema."""
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def save_as(df: DataFrame, fmt: str, path: str, **options) -> None:
    df.write.mode("overwrite").options(**options).format(fmt).save(path)


def consume(df: DataFrame) -> None:
    """Run everything and keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def replay_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    """A folder of parquet files as a stream, a bounded number of files in each micro-batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    """A load generator with ``timestamp`` and ``value``."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``; a temporary one only without that setting."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not context.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir()


class SharedFiles:
    """Small text files beside tables, through Hadoop's file systems, so any shared store will do."""

    def __init__(self, spark: SparkSession):
        self.jvm = spark.sparkContext._jvm
        self.settings = spark.sparkContext._jsc.hadoopConfiguration()

    def _at(self, path: str):
        target = self.jvm.org.apache.hadoop.fs.Path(path)
        return target.getFileSystem(self.settings), target

    def names(self, folder: str) -> list[str]:
        system, target = self._at(folder)
        return [f.getPath().getName() for f in system.listStatus(target)] if system.exists(target) else []

    def read(self, path: str) -> str:
        system, target = self._at(path)
        stream = system.open(target)
        try:
            return bytes(stream.readAllBytes()).decode()
        finally:
            stream.close()

    def write(self, path: str, text: str) -> None:
        """Whole or not at all: written beside, then renamed; an older file goes first."""
        system, target = self._at(path)
        _, beside = self._at(f"{path}.part")
        stream = system.create(beside, True)
        try:
            stream.write(bytearray(text.encode()))
        finally:
            stream.close()
        system.delete(target, False)
        if not system.rename(beside, target):
            raise OSError(f"could not rename to {path}")

    def delete(self, path: str) -> None:
        system, target = self._at(path)
        system.delete(target, True)


def written(df: DataFrame) -> DataFrame:
    """Materialize: written once to the shared folder, so several branches read it and a lost executor does not matter."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


@contextmanager
def filed(df: DataFrame) -> Iterator[DataFrame]:
    """The rows in columnar files of the shared folder, which take far less than a checkpoint; they go afterwards."""
    path = f"{shared_folder(df.sparkSession)}/filed-{uuid4().hex}"
    df.write.parquet(path)
    try:
        yield df.sparkSession.read.schema(df.schema).parquet(path)
    finally:
        SharedFiles(df.sparkSession).delete(path)


def observed(seen: Observation, *fields: str) -> dict | None:
    """What an observation saw, or None: a plan whose input turns out to be empty can lose the node that observes."""
    try:
        found = seen.get
    except Py4JJavaError:
        return None
    return found if all(f in found for f in fields) else None


def upsert_batch(df: DataFrame, path: str, batch_id: int) -> None:
    """Write a micro-batch as its own partition; a repeated batch replaces it."""
    writer = df.withColumn("batch_id", F.lit(batch_id).cast("long")).write.mode("overwrite")
    writer.partitionBy("batch_id").option("partitionOverwriteMode", "dynamic").parquet(path)
