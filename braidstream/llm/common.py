"""Helpers shared by the corpus operators: table access, checkpoints and Arrow batch mapping."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; any path that Spark's readers can open will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's ``spark.checkpoint.dir``.

    A local one is made only in local mode without that setting, as in tests.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not context.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    """Write ``df`` once to the shared folder and go on from the files."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> tuple[DataFrame, str]:
    """Write ``df`` as Parquet to the shared folder: the table and its path, to be removed with ``drop``."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def crc_of_id(modulus: int, column: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo ``modulus``: the folds of the labelled operators."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


_RELEASES: dict[str, Callable[[], None]] = {}


def releasable(module: str, release: Callable[[], None]) -> None:
    """Say how to give up what a module keeps in a Python worker between tasks."""
    _RELEASES[module] = release


def claim(module: str) -> None:
    """A worker that turns to a module's tasks gives up what the others have kept."""
    for name, release in _RELEASES.items():
        if name != module:
            release()


def map_batches(df: DataFrame, columns: list[str], schema: str, make: Callable[[], Callable[[dict[str, list]], dict[str, list]]]) -> DataFrame:
    """Run a batch function over ``columns`` in Arrow batches.

    ``make`` is called once for each task and returns the function; it maps lists by column
    name to lists by column name, of any common length. Rows of one Arrow batch are cut into
    slices, so that what is held as Python objects stays small.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    target = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim(make.__module__)
        work = make()
        for batch in batches:
            for start in range(0, batch.num_rows, SLICE_ROWS):
                out = work(batch.slice(start, SLICE_ROWS).to_pydict())
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], f.type) for f in target], schema=target)

    return df.select(*columns).mapInArrow(run, schema)


#: Rows that a batch function sees at a time.
SLICE_ROWS = 512
