"""Helpers that several operators share."""

from __future__ import annotations

import gc
import re
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """The named columns of a table; other columns are never read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*cols)


def whole_text(col: str = "text") -> Column:
    """A text column in which null counts as the empty text."""
    return F.coalesce(F.col(col), F.lit(""))


def shuffle_width(spark: SparkSession) -> int:
    """The number of shuffle partitions that the session's owner has chosen for this data size."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def map_rows(df: DataFrame, make: Callable[[], Callable[[list[list]], list[list]]], schema: str) -> DataFrame:
    """Run a list-of-columns function over Arrow batches.

    ``make`` is called once per task on the executor and returns the function that turns the
    columns of a batch (Python lists) into the output columns.
    """
    names, types = _fields(df.sparkSession, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            out = work([c.to_pylist() for c in batch.columns])
            if out and len(out[0]):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], names)

    return df.mapInArrow(run, schema)


def kept_rows(df: DataFrame, make: Callable[[], Callable[[dict[str, list]], list[bool]]], reads: list[str]) -> DataFrame:
    """The rows that a function of some columns keeps, with all their columns.

    ``make`` is called once per task; its function gets the columns named in ``reads`` as lists.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep = make()
        for batch in batches:
            for a in range(0, batch.num_rows, 1000):
                some = batch.slice(a, 1000)
                yield some.filter(pa.array(keep({c: some.column(c).to_pylist() for c in reads}), pa.bool_()))

    return df.mapInArrow(run, df.schema)


def _fields(spark: SparkSession, schema: str) -> tuple[list[str], list[pa.DataType]]:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))
    return list(arrow.names), list(arrow.types)


def saved(df: DataFrame) -> DataFrame:
    """The same rows with their lineage cut, kept where every executor can read them.

    The folder is the session's ``spark.checkpoint.dir``; one of our own is set only where the
    session names none and runs in a single process (local tests).
    """
    spark = df.sparkSession
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="tokenmesh-"))
    return df.checkpoint()


def swept(spark: SparkSession) -> None:
    """Let the driver's JVM collect garbage between the phases of a long operator.

    Spark frees the shuffle files, broadcasts and checkpoints of finished phases only when their handles are collected, which a large or
    quiet heap puts off.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()
