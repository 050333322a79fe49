"""Reading and writing tables."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """The named columns of a given table; others are never read."""
    rows = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return rows.select(*cols) if cols else rows


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options: str) -> DataFrame:
    """A user's own data in any format that the session knows (csv, json, orc, text, parquet)."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_run(rows: DataFrame, path: str, run_id: str, fmt: str = "parquet") -> None:
    """Write a run's rows; writing the same run again replaces them and leaves other runs alone."""
    from pyspark.sql import functions as F

    rows.withColumn("run_id", F.lit(run_id)).write.format(fmt).partitionBy("run_id").option("partitionOverwriteMode", "dynamic").mode("overwrite").save(path)


def write_shards(shards: DataFrame, path: str | None = None, name: str | None = None, buckets: int = 64) -> None:
    """Shards by node: folders for few nodes (path), or a table of buckets sorted by index (name), which later joins need not shuffle."""
    if name:
        shards.write.bucketBy(buckets, "node").sortBy("node", "idx").mode("overwrite").saveAsTable(name)
    else:
        shards.repartition("node").sortWithinPartitions("idx").write.partitionBy("node").mode("overwrite").parquet(path)


def saved(df: DataFrame) -> DataFrame:
    """The same rows with their lineage cut, in the session's shared checkpoint folder; one of our own only in a single process (local tests)."""
    _shared_folder(df.sparkSession)
    return df.checkpoint()


def _shared_folder(spark: SparkSession) -> str:
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="tokenmesh-"))
    return sc.getCheckpointDir()


def stored(df: DataFrame) -> DataFrame:
    """The same rows by columns, in Parquet beside the checkpoints: a fraction of a checkpoint's size, for large tables that are scanned again and again."""
    path = f"{_shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def saved_anew(df: DataFrame) -> DataFrame:
    """Saved small rows, without the planner's guess of their size, for loops that join what they saved before.

    A saved table keeps the guess, and that of a join is the product of both sides': its digits grow exponentially from round to round,
    until planning takes longer than the work and fills the driver's memory.
    """
    out = saved(df)
    spark = out.sparkSession
    return DataFrame(spark._jsparkSession.createDataFrame(out._jdf.toJavaRDD(), out._jdf.schema()), spark)
