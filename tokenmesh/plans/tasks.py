"""Training tasks from the given tables: samples (row_id, features, label) with a constant last feature."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tokenmesh.functions.portable import u_col
from tokenmesh.sources.tables import table

#: Fixed scales of the planted task's measures, and the weights that draw its labels.
PLANTED_SCALE = {"l_quantity": 50.0, "l_extendedprice": 100_000.0, "l_discount": 0.1, "l_tax": 0.1}
PLANTED_WEIGHTS = (2.0, -3.0, 1.5, -1.0, 0.5)


def ten_class(spark: SparkSession, sf_dir: str, width: int = 64) -> DataFrame:
    """Embeddings and their ten labels."""
    rows = table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label")
    return rows.select(F.col("vec_id").cast("string").alias("row_id"), F.concat(F.slice("embedding", 1, width), F.array(F.lit(1.0).cast("float"))).alias("features"), "label")


def two_class(spark: SparkSession, sf_dir: str, width: int = 64) -> DataFrame:
    """The same vectors with two classes, labels below five and the others."""
    return ten_class(spark, sf_dir, width).withColumn("label", (F.col("label") >= 5).cast("int"))


def toxic_text(spark: SparkSession, sf_dir: str, buckets: int = 64) -> DataFrame:
    """Hashed words of the labelled documents; rare positives. Features are root term counts, scaled to length one."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text").join(table(spark, sf_dir, "labels", "doc_id", "toxic"), "doc_id")
    words = docs.select("doc_id", "toxic", F.explode(F.split(F.lower("text"), "[^\\p{L}]+")).alias("word")).where("word <> ''")
    counts = words.groupBy("doc_id", "toxic", F.pmod(F.crc32(F.col("word").cast("binary")), F.lit(buckets)).cast("int").alias("bucket")).count()
    rows = counts.groupBy("doc_id", "toxic").agg(F.map_from_entries(F.collect_list(F.struct("bucket", F.sqrt("count")))).alias("m"), F.sqrt(F.sum("count")).alias("norm"))
    dense = F.transform(F.sequence(F.lit(0), F.lit(buckets - 1)), lambda k: (F.coalesce(F.element_at("m", k), F.lit(0.0)) / F.col("norm")).cast("float"))
    return rows.select(F.col("doc_id").cast("string").alias("row_id"), F.concat(dense, F.array(F.lit(1.0).cast("float"))).alias("features"), F.col("toxic").cast("int").alias("label"))


#: Columns that tell line items apart.
PLANTED_KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax")


def planted_id() -> Column:
    return F.md5(F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"))


def planted(spark: SparkSession, sf_dir: str, seed: int = 7) -> DataFrame:
    """Line items with a label drawn from a known linear model: strong signal, many rows. Synthetic by intention."""
    rows = table(spark, sf_dir, "lineitem", *PLANTED_SCALE, "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    x = [F.col(c) / s - 0.5 for c, s in PLANTED_SCALE.items()]
    score = sum((w * v for w, v in zip(PLANTED_WEIGHTS, x, strict=False)), F.lit(PLANTED_WEIGHTS[-1]))
    key = planted_id()
    label = (u_col(seed, "plant", key) < 1 / (1 + F.exp(-score))).cast("int")
    return rows.select(key.alias("row_id"), F.array(*(v.cast("float") for v in (*x, F.lit(1.0)))).alias("features"), label.alias("label"))


def language_text(spark: SparkSession, sf_dir: str, buckets: int = 32) -> DataFrame:
    """Four-class task: a document's language from hashed letters."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang").where("lang IN ('de', 'en', 'es', 'fr')")
    return _letters(docs.select(F.col("doc_id").cast("string").alias("row_id"), "text", (F.array_position(F.array(*map(F.lit, ("de", "en", "es", "fr"))), F.col("lang")) - 1).cast("int").alias("label")), buckets)


def role_text(spark: SparkSession, sf_dir: str, buckets: int = 32) -> DataFrame:
    """Three-class task: a turn's role from hashed letters."""
    turns = table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text").where("role IN ('assistant', 'system', 'user')")
    label = (F.array_position(F.array(*map(F.lit, ("assistant", "system", "user"))), F.col("role")) - 1).cast("int")
    return _letters(turns.select(F.concat_ws(":", "conv_id", "turn").alias("row_id"), "text", label.alias("label")), buckets)


def page_text(spark: SparkSession, sf_dir: str, buckets: int = 32) -> DataFrame:
    """Two-class task: whether a page is longer than 4,000 characters of markup, from its hashed letters."""
    pages = table(spark, sf_dir, "pages", "page_id", "html")
    return _letters(pages.select(F.col("page_id").cast("string").alias("row_id"), F.regexp_replace("html", "<[^>]*>", " ").alias("text"), (F.length("html") > 4000).cast("int").alias("label")), buckets)


def _letters(rows: DataFrame, buckets: int) -> DataFrame:
    """Shares of letters by bucket, counted where the rows lie."""
    n = F.greatest(F.length("text"), F.lit(1))
    chars = [chr(c) for c in range(ord("a"), ord("a") + min(buckets, 26))] + list("äéèêçñóíüöß"[: max(0, buckets - 26)])
    share = [((F.length("text") - F.length(F.translate(F.lower("text"), c, ""))) / n * 5).cast("float") for c in chars]
    return rows.select("row_id", F.array(*share, F.lit(1.0).cast("float")).alias("features"), "label")


TASKS = {"ten": (ten_class, 10), "two": (two_class, 2), "toxic": (toxic_text, 2), "planted": (planted, 2), "language": (language_text, 4), "role": (role_text, 3), "page": (page_text, 2)}
