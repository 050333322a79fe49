"""Queries of the operators on the given tables, with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _tokenizer(name: str) -> str:
    from tokenmesh import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def _documents(spark: SparkSession, sf_dir: str, *cols: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*cols)


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm import quality

    docs = _documents(spark, sf_dir, "doc_id", "source", "lang", "n_chars", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    return quality.score(docs, quality.train(docs, labels))


def op2_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm.piece_codec import encoding_digests

    return encoding_digests(_documents(spark, sf_dir, "doc_id", "text"), _tokenizer("piece_bpe_32k.model"))


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm.fingerprints import neighbour_likeness

    return neighbour_likeness(_documents(spark, sf_dir, "doc_id", "text"))


def op4_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from tokenmesh.llm import chat

    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    return chat.formatted(turns.withColumn("added", F.lit(False)).unionByName(chat.hostile(spark)))


def op5_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from tokenmesh.llm.vector_search import EVERY, search

    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding"), F.col("vec_id") % EVERY == 0)


def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm import secrets

    return secrets.scan(_documents(spark, sf_dir, "doc_id", "text"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm import language

    docs, vocabulary = _documents(spark, sf_dir, "doc_id", "text", "lang"), _tokenizer("piece_bpe_32k.model")
    return language.identify(docs.select("doc_id", "text"), language.train(docs, vocabulary), vocabulary)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm.packing import pack_documents

    return pack_documents(_documents(spark, sf_dir, "doc_id", "text"), _tokenizer("byte_bpe_50k.tiktoken"))


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm import personal_data

    return personal_data.scan(_documents(spark, sf_dir, "doc_id", "text"))


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenmesh.llm.near_duplicates import near_duplicates

    return near_duplicates(_documents(spark, sf_dir, "doc_id", "text"))


QUERIES = {f.__name__: f for f in (op1_quality, op2_sentencepiece, op3_fingerprints, op4_chat, op5_vector_search, op6_secrets, op7_language, op8_packing, op9_personal_data, op10_near_duplicates)}


def oracles() -> dict[str, str]:
    from tokenmesh.llm import chat, near_duplicates, personal_data, secrets, vector_search

    return {"op4_chat": chat.ORACLE, "op5_vector_search": vector_search.ORACLE, "op6_secrets": secrets.oracle(), "op9_personal_data": personal_data.oracle(), "op10_near_duplicates": near_duplicates.ORACLE}
