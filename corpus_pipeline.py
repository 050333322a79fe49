"""A training corpus from the documents table: filtered, deduplicated, cleaned and packed.

``STAGES`` are applied in order; each takes all that its predecessor kept and all but the last return the
columns of ``documents``. The first stage is a fitted classifier, so no SQL expresses the result; the tests
compare every stage with a plain version of it. Every stage gives no rows for an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tokenmesh.llm import language, near_duplicates, packing, quality, secrets
from tokenmesh.llm.common import saved
from tokenmesh.llm.queries import _tokenizer

#: Word shingles' similarity from which the near-dedup stage takes two documents for copies; op10's contract has its own.
NEAR = 0.8
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier accepts.

    Null texts are scored as empty ones, null metadata as a value of its own; rows that share a doc_id are judged one by one,
    equal rows alike, and a score equal to the threshold is kept. With fewer than two labels of a class, all documents are kept.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    return quality.accepted(docs, quality.train(docs, labels))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that was learned; texts that several of them explain alike stay.

    Null texts and texts without a letter go; equal texts are judged alike. Without a learned language, no document stays.
    """
    vocabulary = _tokenizer("piece_bpe_32k.model")
    return language.recognised(docs, language.train(docs, vocabulary), vocabulary)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: five words a shingle, similarity ``NEAR`` or more.

    The smallest doc_id of a group stays. Of rows that share a doc_id one stays, that with the least text (null first); documents
    without words are in no group and stay, as do all rows with a null doc_id.
    """
    return near_duplicates.deduplicated(docs, similarity=NEAR)


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets masked; null texts stay null, and n_chars follows where a text changes."""
    return secrets.masked(docs)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in sequences of 1024 tokens; null and empty texts are one piece, the end token."""
    return packing.pack_documents(docs, _tokenizer("byte_bpe_50k.tiktoken"))


STAGES = [
    ("quality classifier", good_quality),
    ("language ID", known_language),
    ("MinHash near-dedup", one_of_each_group),
    ("secret scans", without_secrets),
    ("best-fit packing", packed_sequences),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = saved(docs)
    return docs
