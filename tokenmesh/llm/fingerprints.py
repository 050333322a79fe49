"""Document fingerprints by content-defined chunking.

A gear hash over the bytes marks possible boundaries; a strict mask counts below the normal chunk
length and a loose one above it, so lengths gather around the normal one. A document's fingerprint is
the set of its chunks' digests, each with the chunk's length as weight. An insertion or deletion moves
only the boundaries near it, so the other chunks keep their digests wherever they lie.

``likeness`` of two fingerprints is the weight they share over the weight of the heavier one, i.e. the
smaller of the two containments. Equal texts have equal fingerprints and likeness 1; the empty text has
the empty fingerprint, whose likeness is 1 to itself and 0 to others.

``neighbour_likeness`` compares each document with its edited text (second half replaced by the start of
the next document, descending doc_id, the last followed by the first) and with that next document. Null
texts are empty texts; rows with a null doc_id come last in the order; ties of doc_id are ordered by text;
a single row is its own next one; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
from bisect import bisect_left

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tokenmesh.llm.common import map_rows, shuffle_width, whole_text
from tokenmesh.llm.rolling import gear, piece_hashes

#: Bytes of a chunk: at least, usually, at most (below 256: a chunk's length is kept in one byte).
LEAST, NORMAL, MOST = 16, 40, 128
#: Bits that must be zero at a boundary below and above the normal length.
STRICT, LOOSE = np.uint32(0b1111110 << 24), np.uint32(0b0001110 << 24)


def chunk_ends(data: np.ndarray) -> np.ndarray:
    """Where the chunks of a byte string end."""
    n = len(data)
    if n <= LEAST:
        return np.array([n] if n else [], np.int64)
    h = gear(data)
    loose_at = np.flatnonzero((h & LOOSE) == 0) + 1
    strict = loose_at[(h[loose_at - 1] & STRICT) == 0].tolist()
    loose, ends, at = loose_at.tolist(), [], 0
    while n - at > LEAST:
        k = bisect_left(strict, at + LEAST)
        end = strict[k] if k < len(strict) else n
        if end >= at + NORMAL:
            k = bisect_left(loose, at + NORMAL)
            end = loose[k] if k < len(loose) else n
            end = min(end, at + MOST)
        at = min(end, n)
        ends.append(at)
    if at < n:
        ends.append(n)
    return np.array(ends, np.int64)


def fingerprint(text: str) -> np.ndarray:
    """Sorted distinct numbers, 56 bits of a chunk's digest and 8 bits of its length each."""
    data = np.frombuffer(text.encode(), np.uint8)
    ends = chunk_ends(data)
    starts = np.concatenate(([0], ends[:-1])).astype(np.int64) if len(ends) else ends
    return np.unique((piece_hashes(data, starts, ends) & ~np.uint64(255)) | (ends - starts).astype(np.uint64))


def weight(marks: np.ndarray) -> int:
    return int((marks & np.uint64(255)).sum())


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    return weight(np.intersect1d(a, b, assume_unique=True)) / max(weight(a), weight(b))


def written(marks: np.ndarray) -> str:
    """The fingerprint as text: base64 of its numbers in order."""
    return base64.b64encode(marks.astype(">u8").tobytes()).decode()


def read(text: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(text), ">u8").astype(np.uint64)


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, fingerprint) of every document."""

    def work(cols):
        return [cols[0], [len(t) for t in cols[1]], [written(fingerprint(t)) for t in cols[1]]]

    return map_rows(docs.select("doc_id", whole_text().alias("text")), lambda: work, "doc_id long, n_chars long, fingerprint string")


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compared(row: tuple, after: tuple) -> tuple:
    doc_id, text, marks = row
    half = len(text) // 2
    edited = text[: len(text) - half] + after[1][:half]
    own = fingerprint(edited)
    return doc_id, len(text), hashlib.sha256(edited.encode()).hexdigest(), written(marks), written(own), likeness(marks, own), likeness(marks, after[2])


def _blocks(batches):
    """Compare consecutive rows of each block; only the row before is kept."""
    names = [f.strip().split()[0] for f in SCHEMA.split(",")]
    block = last = None
    for batch in batches:
        out = []
        for doc_id, text, b, tail in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "block", "tail")), strict=True):
            if b != block:
                block, last = b, None
            if last is False:  # the block's one row behind its end has been used
                continue
            row = (doc_id, text, fingerprint(text))
            if last:
                out.append(_compared(last, row))
            last = False if tail else row
        if out:
            yield pa.RecordBatch.from_pandas(pd.DataFrame(out, columns=names), schema=_arrow(), preserve_index=False)


def _arrow() -> pa.Schema:
    s, i, d = pa.string(), pa.int64(), pa.float64()
    return pa.schema([("doc_id", i), ("n_chars", i), ("edited_sha256", s), ("fingerprint", s), ("edited_fingerprint", s), ("near_edited", d), ("near_next", d)])


def neighbour_likeness(docs: DataFrame) -> DataFrame:
    """Each document against its edited text and its next document.

    The texts move once: blocks of consecutive ids are cut at quantiles that are ids themselves, and the
    rows at a block's head also go to the end of the block before it.
    """
    width = shuffle_width(docs.sparkSession)
    low = -(1 << 63)  # where null ids go
    docs = docs.select("doc_id", whole_text().alias("text"), F.coalesce("doc_id", F.lit(low)).alias("at"))
    cuts = docs.agg(F.percentile_approx("at", [k / width for k in range(1, width)] + [1.0], max(10_000, 50 * width)).alias("q"), F.max("at").alias("top")).first()
    if cuts["top"] is None:
        return docs.sparkSession.createDataFrame([], SCHEMA)
    heads = np.array(sorted({*cuts["q"], cuts["top"]}), np.int64)  # block k holds ids in (heads[k-1], heads[k]]
    n = len(heads)

    @F.pandas_udf("array<struct<block:int,tail:boolean>>")
    def places(at: pd.Series) -> pd.Series:
        ids = at.to_numpy(np.int64)
        ks = np.searchsorted(heads, ids)
        return pd.Series([[{"block": int(k), "tail": False}, *([{"block": int(k + 1) % n, "tail": True}] if x == heads[k] else [])] for x, k in zip(ids, ks, strict=True)])

    dealt = docs.select("doc_id", "text", "at", F.inline(places("at")))
    dealt = dealt.repartitionById(n, F.col("block")) if hasattr(dealt, "repartitionById") else dealt.repartition(n, "block")
    return dealt.sortWithinPartitions("block", "tail", F.desc("at"), "text").select("doc_id", "text", "block", "tail").mapInArrow(_blocks, SCHEMA)
