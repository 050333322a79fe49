"""Best-fit packing of documents into sequences of a fixed number of tokens.

Documents are tokenised (byte-level BPE; the public rank file of the same vocabulary gives the ids of the
``tokenizers`` file several times faster; added tokens in a text are one id each, as there) and end with the end id. Only documents longer than a sequence
are cut, so that all pieces but the first are full. Pieces are placed online: a fixed number of bins is open,
a bitset keyed by free space finds the fullest one that still takes the piece, and when none does and all
bins are in use, the fullest one closes. Every bin is one sequence.

Tokenising happens where the documents are read; only (doc_id, piece, start, length, checksum) rows move
to the packing tasks, which take disjoint shares of the pieces and number their sequences apart.

Defined results: a null or empty text is one piece holding the end id. Repeated rows are packed once each.
An empty table gives no rows; columns besides doc_id and text are not read.
"""

from __future__ import annotations

import base64
import json
import os
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tokenmesh.llm.common import map_rows, whole_text

SEQUENCE, END_ID, OPEN_BINS = 1024, 2, 512
_encodings: dict[str, object] = {}


def encoding(rank_path: str):
    """The byte-level BPE of a public rank file, with the special tokens of the ``tokenizers`` file beside it."""
    if rank_path not in _encodings:
        from tokenmesh import _tokenizer_assets
        import tiktoken

        with open(rank_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        with open(os.path.splitext(rank_path)[0] + ".json", encoding="utf-8") as f:
            special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}
        _encodings[rank_path] = tiktoken.Encoding("public", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)
    return _encodings[rank_path]


def cut(n: int, size: int = SEQUENCE) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: a shorter first one if need be, then full ones."""
    first = n % size or min(n, size)
    return [(0, first), *((s, size) for s in range(first, n, size))]


class BestFit:
    """Bounded-space best fit: at most ``bins`` open bins of ``size`` each."""

    def __init__(self, size: int = SEQUENCE, bins: int = OPEN_BINS, first: int = 0):
        self.size, self.bins, self.used, self.next = size, bins, 0, first
        self.free = 0  # bit f is set if an open bin has f tokens of room
        self.open: list[list[int]] = [[] for _ in range(size + 1)]

    def _take(self, room: int) -> int:
        stack = self.open[room]
        found = stack.pop()
        if not stack:
            self.free ^= 1 << room
        return found

    def place(self, length: int) -> tuple[int, int]:
        """The bin and the offset in it of a piece."""
        fits = self.free >> length << length
        if fits:
            room = (fits & -fits).bit_length() - 1
            number = self._take(room)
        else:
            if self.used == self.bins:  # the fullest closes
                self._take((self.free & -self.free).bit_length() - 1)
                self.used -= 1
            number, room = self.next, self.size
            self.next += 1
            self.used += 1
        left = room - length
        if left:
            self.open[left].append(number)
            self.free |= 1 << left
        else:
            self.used -= 1
        return number, self.size - room


def pieces(docs: DataFrame, rank_path: str, size: int = SEQUENCE, end_id: int = END_ID) -> DataFrame:
    """Pieces of every document: (doc_id, piece, start, length, ids_crc32)."""

    def make():
        encode = encoding(rank_path).encode_to_numpy

        def work(cols):
            rows = []
            for doc_id, text in zip(*cols, strict=True):
                ids = np.append(encode(text, allowed_special="all"), end_id).astype("<u4")
                rows += [(doc_id, k, s, n, zlib.crc32(ids[s : s + n].tobytes())) for k, (s, n) in enumerate(cut(len(ids), size))]
            return list(zip(*rows, strict=True))

        return work

    return map_rows(docs.select("doc_id", whole_text().alias("text")), make, "doc_id long, piece int, start long, length long, ids_crc32 long")


PACKED = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"


def packed(parts: DataFrame, size: int = SEQUENCE, bins: int = OPEN_BINS) -> DataFrame:
    """Every piece with its sequence and its place there."""

    def run(batches):
        from pyspark import TaskContext

        fit = BestFit(size, bins, TaskContext.get().partitionId() << 40)
        for b in batches:
            at = [fit.place(n) for n in b.column("length").to_pylist()]
            if at:
                extra = [pa.array(x, pa.int64()) for x in zip(*at, strict=True)]
                yield pa.RecordBatch.from_arrays([*b.columns, *extra], [*b.schema.names, "sequence_id", "offset"])

    spread = parts.repartition(F.col("doc_id"), F.col("piece")).sortWithinPartitions("doc_id", "piece", "length", "ids_crc32")
    return spread.mapInArrow(run, PACKED)


def pack_documents(docs: DataFrame, rank_path: str, size: int = SEQUENCE, end_id: int = END_ID, bins: int = OPEN_BINS) -> DataFrame:
    return packed(pieces(docs, rank_path, size, end_id), size, bins)
