"""SentencePiece BPE encoding by backtracking, and decoding.

Longest vocabulary matches come from an Aho-Corasick automaton. A token may follow another one only
if merging the two texts from single characters gives exactly these two tokens; where no token fits,
the encoder steps back and marks the position as failed in a bitfield, so no position is tried twice.
The result equals greedy merging by score, which is what the sentencepiece library does.

Defined results: a null text is the empty text; the empty text has the end id only and decodes to the
empty text. Texts of any length are encoded whole. Repeated rows give repeated results; an empty table
gives no rows; columns besides doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import re

import ahocorasick
from pyspark.sql import DataFrame

from tokenmesh.llm.common import map_rows, whole_text

MARK = "▁"
#: Words kept by each Python worker with their tokens; a full memory is emptied.
MEMORY_WORDS = 500_000
_loaded: dict[str, PieceCodec] = {}


class PieceCodec:
    """Encoder and decoder of one sentencepiece BPE model with byte fallback and no normalisation."""

    def __init__(self, path: str):
        from sentencepiece import sentencepiece_model_pb2 as proto

        model = proto.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        norm, kinds = model.normalizer_spec, {p.type for p in model.pieces}
        if model.trainer_spec.model_type != 2 or not model.trainer_spec.byte_fallback or kinds - {1, 2, 3, 6}:
            raise ValueError("only BPE models with byte fallback and without user-defined pieces are known here")
        if norm.precompiled_charsmap or norm.remove_extra_whitespaces or not (norm.add_dummy_prefix and norm.escape_whitespaces):
            raise ValueError("only models that leave texts as they are, but for one leading space, are known here")
        self.texts = [p.piece if p.type == 1 else "" for p in model.pieces]
        self.raw = {i: bytes([int(p.piece[3:5], 16)]) for i, p in enumerate(model.pieces) if p.type == 6}
        self.byte_ids = {b[0]: i for i, b in self.raw.items()}
        self.rank = {p.piece: (-p.score, i) for i, p in enumerate(model.pieces) if p.type == 1}
        self.end_id = next(i for i, p in enumerate(model.pieces) if p.piece == "</s>")
        if any(MARK in t.lstrip(MARK) or "\n" in t for t in self.texts):
            raise ValueError("a piece crosses a word's start")
        self.single = {t for t in self.rank if len(t) == 1}
        # A piece that its own characters don't merge into can never be made.
        ids = {t: i for t, (_, i) in self.rank.items() if len(t) == 1 or self._merge(t) == [t]}
        self.automaton = ahocorasick.Automaton()
        for t, i in ids.items():
            self.automaton.add_word(t, (len(t), i))
        self.automaton.make_automaton()
        self.length = [len(t) for t in self.texts]
        self.digits = [str(i) for i in range(len(self.texts))]
        self.shorter = {i: next((ids[t[:k]] for k in range(len(t) - 1, 0, -1) if t[:k] in ids), None) for t, i in ids.items()}
        self.pairs: dict[tuple[int, int], bool] = {}
        self.words: dict[str, tuple[str, int, str]] = {}
        self.split = re.compile(f"{MARK}*[^{MARK}\n]+|{MARK}+|\n").findall

    def _merge(self, text: str) -> list[str]:
        """Merge single characters, the best-scored neighbours first and the leftmost of equals."""
        parts, rank = list(text), self.rank
        while len(parts) > 1:
            best = min(((rank[m][0], k) for k in range(len(parts) - 1) if (m := parts[k] + parts[k + 1]) in rank), default=None)
            if best is None:
                break
            k = best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return parts

    def _fits(self, left: int, right: int) -> bool:
        known = self.pairs.get((left, right))
        if known is None:
            a, b = self.texts[left], self.texts[right]
            if len(self.pairs) > 2_000_000:
                self.pairs.clear()
            known = self.pairs[left, right] = self._merge(a + b) == [a, b]
        return known

    def _known(self, text: str) -> list[int]:
        """Tokens of a text all of whose characters are pieces."""
        n = len(text)
        longest: list[tuple[int, int]] = [(0, -1)] * n
        for end, found in self.automaton.iter(text):
            longest[end - found[0] + 1] = found
        if longest[0][0] == n:
            return [longest[0][1]]
        length, pairs, shorter = self.length, self.pairs, self.shorter
        tokens: list[int] = []
        failed = bytearray(n // 8 + 1)
        pos, token = 0, longest[0][1]
        while True:
            last = tokens[-1] if tokens else None
            while True:
                end = pos + length[token]
                if not failed[end >> 3] >> (end & 7) & 1:
                    fits = last is None or pairs.get((last, token))
                    if fits or fits is None and self._fits(last, token):
                        tokens.append(token)
                        if end == n:
                            return tokens
                        pos, token = end, longest[end][1]
                        break
                token = shorter[token]
                if token is None:
                    failed[pos >> 3] |= 1 << (pos & 7)
                    token = tokens.pop()
                    pos -= length[token]
                    break

    def _word(self, word: str) -> list[int]:
        if self.single.issuperset(word):
            return self._known(word)
        out: list[int] = []
        start = 0
        for k, c in enumerate(word):  # characters without a piece stand alone, as bytes
            if c not in self.single:
                if start < k:
                    out += self._known(word[start:k])
                out += [self.byte_ids[b] for b in c.encode()]
                start = k + 1
        return out + (self._known(word[start:]) if start < len(word) else [])

    def _piecewise(self, text: str) -> list[tuple[str, int, str]]:
        words, digits, out = self.words, self.digits, []
        for w in self.split(MARK + text.replace(" ", MARK)) if text else []:
            known = words.get(w)
            if known is None:
                ids = self._word(w)
                known = (" ".join([digits[i] for i in ids]), len(ids), self._joined(ids))
                if len(w) < 64:
                    if len(words) >= MEMORY_WORDS:
                        words.clear()
                    words[w] = known
            out.append(known)
        return out

    def encode(self, text: str) -> list[int]:
        return [*(int(i) for p in self._piecewise(text) for i in p[0].split()), self.end_id]

    def _joined(self, ids: list[int]) -> str:
        texts, raw = self.texts, self.raw
        if raw.keys().isdisjoint(ids):
            return "".join([texts[i] for i in ids]).replace(MARK, " ")
        return b"".join(raw.get(i) or texts[i].encode() for i in ids).decode("utf-8", "replace").replace(MARK, " ")

    def decode(self, ids: list[int]) -> str:
        return self._joined(ids)[1:]

    def digests(self, text: str) -> tuple[int, str, str]:
        """Number of ids, digest of the ids, and digest of the text decoded from them."""
        parts = self._piecewise(text)
        ids = " ".join([p[0] for p in parts] + [str(self.end_id)])
        back = "".join([p[2] for p in parts])[1:]
        sha = hashlib.sha256
        return sum([p[1] for p in parts]) + 1, sha(ids.encode()).hexdigest(), sha(back.encode()).hexdigest()


def codec(path: str) -> PieceCodec:
    """One codec per worker process and model file."""
    if path not in _loaded:
        _loaded[path] = PieceCodec(path)
    return _loaded[path]


def encode_documents(docs: DataFrame, model_path: str) -> DataFrame:
    """ids and decoded text of every document: (doc_id, ids array<int>, decoded string)."""

    def make():
        c = codec(model_path)

        def work(cols):
            ids = [c.encode(t) for t in cols[1]]
            return [cols[0], ids, [c.decode(i) for i in ids]]

        return work

    return map_rows(docs.select("doc_id", whole_text().alias("text")), make, "doc_id long, ids array<int>, decoded string")


def encoding_digests(docs: DataFrame, model_path: str) -> DataFrame:
    """The same, as counts and digests only."""

    def make():
        c = codec(model_path)

        def work(cols):
            return [cols[0], *zip(*map(c.digests, cols[1]), strict=True)] if cols[0] else []

        return work

    return map_rows(docs.select("doc_id", whole_text().alias("text")), make, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
