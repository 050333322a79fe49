"""Language identification by unigram models over a fixed public vocabulary.

Every language has a probability for each piece of the vocabulary. A word's probability is the sum over
all its segmentations into pieces (forward algorithm), a text's is the product over its words; the language
that gives the highest one is predicted. No piece crosses a word's start, so the product over words equals
the sum over segmentations of the whole text. Words are lower-cased runs of letters with the word-start
mark; characters without a piece are spelt in byte pieces.

The probabilities are fitted by expectation maximisation over the segmentations of a bounded sample of
labelled texts: ``per_language`` documents of each language, those with the smallest hashes of doc_id, and of their
words the ``words`` most frequent. Words of more than ``LONG`` letters (scripts without spaces) are learned in stretches
of that length. Each language is fitted in a task of its own; only its piece probabilities come back.

Defined results: null texts and texts without a letter are ``und`` with score 0; so is every text if no
language was learned. Ties go to the first language by name. Repeated rows get equal results; an empty
table gives no rows; null languages are not learned; of the sampled rows that share doc_id and language the least text
is learned from; other columns are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from tokenmesh.llm.common import kept_rows, map_rows

PER_LANGUAGE, WORDS, ROUNDS = 1000, 200_000, 4
#: Words whose segmentations are held in memory at once.
TOGETHER = 4000
MARK, LONG, MEMORY_WORDS = "▁", 40, 400_000
#: Letters up to which a word with byte-spelt characters is scored without rescaling.
SPELT = 8
#: Probabilities are multiplied by e to this per character, which cancels in comparisons and keeps them in range.
LIFT = 2.5
words_of = re.compile(r"[^\W\d_]+").findall
_lattices: dict[str, Lattice] = {}


class Lattice:
    """All pieces of the vocabulary that lie in given words."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.size = sp.get_piece_size()
        self.bytes = np.zeros(256, np.int64)
        self.automaton, self.single = ahocorasick.Automaton(), set()
        for i in range(self.size):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.bytes[int(piece[3:5], 16)] = i
            elif not sp.is_control(i) and not sp.is_unknown(i):
                self.automaton.add_word(piece, (len(piece), i))
                if len(piece) == 1:
                    self.single.add(piece)
        self.automaton.make_automaton()

    def edges(self, spelt: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, dict[int, bytes]]:
        """(start, end, piece) of every match in the joined words (with their marks), the words' starts, and byte-spelt characters by their numbers."""
        text = "\n".join(spelt)
        found = [(end + 1, n, i) for end, (n, i) in self.automaton.iter(text)]
        odd = sorted(set(text) - self.single - {"\n"})
        for k, c in enumerate(odd):
            found += [(m.end(), 1, self.size + k) for m in re.finditer(re.escape(c), text)]
        end, length, piece = np.array(found, np.int64).reshape(-1, 3).T
        starts = np.concatenate(([0], np.cumsum([len(w) + 1 for w in spelt])[:-1])).astype(np.int64)
        return end - length, end, piece, starts, {self.size + k: c.encode() for k, c in enumerate(odd)}


def lattice(path: str) -> Lattice:
    if path not in _lattices:
        _lattices[path] = Lattice(path)
    return _lattices[path]


def _with_bytes(p: np.ndarray, lat: Lattice, odd: dict[int, bytes]) -> np.ndarray:
    """Probabilities with a row for each byte-spelt character behind those of the pieces."""
    if not odd:
        return p
    return np.vstack([p, *(np.prod(p[lat.bytes[list(b)]], axis=0, keepdims=True) for b in odd.values())])


def _forward(p: np.ndarray, start, end, piece, starts, nodes: int) -> np.ndarray:
    """Lifted probability, by language, of reaching each position of each word."""
    lengths = end - start
    alpha = np.zeros((nodes, p.shape[1]))
    alpha[starts] = 1
    word = np.searchsorted(starts, end - 1, "right") - 1
    step = end - starts[word]
    order = np.lexsort((end, step))
    cuts = np.flatnonzero(np.diff(step[order], prepend=-1))
    for a, b in zip(cuts, [*cuts[1:], len(order)], strict=True):
        k = order[a:b]
        value = alpha[start[k]] * p[piece[k]] * np.exp(LIFT * lengths[k])[:, None]
        first = np.flatnonzero(np.diff(end[k], prepend=-1))
        alpha[end[k][first]] = np.add.reduceat(value, first)
    return alpha


def _long_word(lat: Lattice, p: np.ndarray, word: str) -> np.ndarray:
    """Log probability of one long word; the last positions' values are kept, rescaled as they shrink."""
    start, end, piece, _, odd = lat.edges([MARK + word])
    full = _with_bytes(p, lat, odd)
    n, order = len(word) + 1, np.argsort(end, kind="stable")
    widest = int((end - start).max())
    ring, scale = np.zeros((widest + 1, p.shape[1])), np.zeros(p.shape[1])
    ring[0] = 1
    at = np.searchsorted(end[order], np.arange(n + 2))
    for pos in range(1, n + 1):
        k = order[at[pos] : at[pos + 1]]
        ring[pos % (widest + 1)] = now = (ring[start[k] % (widest + 1)] * full[piece[k]]).sum(axis=0)
        if now.min() < 1e-100:
            most = ring.max(axis=0)
            ring /= most
            scale += np.log(most)
    return np.log(ring[n % (widest + 1)]) + scale


def word_scores(lat: Lattice, p: np.ndarray, words: list[str]) -> np.ndarray:
    """Log probability of each word under each language, summed over all segmentations."""
    out = np.empty((len(words), p.shape[1]))
    whole = lat.single.issuperset
    short = [k for k, w in enumerate(words) if len(w) <= SPELT or len(w) <= LONG and whole(w)]
    for a in range(0, len(short), TOGETHER):
        part = short[a : a + TOGETHER]
        some = [MARK + words[k] for k in part]
        start, end, piece, starts, odd = lat.edges(some)
        ends = starts + np.array(list(map(len, some)))
        alpha = _forward(_with_bytes(p, lat, odd), start, end, piece, starts, int(ends[-1]) + 1)
        out[part] = np.log(alpha[ends]) - LIFT * (ends - starts)[:, None]
    for k in set(range(len(words))).difference(short):
        out[k] = _long_word(lat, p, words[k])
    return out


def stretches(word: str) -> list[str]:
    """What is learned of a word: itself with its mark, or if it is long its stretches, of which the first has the mark."""
    return [(MARK if a == 0 else "") + word[a : a + LONG] for a in range(0, len(word), LONG)]


def fit(lat: Lattice, counts: dict[str, int], rounds: int = ROUNDS) -> np.ndarray:
    """Piece probabilities of one language from the counts of its words' stretches."""
    items, p = sorted(counts.items()), np.full((lat.size, 1), 1 / lat.size)
    for _ in range(rounds):
        seen = np.full(lat.size, 0.01)
        for a in range(0, len(items), TOGETHER):
            some = [w for w, _ in items[a : a + TOGETHER]]
            many = np.array([c for _, c in items[a : a + TOGETHER]], float)
            start, end, piece, starts, odd = lat.edges(some)
            full = np.vstack([p, np.full((len(odd), 1), np.exp(-LIFT))])  # a spelt character is in every segmentation
            last = starts + np.array(list(map(len, some)))
            nodes = int(last[-1]) + 1
            alpha = _forward(full, start, end, piece, starts, nodes)[:, 0]
            # The same sum from the other end: positions and matches are mirrored.
            mirror = nodes - 1
            beta = _forward(full, mirror - end, mirror - start, piece, np.sort(mirror - last), nodes)[::-1, 0]
            word = np.searchsorted(starts, end - 1, "right") - 1
            share = many[word] * alpha[start] * full[piece, 0] * np.exp(LIFT * (end - start)) * beta[end] / alpha[last][word]
            whole = piece < lat.size
            seen += np.bincount(piece[whole], share[whole], lat.size)
            for k, spelt in odd.items():
                np.add.at(seen, lat.bytes[list(spelt)], share[piece == k].sum())
        p = (seen / seen.sum())[:, None]
    return p[:, 0]


def fold(col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 4."""
    return F.crc32(F.col(col).cast("string").cast("binary")) % 4


@dataclass(frozen=True)
class Model:
    languages: tuple[str, ...]
    p: np.ndarray


def sampled(docs: DataFrame, per_language: int) -> DataFrame:
    """(lang, text) of the documents learned from: outside fold 2, with a language and a text; one row per doc_id and language."""
    usable = docs.where((fold() != 2) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    # Distinct ids per language set the share of hashes that holds the smallest ones, so that few rows of a language meet in a task.
    counted = usable.groupBy("lang").agg(F.least(F.lit(1.0), (2 * per_language + 100) / F.approx_count_distinct(F.coalesce("doc_id", F.lit(0)), 0.02)).alias("share"))
    low = usable.select("doc_id", "lang", F.xxhash64("doc_id").alias("h")).join(F.broadcast(counted), "lang")  # a row per language
    low = low.where(F.col("h").cast("double") <= F.col("share") * 2.0**64 - 2.0**63).select("lang", "doc_id", "h").distinct()
    by = W.partitionBy("lang").orderBy("h", "doc_id")
    ids = low.withColumn("k", F.row_number().over(by)).where(F.col("k") <= per_language).select("lang", "doc_id")
    return usable.join(F.broadcast(ids), ["lang", "doc_id"], "left_semi").groupBy("lang", "doc_id").agg(F.min("text").alias("text")).select("lang", "text")


def train(docs: DataFrame, vocabulary: str, per_language: int = PER_LANGUAGE, rounds: int = ROUNDS, words: int = WORDS) -> Model:
    """Fit on documents outside fold 2 that have a language and a text."""

    def tell(cols):
        counts: dict[tuple[str, str], int] = {}
        for lang, text in zip(*cols, strict=True):
            for w in words_of(text.lower()):
                for s in stretches(w):
                    counts[lang, s] = counts.get((lang, s), 0) + 1
        return [[k[0] for k in counts], [k[1] for k in counts], list(counts.values())]

    def learn(key: tuple, table: pa.Table) -> pa.Table:
        p = fit(lattice(vocabulary), dict(zip(table.column("word").to_pylist(), table.column("n").to_pylist(), strict=True)), rounds)
        return pa.table([pa.array([key[0].as_py()], pa.string()), pa.array([p.tobytes()], pa.binary())], ["lang", "p"])

    tally = map_rows(sampled(docs, per_language), lambda: tell, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    most = W.partitionBy("lang").orderBy(F.desc("n"), "word")
    tally = tally.withColumn("k", F.row_number().over(most)).where(F.col("k") <= words).select("lang", "word", "n")
    rows = sorted(tally.groupBy("lang").applyInArrow(learn, "lang string, p binary").collect(), key=lambda r: r["lang"])  # a row per language
    return Model(tuple(r["lang"] for r in rows), np.column_stack([np.frombuffer(r["p"]) for r in rows]) if rows else np.empty((0, 0)))


class Scorer:
    """Predictions with a memory of the words met."""

    def __init__(self, lat: Lattice, model: Model):
        self.lat, self.model = lat, model
        self.at: dict[str, int] = {}
        self.scores = np.empty((0, len(model.languages)))

    def _learn(self, words: set[str]) -> None:
        if len(self.at) + len(words) > MEMORY_WORDS:
            self.at, self.scores = {}, self.scores[:0]
        new = sorted(words - self.at.keys())
        if new:
            self.at |= {w: len(self.at) + k for k, w in enumerate(new)}
            self.scores = np.vstack([self.scores, word_scores(self.lat, self.model.p, new)])

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        langs, names, sure = self.model.languages, [], []
        parts = [words_of(t.lower()) if langs and t and any(map(str.isalpha, t)) else [] for t in texts]
        self._learn({w for p in parts for w in p})
        for p in parts:
            if not p:
                names.append("und")
                sure.append(0.0)
                continue
            total = self.scores[[self.at[w] for w in p]].sum(axis=0) / np.sqrt(len(p))
            odds = np.exp(total - total.max())
            k = int(total.argmax())
            names.append(langs[k])
            sure.append(float(odds[k] / odds.sum()))
        return names, sure


def identify(docs: DataFrame, model: Model, vocabulary: str) -> DataFrame:
    """(doc_id, held_out, lang_pred, score); the score is the share of the best language after dividing log probabilities by the root of the number of words."""
    cell = docs.sparkSession.sparkContext.broadcast(model)  # pieces x languages, whatever the corpus
    schema = "doc_id long, held_out boolean, lang_pred string, score double"

    def run(batches):
        scorer = Scorer(lattice(vocabulary), cell.value)
        for batch in batches:
            ids, held, texts = batch.columns
            for a in range(0, batch.num_rows, 1000):
                names, sure = scorer.predict(texts.slice(a, 1000).to_pylist())
                yield pa.RecordBatch.from_arrays([ids.slice(a, 1000), held.slice(a, 1000), pa.array(names, pa.string()), pa.array(sure, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return docs.select("doc_id", F.coalesce(fold() == 2, F.lit(False)).alias("held_out"), "text").mapInArrow(run, schema)


def recognised(docs: DataFrame, model: Model, vocabulary: str) -> DataFrame:
    """The documents, with all their columns, that are in a learned language.

    Rejected are texts without a letter and those that no learned language explains better than pieces drawn evenly from the
    vocabulary, as happens with other scripts. A text that several learned languages explain alike stays.
    """
    if model.languages:
        model = Model((*model.languages, "\uffff"), np.column_stack([model.p, np.full(len(model.p), 1 / len(model.p))]))
    cell = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        scorer = Scorer(lattice(vocabulary), cell.value)
        return lambda c: [name not in ("und", "\uffff") for name in scorer.predict(c["text"])[0]]

    return kept_rows(docs, make, ["text"])
