"""Quality classification by co-training two views of a document.

The text view sees hashed byte trigrams and layout statistics of the whole text. The metadata view sees source, language
and length, nothing of the text. Both start from the same labelled sample; in every round each view labels those documents
of the whole corpus that it is surest of for the other one. This is done once for each of ``FOLDS`` parts of the sample,
which is left out then: a view may only teach above a score from which ``PRECISION`` of the part left out has the label given,
so a view that tells little teaches little. A view's model is the mean over the parts. On the scores of all labelled documents
by models that were not trained on them, the views are calibrated (Platt) and combined, and the threshold with the least
balanced error is chosen. Then all documents are scored.

Only the labelled sample is bounded, by ``labelled`` (the smallest hashes of doc_id); every round searches all other documents
with a doc_id, and ``each`` labels at most go from view to view in it, which is the method's step size. Models are fitted in one task,
on labelled + rounds * each * 4 * ``FOLDS`` rows at most.

Defined results: null texts are empty; null metadata is a value of its own; null labels are ignored, and a document with several
labels has their largest; of rows that share a doc_id the least one (text, then source, lang, n_chars) is learned from. With fewer
than two labels of one of the classes every score is 1 and everything is kept. Repeated rows get equal scores, an empty table no rows.
"""

from __future__ import annotations

import pickle
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from tokenmesh.llm.common import kept_rows, map_rows, saved, whole_text

LABELLED, ROUNDS, EACH = 3000, 5, 100
#: Share of a part left out that must have the label a view gives, from the score on from which it may teach; and documents there at least.
PRECISION, SEEN = 0.99, 10
#: Folds of the labelled sample; each is scored by models that did not see it.
BUCKETS, FOLDS = 2048, 3
#: Scale of the layout statistics beside the trigrams, whose length is 1.
LAYOUT = 3
_CLASS = np.zeros(256, np.int64)  # layout classes of bytes: other, letter, upper, digit, space, line end, sign, sentence sign, high
for _k, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" ", b"\n\r", b"!#$%&*|~^<>{}[]=+\\@_", b".,;:?'\"()-/", bytes(range(128, 256))), 1):
    _CLASS[list(_chars)] = _k


def text_view(text: str) -> np.ndarray:
    """Root counts of hashed byte trigrams, scaled to length 1, or less for short texts, which tell little; and the layout."""
    b = np.frombuffer(text.encode(), np.uint8)
    long = np.concatenate((b, np.zeros(max(0, 3 - len(b)), np.uint8))).astype(np.uint32)
    h = long[:-2] * np.uint32(0x9E3779B1) + long[1:-1] * np.uint32(0x85EBCA77) + long[2:] * np.uint32(0xC2B2AE3D)
    h ^= h >> np.uint32(15)
    x = np.sqrt(np.bincount((h * np.uint32(0x2C1B3C6D)) >> np.uint32(21), minlength=BUCKETS))
    out = np.empty(BUCKETS + 13, np.float32)
    out[:BUCKETS] = x * (min(1.0, np.sqrt(len(long) / 256)) / np.sqrt(x @ x))
    share = np.bincount(_CLASS[b], minlength=9) / max(1, len(b))
    out[BUCKETS : BUCKETS + 9] = np.sqrt(share)
    data = b.tobytes()
    repetitive = min(0.5, len(zlib.compress(data, 1)) / len(data)) if len(data) > 200 else 0.4  # such texts shrink more
    out[BUCKETS + 9 :] = share[2] / max(1e-9, share[1] + share[2]), min(2.0, share[4] * 5), share[6] > 0.02, repetitive
    out[BUCKETS:] *= LAYOUT
    return out


def metadata_view(source: str | None, lang: str | None, n_chars: int | None) -> np.ndarray:
    x = np.zeros(64 + 16 + 17, np.float32)
    x[zlib.crc32(repr(source).encode()) % 64] = 0.3
    x[64 + zlib.crc32(repr(lang).encode()) % 16] = 0.3
    x[80 + (16 if n_chars is None else min(15, max(0, int(n_chars)).bit_length()))] = 0.3
    return x


@dataclass(frozen=True)
class Linear:
    w: np.ndarray
    b: float

    def odds(self, x: np.ndarray) -> np.ndarray:
        return x @ self.w + self.b


def logistic(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 300) -> Linear:
    """Regularised logistic regression, classes weighted equally, by accelerated gradient descent."""
    weight = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum())).astype(np.float32)
    x = np.ascontiguousarray(x, np.float32)
    rate = 1 / (0.25 * float(weight @ (np.einsum("ij,ij->i", x, x) + 1)) + l2)
    w = v = np.zeros(x.shape[1], np.float64)
    b = c = 0.0
    for k in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ v.astype(np.float32) + c, -30, 30)))
        slope = (weight * (p - y)).astype(np.float32)
        nxt, off = v - rate * (slope @ x + l2 * v), c - rate * float(slope.sum())
        push = k / (k + 3)
        w, v, b, c = nxt, nxt + push * (nxt - w), off, off + push * (off - b)
    return Linear(w, b)


@dataclass(frozen=True)
class CoTrained:
    text: Linear | None
    metadata: Linear | None
    joint: np.ndarray  # calibration of both views: two slopes and an offset
    threshold: float
    exchanged: int = 0

    def score(self, text: np.ndarray, meta: np.ndarray) -> np.ndarray:
        if self.text is None:
            return np.ones(len(text))
        z = np.column_stack([self.text.odds(text), self.metadata.odds(meta), np.ones(len(text))]) @ self.joint
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def best_cut(score: np.ndarray, y: np.ndarray) -> float:
    """The threshold with the least balanced error, in the middle between two scores."""
    cuts, at = np.unique(np.append(score, 0), return_inverse=True)
    good, bad = (np.bincount(at[:-1], y == c, len(cuts))[::-1].cumsum()[::-1] / max(1, (y == c).sum()) for c in (1, 0))
    k = int(np.argmax(np.round(good - bad, 12)))
    return float((cuts[k] + cuts[max(0, k - 1)]) / 2)


def gate(z: np.ndarray, y: np.ndarray, label: int) -> float:
    """The score (its negative for label 0) from which on documents left out have this label often enough; never on the other side."""
    s = z if label else -z
    order = np.argsort(-s, kind="stable")
    n = np.arange(1, len(s) + 1)
    fits = np.flatnonzero(((y[order] == label).cumsum() >= PRECISION * n) & (n >= SEEN))
    return max(0.0, float(s[order[fits[-1]]])) if len(fits) else float("inf")


@dataclass(frozen=True)
class Fitted:
    """One round's outcome: by fold a model of each view and their gates (good, bad), and the odds of the parts left out."""

    models: list[list[Linear]]
    gates: list[list[tuple[float, float]]]
    out: np.ndarray
    label: np.ndarray


def fitted(views: tuple[np.ndarray, np.ndarray], fold: np.ndarray, label: np.ndarray, target: np.ndarray) -> Fitted:
    """target: -1 for a labelled row, which is left out of its own fold, else the view (0 text, 1 metadata) that is taught it in that fold."""
    known = np.flatnonzero(target < 0)
    out, models, gates = np.zeros((len(label), 2)), [], []
    for f in range(FOLDS):
        held = (fold == f) & (target < 0)
        own = [logistic(v[m], label[m].astype(float)) for k, v in enumerate(views) for m in [((target < 0) & (fold != f)) | ((target == k) & (fold == f))]]
        out[held] = np.column_stack([m.odds(v[held]) for m, v in zip(own, views, strict=True)])
        models.append(own)
        gates.append([tuple(gate(out[held, k], label[held], c) for c in (1, 0)) for k in (0, 1)])
    return Fitted(models, gates, out[known], label[known])


def combined(last: Fitted, given: int) -> CoTrained:
    """The calibrated views as one classifier with its threshold."""
    views = [Linear(np.mean([m[k].w for m in last.models], axis=0), float(np.mean([m[k].b for m in last.models]))) for k in (0, 1)]
    z, y = last.out, last.label
    single = [logistic(z[:, k : k + 1], y.astype(float), 1e-4, 500) for k in (0, 1)]  # Platt scaling of each view
    stacked = np.column_stack([m.odds(z[:, k : k + 1]) for k, m in enumerate(single)])
    both = logistic(stacked, y.astype(float), 1e-4, 500)
    joint = np.array([both.w[0] * single[0].w[0], both.w[1] * single[1].w[0], both.b + both.w[0] * single[0].b + both.w[1] * single[1].b])
    s = 1 / (1 + np.exp(-np.clip(np.column_stack([z, np.ones(len(z))]) @ joint, -30, 30)))
    return CoTrained(*views, joint, best_cut(s, y), given)


UNTRAINED = CoTrained(None, None, np.zeros(3), 0.0)
COLUMNS = ("doc_id", "source", "lang", "n_chars")
_ROWS = "doc_id long, fold int, target int, y int, text binary, meta binary"


def _features(docs: DataFrame, chosen: DataFrame) -> DataFrame:
    """Both views of the chosen documents (doc_id, fold, target, y), which are few; a row per doc_id is taken."""
    ids = chosen.select("doc_id").distinct()
    some = docs.select(*COLUMNS, whole_text().alias("text")).join(F.broadcast(ids), "doc_id", "left_semi")
    once = some.groupBy("doc_id").agg(F.min(F.struct("text", "source", "lang", "n_chars")).alias("r")).select("doc_id", "r.source", "r.lang", "r.n_chars", "r.text")

    def work(cols):
        ids, source, lang, n, text = cols
        return [ids, [text_view(t).astype(np.float16).tobytes() for t in text], [metadata_view(*r).tobytes() for r in zip(source, lang, n, strict=True)]]

    return saved(map_rows(once, lambda: work, "doc_id long, text binary, meta binary").join(F.broadcast(chosen), "doc_id").select(*(c.split()[0] for c in _ROWS.split(", "))))


def _fit(rows: DataFrame) -> Fitted:
    """Fit in one task: the rows are bounded, and only models come back."""

    names = [c.split()[0] for c in _ROWS.split(", ")]
    schema = pa.schema(list(zip(names, (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()), strict=True)))

    def run(batches):
        table = pa.Table.from_batches(list(batches)).cast(schema)
        if not table.num_rows:
            return
        ids, fold, y, target = (table.column(c).to_numpy() for c in ("doc_id", "fold", "y", "target"))
        order = np.array(sorted(range(len(y)), key=lambda k: (target[k], fold[k], zlib.crc32(str(ids[k]).encode()), ids[k])))

        def stack(c: str, kind: type) -> np.ndarray:  # straight from Arrow's memory
            column = table.column(c).combine_chunks()
            column = pa.concat_arrays(column.chunks) if isinstance(column, pa.ChunkedArray) else column
            first = np.frombuffer(column.buffers()[1], np.int32)[column.offset]
            width = len(column[0].as_py())
            return np.frombuffer(column.buffers()[2], np.uint8)[first : first + width * len(order)].view(kind).reshape(len(order), -1)[order].astype(np.float32)

        out = fitted((stack("text", np.float16), stack("meta", np.float32)), fold[order], y[order], target[order])
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(out)], pa.binary())], ["model"])

    return pickle.loads(rows.coalesce(1).mapInArrow(run, "model binary").first()["model"])  # six linear models


def _surest(docs: DataFrame, now: Fitted, known: set[int], taught: dict[tuple[int, int], set[int]], each: int) -> list[tuple[int, int, int, int]]:
    """(doc_id, fold, view taught, label) of what each view is surest of for the other one, among all documents."""
    good = float((now.label == 1).mean())
    many = {1: round(each * good), 0: round(each * (1 - good))}
    lists = [(f, me, c) for f in range(FOLDS) for me in (0, 1) for c in (1, 0) if now.gates[f][me][1 - c] < np.inf and many[c]]
    if not lists:
        return []
    cell = docs.sparkSession.sparkContext.broadcast((now, known, taught))

    def run(batches):
        now, known, taught = cell.value
        weights = [(np.column_stack([now.models[f][k].w for f in range(FOLDS)]).astype(np.float32), np.array([now.models[f][k].b for f in range(FOLDS)])) for k in (0, 1)]
        best: list[dict[int, float]] = [{} for _ in lists]
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                ids, source, lang, n, text = (c.to_pylist() for c in batch.slice(a, 500).columns)
                x = np.vstack([text_view(t) for t in text]), np.vstack([metadata_view(*r) for r in zip(source, lang, n, strict=True)])
                odds = [np.round((v @ w + b).astype(float), 5) for v, (w, b) in zip(x, weights, strict=True)]  # the same however rows are dealt
                for own, (f, me, c) in zip(best, lists, strict=True):
                    z = odds[me][:, f] * (1 if c else -1)
                    for k in np.flatnonzero(z >= now.gates[f][me][1 - c]):
                        if ids[k] not in known and ids[k] not in taught.get((f, 1 - me), ()) and z[k] > own.get(ids[k], -1):
                            own[ids[k]] = float(z[k])
                    if len(own) > 20 * each:
                        best[lists.index((f, me, c))] = dict(sorted(own.items(), key=lambda i: (-i[1], i[0]))[: many[c]])
        for k, (own, (_, _, c)) in enumerate(zip(best, lists, strict=True)):
            top = sorted(own.items(), key=lambda i: (-i[1], i[0]))[: many[c]]
            if top:
                yield pa.RecordBatch.from_arrays([pa.array([k] * len(top), pa.int32()), pa.array([i for i, _ in top], pa.int64()), pa.array([z for _, z in top], pa.float64())], ["list", "doc_id", "z"])

    rows = docs.where(F.col("doc_id").isNotNull()).select(*COLUMNS, whole_text().alias("text")).mapInArrow(run, "list int, doc_id long, z double")
    rows = rows.groupBy("list", "doc_id").agg(F.max("z").alias("z")).withColumn("share", F.pmod(F.xxhash64("doc_id"), F.lit(256)))
    for by in (("list", "share"), ("list",)):  # first within shares of each list, then 256 * each rows a list
        rows = rows.withColumn("k", F.row_number().over(W.partitionBy(*by).orderBy(F.desc("z"), "doc_id"))).where(F.col("k") <= each)
    found = [(r["doc_id"], *lists[r["list"]]) for r in rows.select("list", "doc_id", "k").collect() if r["k"] <= many[lists[r["list"]][2]]]  # at most 4 * folds * each
    cell.destroy()
    return sorted((i, f, 1 - me, c) for i, f, me, c in found)


def train(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, rounds: int = ROUNDS, each: int = EACH) -> CoTrained:
    spark = docs.sparkSession
    known = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy("doc_id").agg((F.max("quality") > 0).cast("int").alias("y"))
    known = known.join(docs.select("doc_id").distinct(), "doc_id", "left_semi").orderBy(F.xxhash64("doc_id"), "doc_id").limit(labelled)
    place = F.row_number().over(W.partitionBy("y").orderBy(F.xxhash64("doc_id"), "doc_id")) - 1
    known = saved(known.select("doc_id", (place % FOLDS).alias("fold"), F.lit(-1).alias("target"), "y"))
    sample = [(r["doc_id"], r["y"]) for r in known.select("doc_id", "y").collect()]  # at most ``labelled`` ids
    if min(sum(y == c for _, y in sample) for c in (0, 1)) < 2:
        return UNTRAINED
    rows, ids, taught = _features(docs, known), {i for i, _ in sample}, {}
    now, given = _fit(rows), 0
    for _ in range(rounds):
        sure = _surest(docs, now, ids, taught, each)
        if not sure:
            break
        for i, f, view, _ in sure:
            taught.setdefault((f, view), set()).add(i)
        given += len(sure)
        rows = rows.union(_features(docs, spark.createDataFrame(sure, "doc_id long, fold int, target int, y int")))
        now = _fit(rows)
    return combined(now, given)


def scores(model: CoTrained, meta: list[list], text: list[str]) -> list[float]:
    """Scores of documents given as columns: source, lang and n_chars, and the texts."""
    out: list[float] = []
    for a in range(0, len(text), 500):
        some = slice(a, a + 500)
        x = np.vstack([text_view(t) for t in text[some]])
        z = np.vstack([metadata_view(*r) for r in zip(*(c[some] for c in meta), strict=True)])
        out += model.score(x, z).tolist()
    return out


def accepted(docs: DataFrame, model: CoTrained) -> DataFrame:
    """The documents, with all their columns, whose score reaches the threshold."""
    cell = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        m = cell.value
        return lambda c: [s >= m.threshold for s in scores(m, [c[k] for k in COLUMNS[1:]], [t or "" for t in c["text"]])]

    return kept_rows(docs, make, [*COLUMNS[1:], "text"])


def score(docs: DataFrame, model: CoTrained) -> DataFrame:
    """(doc_id, score, keep) of every document."""
    cell = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        m = cell.value

        def work(cols):
            out = scores(m, cols[1:-1], cols[-1])
            return [cols[0], out, [s >= m.threshold for s in out]]

        return work

    return map_rows(docs.select(*COLUMNS, whole_text().alias("text")), make, "doc_id long, score double, keep boolean")
