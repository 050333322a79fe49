"""Approximate nearest neighbours by additive quantisation.

A vector is approximated by the sum of one full-dimensional codeword from each of several codebooks. Codebooks are
trained in turn on the residuals of a bounded sample; a vector's codes are found by beam search. Its norm and that of the
approximation are stored beside the codes. A query's table of inner products with all codewords gives the approximate
score of every code row by looking up and adding: the inner product scaled to the vector's norm, or the squared distance with the stored
norm of the approximation. The best ``shortlist`` rows are scored again exactly, on the original vectors in double precision.

The errors seen while scoring again tell whether a shortlist was long enough: if its worst approximate score is not ``SURE`` standard
deviations of them below the score that the answer needs, the query is searched exactly, block by block over all rows. So
a distribution that the codebooks resolve badly costs time, not neighbours.

Equal vectors are indexed once, with the smallest ids that an answer can need. Query blocks meet code groups of bounded size; every
query meets every group, so time grows with queries times rows (a looked-up byte each for every codebook).

Defined results: vectors that are null, zero, hold null or non-finite components, or are not of the table's most
common length (the larger of equally common ones) take no part, nor do rows with a null id; repeated rows count once; ties go to the smaller id; with fewer
candidates than asked for, all are returned; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from tokenmesh.llm.common import map_rows, saved

WORDS, BEAM, SAMPLE = 256, 4, 16_384
SHORTLIST, NEAREST, EVERY, SURE = 300, 20, 20, 3.0
CODE_GROUP, QUERY_BLOCK, SLICE = 65_536, 512, 8192


def books_for(width: int) -> int:
    """Codebooks, a byte each: four bits a component for short vectors, 64 bytes at most."""
    return min(64, max(16, width // 2))



@dataclass(frozen=True)
class Codebooks:
    books: np.ndarray  # (books, words, width), float32

    def encode(self, x: np.ndarray, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray]:
        """Codes (rows, books), and the norms of approximations and vectors (rows, 2)."""
        n, (m, k, d) = len(x), self.books.shape
        rest, codes, cost = x[:, None, :].astype(np.float32), np.zeros((n, 1, 0), np.uint8), np.zeros((n, 1))
        for j in range(m):
            book = self.books[j]
            dist = (rest**2).sum(-1)[..., None] - 2 * rest @ book.T + (book**2).sum(-1)
            width = min(beam, dist.shape[1] * k) if j < m - 1 else 1
            flat = dist.reshape(n, -1)
            best = np.argpartition(flat, width - 1, axis=1)[:, :width]
            src, word = best // k, best % k
            rows = np.arange(n)[:, None]
            codes = np.concatenate([codes[rows, src], word[..., None].astype(np.uint8)], axis=2)
            rest = rest[rows, src] - book[word]
        return codes[:, 0], np.column_stack([np.linalg.norm(x - rest[:, 0], axis=1), np.linalg.norm(x, axis=1)]).astype(np.float32)

    def decode(self, codes: np.ndarray) -> np.ndarray:
        return sum(self.books[j][codes[:, j]] for j in range(len(self.books)))


def _nearest(rows: np.ndarray, book: np.ndarray) -> np.ndarray:
    return np.concatenate([((book**2).sum(-1) - 2 * rows[a : a + SLICE] @ book.T).argmin(1) for a in range(0, len(rows), SLICE)])


def train(x: np.ndarray, books: int, words: int = WORDS, rounds: int = 6) -> Codebooks:
    """Residual k-means, one codebook after the other."""
    rng, rest, out = np.random.Generator(np.random.PCG64(5)), x.astype(np.float32), []
    k = min(words, len(x))
    for _ in range(books):
        book = rest[rng.choice(len(rest), k, replace=False)].copy()
        for _ in range(rounds):
            near = _nearest(rest, book)
            order = np.argsort(near, kind="stable")
            used, first, count = np.unique(near[order], return_index=True, return_counts=True)
            book[used] = np.add.reduceat(rest[order], first) / count[:, None]
        rest = rest - book[_nearest(rest, book)]
        out.append(book)
    return Codebooks(np.stack(out))


def usable(vectors: DataFrame, id_col: str = "vec_id", col: str = "embedding") -> DataFrame:
    """Rows (vec_id, v) that take part."""
    v = F.col("v")
    sane = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(col).alias("v")).where(F.col("vec_id").isNotNull() & v.isNotNull() & sane)
    width = rows.groupBy(F.size("v").alias("width")).count().orderBy(F.desc("count"), F.desc("width")).first()
    return rows.where(F.size("v") == (width["width"] if width else 0))


def _matrix(column: pa.Array | pa.ChunkedArray, kind=np.float32) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).astype(kind).reshape(len(column), -1)


def shortlists(codes: np.ndarray, norms: np.ndarray, ids: np.ndarray, queries: np.ndarray, books: np.ndarray, many: int, measure: str) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each query the ids and scores of the best code rows, ties to smaller ids. ids ascend."""
    m, k, d = books.shape
    table = np.ascontiguousarray(books.reshape(m * k, d) @ queries.T)  # (books * words, queries)
    kept: list[tuple[np.ndarray, np.ndarray]] = [(np.empty(0, np.int64), np.empty(0, np.float32))] * len(queries)
    at = codes.astype(np.int64) + k * np.arange(m)
    for a in range(0, len(codes), SLICE):
        score = table[at[a : a + SLICE, 0]]
        for j in range(1, m):
            score += table[at[a : a + SLICE, j]]
        made, true = norms[a : a + SLICE].T
        score = 2 * score - (made**2)[:, None] if measure == "l2" else score * (true / np.maximum(made, 1e-30))[:, None]
        score = np.ascontiguousarray(score.T)
        some = ids[a : a + SLICE]
        last = np.partition(score, -many, axis=1)[:, -many] if score.shape[1] > many else np.full(len(score), -np.inf, np.float32)
        for q in range(len(queries)):
            got = np.flatnonzero(score[q] >= last[q])
            i, s = np.concatenate((kept[q][0], some[got])), np.concatenate((kept[q][1], score[q][got]))
            best = np.lexsort((i, -s))[:many]
            kept[q] = i[best], s[best]
    return kept


def _exact(v: np.ndarray, q: np.ndarray, measure: str) -> np.ndarray:
    """Scores of rows of vectors with rows of queries, added up from the first component to the last."""
    return np.add.accumulate(v * q if measure == "ip" else -((v - q) ** 2), axis=1)[:, -1]


def _scanned(vectors: np.ndarray, queries: np.ndarray, many: int, measure: str) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each query the rows that may be among its best, by all vectors, with exact scores; rounding differences of a product are allowed for."""
    kept: list[tuple[np.ndarray, np.ndarray]] = [(np.empty(0, np.int64), np.empty(0))] * len(queries)
    for a in range(0, len(vectors), SLICE):
        part = vectors[a : a + SLICE]
        score = queries @ part.T
        if measure == "l2":
            score = 2 * score - (part**2).sum(1) - (queries**2).sum(1)[:, None]
        slack = 1e-9 * (1 + np.abs(score).max())
        last = np.partition(score, -many, axis=1)[:, -many] - slack if score.shape[1] > many else np.full(len(score), -np.inf)
        for q in range(len(queries)):
            got = np.flatnonzero(score[q] >= last[q])
            i, s = np.concatenate((kept[q][0], a + got)), np.concatenate((kept[q][1], _exact(part[got], queries[q], measure)))
            if len(i) > many:
                some = s >= np.partition(s, -many)[-many]
                i, s = i[some], s[some]
            kept[q] = i, s
    return kept


def _every(n: int) -> Column:
    return F.explode(F.sequence(F.lit(0), F.lit(n - 1)))


def _dealt(rows: DataFrame, queries: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Groups of rows (rep, ...) and blocks of queries (query_id, q), copied to all pairs of group and block."""
    groups, blocks = (max(1, -(-df.count() // n)) for df, n in ((rows, CODE_GROUP), (queries, QUERY_BLOCK)))
    left = rows.withColumns({"group": F.pmod(F.xxhash64("rep"), F.lit(groups)).cast("int"), "block": _every(blocks)})
    right = queries.select("query_id", "q").withColumns({"group": _every(groups), "block": F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int")})
    return left, right


def search(vectors: DataFrame, is_query: Column, nearest: int = NEAREST, measure: str = "ip", shortlist: int = SHORTLIST, sample: int = SAMPLE, books: int | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score) of each query's nearest rows; score is the inner product or minus the squared distance."""
    spark = vectors.sparkSession
    rows = usable(vectors)
    place = F.dense_rank().over(W.partitionBy("v").orderBy("vec_id"))
    classes = rows.withColumn("place", place).where(F.col("place") <= nearest + 1).groupBy("v").agg(F.sort_array(F.collect_set("vec_id")).alias("ids"))
    classes = saved(classes.select(F.element_at("ids", 1).alias("rep"), "v", "ids"))
    picked = classes.orderBy(F.xxhash64("rep"), "rep").limit(sample).select("v").toArrow()
    schema = "query_id long, rank int, vec_id long, score double"
    if not picked.num_rows:
        return spark.createDataFrame([], schema)
    x = _matrix(picked.column("v"))
    cell = spark.sparkContext.broadcast(train(x, books or books_for(x.shape[1])))  # books x words x width numbers

    def encode(batches):
        for b in batches:
            for a in range(0, b.num_rows, 2000):
                part = b.slice(a, 2000)
                codes, norms = cell.value.encode(_matrix(part.column("v")))
                yield pa.RecordBatch.from_arrays([part.column("rep"), pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(norms[:, 0]), pa.array(norms[:, 1])], ["rep", "codes", "made", "norm"])

    coded = saved(classes.select("rep", "v").mapInArrow(encode, "rep long, codes binary, made float, norm float"))
    queries = saved(rows.where(is_query).groupBy(F.col("vec_id").alias("query_id")).agg(F.min("v").alias("q")))

    def scan(left: pa.Table, right: pa.Table) -> pa.Table:
        names, types = ["query_id", "rep", "near"], [pa.int64(), pa.int64(), pa.float32()]
        if not left.num_rows or not right.num_rows:
            return pa.table([pa.array([], t) for t in types], names)
        left = left.sort_by("rep")
        codes = np.frombuffer(b"".join(left.column("codes").to_pylist()), np.uint8).reshape(left.num_rows, -1)
        norms = np.column_stack([left.column("made").to_numpy(), left.column("norm").to_numpy()])
        found = shortlists(codes, norms, left.column("rep").to_numpy(), _matrix(right.column("q")), cell.value.books, shortlist, measure)
        who = np.repeat(right.column("query_id").to_numpy(), [len(i) for i, _ in found])
        return pa.table([pa.array(c, t) for c, t in zip((who, np.concatenate([i for i, _ in found]), np.concatenate([s for _, s in found])), types, strict=True)], names)

    left, right = _dealt(coded, queries)
    met = left.groupBy("group", "block").cogroup(right.groupBy("group", "block")).applyInArrow(scan, "query_id long, rep long, near float")
    best = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("near"), "rep"))
    short = met.withColumn("k", best).where(F.col("k") <= shortlist).select("query_id", "rep", "near")
    pairs = short.join(classes, "rep").join(queries, "query_id").select("query_id", "near", "ids", "v", "q")

    def again(batches):
        for b in batches:
            for a in range(0, b.num_rows, 10_000):
                part = b.slice(a, 10_000)
                q = _matrix(part.column("q"), np.float64)
                total = _exact(_matrix(part.column("v"), np.float64), q, measure)
                near = part.column("near").to_numpy().astype(float)
                guess = near - (q**2).sum(1) if measure == "l2" else near
                yield pa.RecordBatch.from_arrays([part.column("query_id"), part.column("ids"), pa.array(total, pa.float64()), pa.array(guess, pa.float64())], ["query_id", "ids", "score", "guess"])

    scored = saved(pairs.mapInArrow(again, "query_id long, ids array<long>, score double, guess double"))
    off = F.col("score") - F.col("guess")
    seen = scored.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list("score"), asc=False).alias("s"), F.min("guess").alias("last"), F.avg(off).alias("mean"), F.stddev_pop(off).alias("sd"))
    short_of = F.coalesce(F.get("s", F.lit(nearest)), F.element_at("s", -1)) - F.col("last") - F.greatest("mean", F.lit(0.0)) < SURE * F.col("sd")
    unsure = saved(seen.where((F.col("n") >= shortlist) & short_of).select("query_id"))
    candidates = scored.select("query_id", "ids", "score").join(unsure, "query_id", "left_anti")
    if not unsure.isEmpty():

        def whole(left: pa.Table, right: pa.Table) -> pa.Table:
            types = [pa.int64(), pa.int64(), pa.float64()]
            found = _scanned(_matrix(left.column("v"), np.float64), _matrix(right.column("q"), np.float64), nearest + 1, measure) if left.num_rows and right.num_rows else []
            if not found:
                return pa.table([pa.array([], t) for t in types], ["query_id", "rep", "score"])
            reps, who = left.column("rep").to_numpy(), np.repeat(right.column("query_id").to_numpy(), [len(i) for i, _ in found])
            return pa.table([pa.array(c, t) for c, t in zip((who, reps[np.concatenate([i for i, _ in found])], np.concatenate([s for _, s in found])), types, strict=True)], ["query_id", "rep", "score"])

        left, right = _dealt(classes.select("rep", "v"), saved(queries.join(unsure, "query_id", "left_semi")))
        exact = left.groupBy("group", "block").cogroup(right.groupBy("group", "block")).applyInArrow(whole, "query_id long, rep long, score double")
        candidates = candidates.union(exact.join(classes.select("rep", "ids"), "rep").select("query_id", "ids", "score"))
    answers = candidates.select("query_id", "score", F.explode("ids").alias("vec_id")).where("vec_id != query_id")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return answers.withColumn("rank", rank).where(F.col("rank") <= nearest).select("query_id", "rank", "vec_id", "score")


ORACLE = """
WITH rows AS (
  SELECT DISTINCT vec_id, embedding::DOUBLE[] AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), usual AS (SELECT len(v) AS n FROM rows GROUP BY 1 ORDER BY count(*) DESC, n DESC LIMIT 1),
fit AS (SELECT rows.* FROM rows, usual WHERE len(v) = n),
scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_reduce(list_transform(list_zip(q.v, c.v), lambda t: t[1] * t[2]), lambda a, b: a + b) AS score
  FROM fit q JOIN fit c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id
), ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM scored)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM ranked WHERE rank <= 20
"""
