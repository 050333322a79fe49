"""Near-duplicate documents by set sketches.

A document's set holds the hashes of its distinct word shingles. Documents with equal sets form a class, which
is represented by its smallest doc_id. A sketch has registers: the minimum of one exponential number per shingle,
on a logarithmic scale and truncated to 16 bits, so sketches merge by the maximum and equal registers become likelier as sets grow
alike. Bands of registers propose pairs; the number of registers that are larger, smaller and equal in a pair,
with the known set sizes, gives the maximum-likelihood similarity, and only pairs for which the threshold is
too unlikely are let go. What remains is confirmed on the full sets, recomputed from the texts.

Buckets are not expanded into pairs. First each member is compared with the smallest member of all its buckets. Buckets
whose members are then in one component are done. Of the others, large ones that share members form families. In a family all
members outside its largest component are compared exactly, block by block, with each other and with that component, and only links
that join components leave a block; in small ones the remaining pairs between components are tested as above. So every pair
that shares a bucket is tested or already connected.

Texts move only where a comparison needs them: a bitmap of fixed size holds the ids asked for, and is met where the texts are read.

Defined results: texts are lower-cased in A-Z only and split at ASCII white space; null texts and texts without
words have the empty set, are linked with nothing and are kept. Rows that share a doc_id are one document for
linking; rows with a null doc_id have a null component and are kept. Other columns are not read (``deduplicated`` keeps them, whatever
their names).
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from tokenmesh.llm.common import map_rows, saved, swept, whole_text
from tokenmesh.llm.graph import components, widened
from tokenmesh.llm.rolling import mix, piece_hashes

WORDS, SIMILARITY = 5, 0.85
REGISTERS, BASE, TOP = 192, 1.001, 65_535
#: Probability with which a pair at the threshold may share no band.
MISSED = 1e-6
#: Log-likelihood by which the best similarity may exceed that of the threshold (about five standard deviations).
SLACK = 12.5
#: Members compared with one leader in one task; members of a small bucket at most; shingles in a family's block.
SHARE, SMALL, BLOCK = 2000, 15, 500_000
#: Bits of the bitmap of ids, kept in rows of 32,768 (4 MB in all, whatever the number of ids).
BITS, ROW = 1 << 25, 1 << 15
_space = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
_rng = np.random.Generator(np.random.PCG64(77))
_ODD = _rng.integers(0, 1 << 32, REGISTERS, dtype=np.uint32) | np.uint32(1)
_ADD = _rng.integers(0, 1 << 32, REGISTERS, dtype=np.uint32)


def shingles(text: str, words: int = WORDS) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a text."""
    data = np.frombuffer(text.encode().lower(), np.uint8)  # of bytes, only A-Z are lowered
    gap = np.concatenate(([True], _space[data], [True]))
    start, end = np.flatnonzero(gap[:-1] & ~gap[1:]), np.flatnonzero(~gap[:-1] & gap[1:])
    if not len(start):
        return np.empty(0, np.uint64)
    word = piece_hashes(data, start, end)
    k = min(words, len(word))
    h = np.full(len(word) - k + 1, k, np.uint64)
    for j in range(k):
        h = mix(h * np.uint64(0x9E3779B97F4A7C15) + word[j : len(word) - k + 1 + j])
    return np.unique(h)


def minima(hashes: np.ndarray) -> np.ndarray:
    """The smallest of each of the registers' hash functions, 32 bits each."""
    low = np.full(REGISTERS, 0xFFFFFFFF, np.uint32)
    x = (hashes >> np.uint64(32)).astype(np.uint32) ^ hashes.astype(np.uint32)
    for a in range(0, len(x), 1024):
        v = x[a : a + 1024, None] * _ODD + _ADD
        v ^= v >> np.uint32(15)
        v *= np.uint32(0x2C1B3C6D)
        v ^= v >> np.uint32(12)
        np.minimum(low, v.min(axis=0), out=low)
    return low


def sketch(hashes: np.ndarray) -> np.ndarray:
    """Registers 1 - log(minimum of exponential numbers), truncated to 0..TOP."""
    x = -np.log1p(-(minima(hashes).astype(np.float64) + 0.5) / 2**32)
    return np.clip(np.floor(1 - np.log(x) / np.log(BASE)), 0, TOP).astype(np.uint16)


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The sketch of the union of two sets."""
    return np.maximum(a, b)


def _loglik(j, up, down, same, u, v):
    p = lambda x: -np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / np.log(BASE)
    more, less = p(u - v * j), p(v - u * j)
    return up * np.log(np.maximum(more, 1e-12)) + down * np.log(np.maximum(less, 1e-12)) + same * np.log(np.maximum(1 - more - less, 1e-12))


def likely_similarity(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Maximum-likelihood similarity of pairs of sketches (rows), and whether the threshold can't be excluded."""
    up, down = (a > b).sum(axis=1), (a < b).sum(axis=1)
    same = a.shape[1] - up - down
    u, v = n_a / (n_a + n_b), n_b / (n_a + n_b)
    low, high = np.zeros(len(u)), np.minimum(n_a, n_b) / np.maximum(n_a, n_b)
    top = high
    for _ in range(40):
        l, r = low + (high - low) / 3, high - (high - low) / 3
        left = _loglik(l, up, down, same, u, v) > _loglik(r, up, down, same, u, v)
        low, high = np.where(left, low, l), np.where(left, r, high)
    best = (low + high) / 2
    gap = _loglik(best, up, down, same, u, v) - _loglik(np.minimum(threshold, top), up, down, same, u, v)
    return best, (top >= threshold - 1e-9) & ((best >= threshold) | (gap <= SLACK))


def band_width(similarity: float) -> int:
    """Registers a band: the most with which a pair at the threshold shares a band, but for a probability of ``MISSED`` at most."""
    fits = [w for w in range(1, REGISTERS + 1) if (1 - similarity**w) ** (REGISTERS // w) <= MISSED]
    return max(fits, default=1)


SIGNED = "doc_id long, n_shingles long, digest binary, sketch binary"


def signatures(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """Set size, digest of the set and sketch of every document."""

    def work(cols):
        n, digest, regs = [], [], []
        for t in cols[1]:
            s = shingles(t, words)
            n.append(len(s))
            digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
            regs.append(sketch(s).tobytes() if len(s) else None)
        return [cols[0], n, digest, regs]

    return map_rows(docs.select("doc_id", whole_text().alias("text")), lambda: work, SIGNED)


def likely_pairs(pairs: DataFrame, classes: DataFrame, threshold: float) -> DataFrame:
    """Pairs of representatives (a, b) that the sketches don't exclude, with the digests of both."""
    side = lambda c: classes.select(F.col("rep").alias(c), F.col("n").alias(f"n_{c}"), F.col("sketch").alias(f"s_{c}"), F.col("digest").alias(f"d_{c}")).hint("merge")
    sized = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "n_a", "n_b", "s_a", "s_b", "d_a", "d_b")

    def run(batches):
        for batch in batches:
            for k in range(0, batch.num_rows, 2000):
                some = batch.slice(k, 2000)
                col = {c: some.column(c).to_pylist() for c in ("n_a", "n_b", "s_a", "s_b")}
                regs = [np.frombuffer(b"".join(col[c]), np.uint16).reshape(-1, REGISTERS) for c in ("s_a", "s_b")]
                _, keep = likely_similarity(*regs, *(np.array(col[c], float) for c in ("n_a", "n_b")), threshold)
                yield some.select(["a", "b", "d_a", "d_b"]).filter(pa.array(keep))

    lo, hi = F.least("n_a", "n_b"), F.greatest("n_a", "n_b")
    return sized.where(lo >= F.floor(hi * threshold)).mapInArrow(run, "a long, b long, d_a binary, d_b binary")


def texts_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, text) of the documents with these ids (a column id) and of few others; with very many ids, of more others."""
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(BITS))
    bits = ids.select(place("id").alias("p")).groupBy(F.floor(F.col("p") / ROW).alias("row")).agg(F.bitmap_construct_agg(F.pmod("p", F.lit(ROW))).alias("bits"))
    rows = docs.select(F.col("doc_id").alias("id"), whole_text().alias("text"), place("doc_id").alias("p")).withColumn("row", F.floor(F.col("p") / ROW))
    byte = F.conv(F.hex(F.substring("bits", (F.floor(F.pmod("p", F.lit(ROW)) / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    met = rows.join(F.broadcast(bits), "row")  # BITS / ROW rows of 4 kB at most
    return met.where(F.getbit(byte, F.pmod("p", F.lit(8)).cast("int")) == 1).select("id", "text")


def confirmed(pairs: DataFrame, docs: DataFrame, similarity: float, words: int = WORDS) -> DataFrame:
    """Edges (a, b) whose full sets are similar enough. Every text meets its leader's (a) in a sorted stream; a leader of many is shared out."""
    percent = round(similarity * 100)
    shares = pairs.groupBy("a", "d_a").agg(F.ceil(F.count(F.lit(1)) / SHARE).alias("shares"))
    heads = shares.select(F.col("a").alias("id"), F.col("d_a").alias("digest"), "a", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shares") - 1)).alias("share"), F.lit(0).alias("place"))
    tails = pairs.join(shares.hint("merge"), ["a", "d_a"]).select(F.col("b").alias("id"), F.col("d_b").alias("digest"), "a", F.pmod(F.xxhash64("b"), "shares").alias("share"), F.lit(1).alias("place"))
    asked = saved(heads.union(tails))
    dealt = asked.join(texts_of(docs, asked.select("id")).hint("merge"), "id").repartition("a", "share").sortWithinPartitions("a", "share", "place", "id")

    def run(batches):
        head, own = None, None
        for batch in batches:
            out = []
            for ident, digest, a, share, place, text in zip(*(batch.column(c).to_pylist() for c in ("id", "digest", "a", "share", "place", "text")), strict=True):
                s = shingles(text, words)
                if hashlib.blake2b(s.tobytes(), digest_size=16).digest() != digest:
                    continue  # another text with this id
                if place == 0:
                    head, own = (a, share), s
                elif head == (a, share):
                    both = len(np.intersect1d(own, s, assume_unique=True))
                    if both and 100 * both >= percent * (len(own) + len(s) - both):
                        out.append((a, ident))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], ["a", "b"])

    return dealt.select("id", "digest", "a", "share", "place", "text").mapInArrow(run, "a long, b long")


def _joined_blocks(percent: int, words: int):
    """Exact links within (a, a) or between (a, b) two blocks of a family, given in a sorted stream; a link is told only if it joins two components."""

    def compare(key, docs):
        _, i, j = key
        left = [d for d in docs if d[2] == i]
        right = left if i == j else [d for d in docs if d[2] == j]
        if not left or not right:
            return
        sets = [d[3] for d in left] + ([] if i == j else [d[3] for d in right])
        ids = np.unique(np.concatenate(sets), return_inverse=True)[1].astype(np.int32)
        cuts = np.cumsum([0, *map(len, sets)])
        own = [ids[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]
        base = 0 if i == j else len(left)
        theirs, offsets = ids[cuts[base] :], cuts[base:-1] - cuts[base]
        sizes = np.array([len(d[3]) for d in right])
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while (up := parent.get(x, x)) != x:
                x = up
            return x

        mark = np.zeros(int(ids.max()) + 1, np.int32)
        for k, (rep, component, _, mine) in enumerate(left):
            mark[own[k]] = 1
            both = np.add.reduceat(mark[theirs], offsets)
            mark[own[k]] = 0
            for m in np.flatnonzero(100 * both >= percent * (len(mine) + sizes - both)):
                if i != j or m > k:
                    x, y = root(component), root(right[m][1])
                    if x != y:
                        parent[max(x, y)] = min(x, y)
                        yield rep, right[m][0]

    def run(batches):
        key, docs = None, []

        def told(rows):
            rows = list(rows)
            return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in (0, 1)], ["a", "b"])

        for batch in batches:
            for family, i, j, block, rep, component, digest, text in zip(*(batch.column(c).to_pylist() for c in ("family", "i", "j", "block", "rep", "component", "digest", "text")), strict=True):
                if (family, i, j) != key:
                    if docs:
                        yield told(compare(key, docs))
                    key, docs = (family, i, j), []
                s = shingles(text, words)
                if hashlib.blake2b(s.tobytes(), digest_size=16).digest() == digest:
                    docs.append((rep, component, block, s))
        if docs:
            yield told(compare(key, docs))

    return run


def family_links(members: DataFrame, docs: DataFrame, similarity: float, words: int = WORDS) -> DataFrame:
    """Links (a, b) that join components within families; members are (family, rep, component, n, digest).

    Members of a family's largest component need not be compared with each other, only all others with it and among themselves.
    """
    sizes = members.groupBy("family", "component").agg(F.sum("n").alias("n")).groupBy("family").agg(F.max(F.struct("n", "component")).alias("main"), F.sum("n").alias("all"))
    blocks = sizes.select("family", F.col("main.component").alias("main"), F.ceil((F.col("all") - F.col("main.n")) / BLOCK).alias("others"), F.ceil(F.col("main.n") / BLOCK).alias("mains"))
    other = F.col("component") != F.col("main")
    placed = members.join(saved(blocks.where("others > 0")).hint("merge"), "family")
    placed = placed.withColumn("block", F.when(other, F.pmod(F.xxhash64("rep"), "others")).otherwise(F.col("others") + F.pmod(F.xxhash64("rep"), "mains")))
    tasks = placed.withColumn("with", F.explode(F.sequence(F.lit(0).cast("long"), F.when(other, F.col("others") + F.col("mains") - 1).otherwise(F.col("others") - 1))))
    tasks = tasks.select("family", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "block", "rep", "component", "digest")
    texts = texts_of(docs, members.select(F.col("rep").alias("id"))).withColumnRenamed("id", "rep")
    dealt = tasks.join(texts.hint("merge"), "rep").repartition("family", "i", "j").sortWithinPartitions("family", "i", "j", "block", "rep")
    return dealt.select("family", "i", "j", "block", "rep", "component", "digest", "text").mapInArrow(_joined_blocks(round(similarity * 100), words), "a long, b long")


def links(docs: DataFrame, classes: DataFrame, similarity: float, words: int = WORDS) -> DataFrame:
    """Components (node, component) of the class representatives that are linked with others."""
    width = band_width(similarity)
    parts = [F.xxhash64(F.lit(k), F.substring("sketch", 1 + 2 * width * k, 2 * width)) for k in range(REGISTERS // width)]
    bands = classes.select("rep", F.explode(F.array(*parts)).alias("band"))
    # Saved on their own, so that the join with them can be split where a band is frequent.
    leaders = saved(bands.groupBy("band").agg(F.min("rep").alias("a"), F.count(F.lit(1)).alias("members")).where("members > 1"))
    buckets = saved(bands.join(leaders.hint("merge"), "band").select("band", "a", F.col("rep").alias("b"), "members"))
    test = lambda pairs: saved(confirmed(saved(likely_pairs(pairs, classes, similarity)), docs, similarity, words))

    def labelled(found: DataFrame) -> DataFrame:
        """Members of buckets that hold several components."""
        names = found.select(F.col("node").alias("b"), "component").hint("merge")
        named = saved(buckets.join(names, "b", "left").withColumn("component", F.coalesce("component", "b")))
        mixed = saved(named.groupBy("band").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("band"))
        return saved(named.join(mixed.hint("merge"), "band", "left_semi").select("band", "a", "b", "component", "members"))

    found = components(test(buckets.groupBy("b").agg(F.min("a").alias("a")).where("a < b").select("a", "b")))
    swept(docs.sparkSession)
    mixed = labelled(found)
    large = mixed.where(F.col("members") > SMALL)
    families = components(large.where("a < b").select("a", "b"))
    swept(docs.sparkSession)
    if not families.isEmpty():
        members = families.select(F.col("component").alias("family"), F.col("node").alias("rep")).join(classes.select("rep", "n", "digest").hint("merge"), "rep")
        members = members.join(found.select(F.col("node").alias("rep"), "component").hint("merge"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
        more = saved(family_links(saved(members), docs, similarity, words))
        if not more.isEmpty():
            found = widened(found, more)
            mixed = labelled(found)
        swept(docs.sparkSession)

    small = mixed.where(F.col("members") <= SMALL).join(families.select(F.col("node").alias("b"), F.col("component").alias("family")).hint("merge"), "b", "left")
    small = saved(small.select("band", "b", "component", "family"))
    one, two = (small.select("band", *(F.col(c).alias(f"{c}{k}") for c in ("b", "component", "family"))).hint("merge") for k in (1, 2))
    apart = (F.col("b1") < F.col("b2")) & (F.col("component1") != F.col("component2")) & ~F.coalesce(F.col("family1") == F.col("family2"), F.lit(False))
    pairs = one.join(two, "band").where(apart).select(F.col("b1").alias("a"), F.col("b2").alias("b")).distinct()
    return widened(found, test(pairs))


def near_duplicates(docs: DataFrame, similarity: float = SIMILARITY, words: int = WORDS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every document."""
    signed = saved(signatures(docs, words))
    classes = signed.where(F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0)).groupBy("digest")
    classes = saved(classes.agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("sketch").alias("sketch")))
    found = links(docs, classes, similarity, words)
    swept(docs.sparkSession)
    named = saved(classes.select("digest", "rep").join(found.withColumnRenamed("node", "rep").hint("merge"), "rep", "left").select("digest", F.coalesce("component", "rep").alias("component_id")))
    some = signed.where("n_shingles > 0").join(named.hint("merge"), "digest", "left").select("doc_id", "n_shingles", "component_id")
    out = some.union(signed.where("n_shingles = 0").select("doc_id", "n_shingles", F.lit(None).cast("long")))
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def deduplicated(docs: DataFrame, similarity: float = SIMILARITY, words: int = WORDS) -> DataFrame:
    """One document of each component, with all its columns, and those with a null doc_id."""
    ids = near_duplicates(docs, similarity, words).where("doc_id IS NOT NULL AND kept").select("doc_id").distinct()
    rows = docs.select(docs["doc_id"], docs["text"], F.struct(*(docs[f"`{c}`"] for c in docs.columns)).alias("row"))
    place = F.row_number().over(W.partitionBy("doc_id").orderBy("text"))
    once = rows.where("doc_id IS NOT NULL").join(ids.hint("merge"), "doc_id").withColumn("place", place).where("place = 1")
    return once.select("row").union(rows.where("doc_id IS NULL").select("row")).select(*(F.col(f"row.`{c}`") for c in docs.columns))


ORACLE = r"""
WITH RECURSIVE texts AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ \t\n\v\f\r]+'), lambda w: w <> '') AS w
  FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END AS s
  FROM texts
), items AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM items a JOIN items b ON a.x = b.x AND a.doc_id < b.doc_id
  GROUP BY ALL HAVING 100 * count(*) >= 85 * (any_value(a.n) + any_value(b.n) - count(*))
), arcs AS (SELECT a, b FROM pairs UNION ALL SELECT b, a FROM pairs),
reach AS (SELECT doc_id AS node, doc_id AS root FROM sets UNION SELECT arcs.b, reach.root FROM reach JOIN arcs ON arcs.a = reach.node)
SELECT doc_id, len(s)::BIGINT AS n_shingles, root AS component_id, doc_id = root AS kept
FROM sets JOIN (SELECT node, min(root) AS root FROM reach GROUP BY node) ON node = doc_id
"""
