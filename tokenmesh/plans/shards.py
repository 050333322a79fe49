"""Distribution of samples over nodes: shards (samples + node, idx), idx dense from 0 in every node."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.functions.portable import u_col
from tokenmesh.sources.tables import saved


def exact_rank(rows: DataFrame, *order: Column | str) -> DataFrame:
    """Adds ``rank``, the 0-based place in a total order, without sorting in one task.

    Rows are dealt into ranges and sorted there; a range's offset is the number of rows in ranges before it.
    """
    dealt = saved(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id()))
    part = F.shiftright("_id", 33)
    counts = {r["p"]: r["n"] for r in dealt.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per partition
    total, offsets = 0, []
    for p in sorted(counts):
        offsets.append((p, total))
        total += counts[p]
    if not offsets:
        return dealt.withColumn("rank", F.lit(0).cast("long")).drop("_id")
    start = F.element_at(F.create_map(*(F.lit(x).cast("long") for pair in offsets for x in pair)), part)
    return dealt.withColumn("rank", start + F.col("_id").bitwiseAND((1 << 33) - 1)).drop("_id")


#: Rows are counted by so many first bits of a digest where some places of an order are looked up.
BITS = 22


def digest_bucket(digest: Column | str) -> Column:
    """The first bits of a hexadecimal digest as a number, in the digests' order."""
    return F.shiftright(F.conv(F.substring(digest, 1, 6), 16, 10).cast("int"), 24 - BITS)


def bucket_sizes(buckets: DataFrame) -> np.ndarray:
    """Rows of every bucket (column bucket); as many numbers as there are buckets come to the driver, whatever the number of rows."""
    sizes = np.zeros(1 << BITS, np.int64)
    blocks = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).groupBy(F.shiftright("bucket", BITS // 2)).agg(F.collect_list("bucket").alias("b"), F.collect_list("n").alias("n"))
    for batch in blocks.select("b", "n").toArrow().to_batches():
        sizes[batch.column("b").flatten().to_numpy()] = batch.column("n").flatten().to_numpy()
    return sizes


def at_ranks(rows: DataFrame, digest: str, tie: str, ranks: np.ndarray, sizes: np.ndarray) -> DataFrame:
    """The rows at the given places of the order by (digest, tie), with ``rank``; the order's other rows are not sorted.

    A place's bucket follows from the buckets' sizes. Only rows of buckets with a wanted place move, and are ranked among themselves.
    """
    ends, wanted = np.cumsum(sizes), np.unique(ranks)
    asked = np.unique(np.searchsorted(ends, wanted, side="right"))
    spark = rows.sparkSession
    buckets = spark.createDataFrame(pd.DataFrame({"bucket": asked.astype(np.int32), "_first": ends[asked] - sizes[asked]}))
    met = rows.withColumn("bucket", digest_bucket(digest)).join(F.broadcast(buckets), "bucket")  # as many as places are wanted
    ranked = met.withColumn("rank", F.col("_first") + F.row_number().over(W.partitionBy("bucket").orderBy(digest, tie)) - 1).drop("bucket", "_first")
    return ranked.join(spark.createDataFrame(pd.DataFrame({"rank": wanted})), "rank", "left_semi")


def iid_balanced(samples: DataFrame, nodes: int, seed: int) -> DataFrame:
    """Shuffled and dealt in turn, so sizes differ by one at most."""
    keyed = samples.withColumn("_key", F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit("shard"), "row_id")))
    ranked = exact_rank(keyed, "_key", "row_id").drop("_key")
    return ranked.select("row_id", "features", "label", F.pmod("rank", F.lit(nodes)).cast("int").alias("node"), F.floor(F.col("rank") / nodes).cast("long").alias("idx"))


def geometric_sizes(total: int, nodes: int, ratio: float) -> list[int]:
    """One row each, and the others in the proportion 1, ratio, ratio**2 and so on; the first node takes what rounding leaves."""
    if total < nodes:
        raise ValueError("there are fewer rows than nodes")
    weight = [ratio**v for v in range(nodes)]
    sizes = [1 + int((total - nodes) * w / sum(weight)) for w in weight]
    sizes[0] += total - sum(sizes)
    return sizes


def label_sorted_geometric(samples: DataFrame, nodes: int, ratio: float, seed: int) -> DataFrame:
    """Ordered by label and cut into consecutive blocks of geometric sizes."""
    keyed = samples.withColumn("_key", F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit("shard"), "row_id")))
    ranked = saved(exact_rank(keyed, "label", "_key", "row_id").drop("_key"))
    return in_blocks(ranked, geometric_sizes(ranked.count(), nodes, ratio)).select("row_id", "features", "label", "node", "idx")


def in_blocks(ranked: DataFrame, sizes: list[int]) -> DataFrame:
    """Node and idx of ranked rows in consecutive blocks of given sizes."""
    starts = F.array(*(F.lit(sum(sizes[:v])).cast("long") for v in range(len(sizes))))
    node = F.size(F.filter(starts, lambda s: s <= F.col("rank"))) - 1
    rows = ranked.withColumn("node", node.cast("int"))
    return rows.withColumn("idx", F.col("rank") - F.element_at(starts, F.col("node") + 1))


def _indexed(rows: DataFrame) -> DataFrame:
    """Dense idx within each node; large nodes are ranked by ranges of (node, row_id)."""
    ranked = saved(exact_rank(rows, "node", "row_id"))
    first = ranked.groupBy("node").agg(F.min("rank").alias("_first"))
    return ranked.join(F.broadcast(first), "node").select("row_id", "features", "label", F.col("node").cast("int").alias("node"), (F.col("rank") - F.col("_first")).alias("idx"))


def hash_balanced(samples: DataFrame, nodes: int, seed: int) -> DataFrame:
    """A node by hash: no global order, sizes equal in expectation."""
    return _indexed(samples.withColumn("node", F.floor(u_col(seed, "hash", F.col("row_id")) * nodes).cast("int")))


def by_column(samples: DataFrame, col: str) -> DataFrame:
    """Ownership given by a column of whole numbers; nodes are numbered in its order."""
    owners = samples.select(col).distinct().withColumn("node", F.row_number().over(W.orderBy(col)) - 1)  # one row per node
    return _indexed(samples.join(F.broadcast(owners), col))


def dirichlet(samples: DataFrame, nodes: int, alpha: float, seed: int) -> DataFrame:
    """Each label's rows go to nodes with label-specific random shares; small alpha means few nodes per label."""
    labels = sorted(r["label"] for r in samples.select("label").distinct().collect())
    rng = np.random.Generator(np.random.PCG64(seed))
    bounds = {lab: np.cumsum(rng.dirichlet([alpha] * nodes))[:-1] for lab in labels}
    draw = u_col(seed, "dirichlet", F.col("row_id"))
    node = F.coalesce(*(F.when(F.col("label") == lab, F.size(F.filter(F.array(*map(F.lit, map(float, b))), lambda x: x <= draw))) for lab, b in bounds.items())) if nodes > 1 else F.lit(0)
    return _indexed(samples.withColumn("node", node.cast("int")))


def stats(shards: DataFrame) -> DataFrame:
    """(node, n, w): rows and share of each node."""
    by = shards.groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    return by.crossJoin(F.broadcast(by.agg(F.sum("n").alias("_all")))).select("node", "n", (F.col("n") / F.col("_all")).alias("w"))  # one row for all
