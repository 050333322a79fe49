"""Losses of many models in one scan of the samples.

Models are few and small, so they go to all tasks (their total size is checked); each task adds up losses per
model and node, and only these sums move.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Numbers in all models of one scan at most (64 MB); more models take more scans.
MOST_NUMBERS = 8_000_000
PARTIAL = "model_id long, node int, n long, loss double, right long, gradient_square double"


def model_table(models: DataFrame, classes: int) -> np.ndarray:
    """(models, classes, width) of a table (model_id, model), by model_id; no more than one scan takes."""
    rows = models.select("model_id", "model").orderBy("model_id").collect()  # checkpoints, not data
    return np.array([r["model"] for r in rows], float).reshape(len(rows), classes, -1)


def partials(samples: DataFrame, models: np.ndarray, lam: float, noise: bool = False) -> DataFrame:
    """Per task, model and node: rows, summed cross entropy, right answers and summed squared gradient norms."""
    cell = samples.sparkSession.sparkContext.broadcast(models)
    has_node = "node" in samples.columns

    def run(batches):
        m = cell.value
        norms = (m**2).sum(axis=(1, 2))
        for batch in batches:
            rows = batch.num_rows
            if not rows:
                continue
            x = batch.column("features").flatten().to_numpy(zero_copy_only=False).astype(float).reshape(rows, -1)
            y, node = batch.column("label").to_numpy(), batch.column("node").to_numpy() if has_node else np.zeros(rows, int)
            out, parts = [], [(int(v), node == v) for v in np.unique(node)]
            parts = parts if len(parts) > 1 else [(parts[0][0], slice(None))]
            for i, one in enumerate(m):
                z = x @ one.T
                square = np.zeros(rows)
                if len(one) == 2 and not noise:  # the difference of the two says all
                    d = z[:, 1] - z[:, 0]
                    loss, right = np.logaddexp(0, np.where(y == 1, -d, d)), (d > 0) == y
                else:
                    top = z.max(axis=1)
                    e = np.exp(z - top[:, None])
                    loss = top + np.log(e.sum(axis=1)) - z[np.arange(rows), y]
                    right = z.argmax(axis=1) == y
                if noise:  # |grad|^2 = |p-y|^2 |x|^2 + 2 lam (p-y) M x + lam^2 |M|^2
                    p = e / e.sum(axis=1, keepdims=True)
                    p[np.arange(rows), y] -= 1
                    square = (p**2).sum(axis=1) * (x**2).sum(axis=1) + 2 * lam * (p * z).sum(axis=1) + lam**2 * norms[i]
                for v, at in parts:
                    out.append((i, v, len(right[at]), float(loss[at].sum()), int(right[at].sum()), float(square[at].sum())))
            cols = list(zip(*out, strict=True))
            types = [pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], [c.split()[0] for c in PARTIAL.split(", ")])

    return samples.select("features", F.col("label").cast("int").alias("label"), *([F.col("node").cast("int").alias("node")] if has_node else [])).mapInArrow(run, PARTIAL)


def _penalties(samples: DataFrame, models: np.ndarray, lam: float) -> DataFrame:
    """(model_id, penalty): a row per model, broadcast."""
    return F.broadcast(samples.sparkSession.createDataFrame([(i, float(lam / 2 * (m**2).sum())) for i, m in enumerate(models)], "model_id long, penalty double"))


def global_loss(samples: DataFrame, models: np.ndarray, lam: float) -> DataFrame:
    """(model_id, loss, accuracy) over all rows, with the penalty."""
    sums = partials(samples, models, lam).groupBy("model_id").agg(F.sum("loss").alias("loss"), F.sum("n").alias("n"), F.sum("right").alias("right"))
    return sums.join(_penalties(samples, models, lam), "model_id").select("model_id", (F.col("loss") / F.col("n") + F.col("penalty")).alias("loss"), (F.col("right") / F.col("n")).alias("accuracy"))


def node_loss(shards: DataFrame, models: np.ndarray, lam: float) -> DataFrame:
    """(model_id, node, loss) of every node's own rows."""
    sums = partials(shards, models, lam).groupBy("model_id", "node").agg(F.sum("loss").alias("loss"), F.sum("n").alias("n"))
    return sums.join(_penalties(shards, models, lam), "model_id").select("model_id", "node", (F.col("loss") / F.col("n") + F.col("penalty")).alias("loss"))


def losses_of(numbered: DataFrame, samples: DataFrame, lam: float, classes: int, most: int = MOST_NUMBERS) -> DataFrame:
    """(model_id, loss, accuracy) of saved models (model_id dense from 0, model): as many scans of the samples as their size asks for."""
    seen = numbered.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("model")).alias("size")).first()
    each, parts = max(1, most // max(1, seen["size"] or 1)), []
    for first in range(0, seen["n"], each):
        some = numbered.where(F.col("model_id").between(first, first + each - 1))
        parts.append(global_loss(samples, model_table(some, classes), lam).withColumn("model_id", F.col("model_id") + first))
    return reduce(DataFrame.union, parts) if parts else numbered.select("model_id", F.lit(0.0).alias("loss"), F.lit(0.0).alias("accuracy"))


def curve(checkpoints: DataFrame, samples: DataFrame, lam: float, classes: int) -> DataFrame:
    """Loss of every checkpoint with its best average: (method, rep, slot, ms, messages, best_avg, loss)."""
    from tokenmesh.operators.averages import NAMES
    from tokenmesh.plans.shards import exact_rank
    from tokenmesh.sources.tables import saved

    rows = checkpoints.where(F.col("which").isin(*NAMES))
    numbered = saved(exact_rank(rows, "method", "rep", "slot", "which").withColumnRenamed("rank", "model_id"))
    losses = losses_of(numbered, samples, lam, classes)
    best = numbered.drop("model").join(losses, "model_id").groupBy("method", "rep", "slot", "ms", "messages")
    return best.agg(F.min_by("which", F.struct("loss", "which")).alias("best_avg"), F.min("loss").alias("loss"))


def sampled_loss(samples: DataFrame, model: np.ndarray, lam: float, share: float, seed: int) -> DataFrame:
    """(n, loss, se): loss on a reproducible sample, with its standard error."""
    from tokenmesh.functions.portable import u_col

    some = samples.where(u_col(seed, "sample", F.col("row_id")) < share)
    z = [F.aggregate(F.zip_with("features", F.array(*(F.lit(float(w)) for w in row)), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, v: s + v) for row in model]
    logits = F.array(*z)
    one = F.log(F.aggregate(F.transform(logits, F.exp), F.lit(0.0), lambda s, v: s + v)) - F.element_at(logits, F.col("label") + 1)
    return some.select(one.alias("l")).agg(F.count("l").alias("n"), (F.avg("l") + float(lam / 2 * (model**2).sum())).alias("loss"), (F.stddev_samp("l") / F.sqrt(F.count("l"))).alias("se"))
