"""Cost and accuracy measures over itineraries, shards, checkpoints and curves."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.plans.topology import Edges, adjacency


def rho(stats: DataFrame) -> DataFrame:
    """Concentration of the data: the sum of squared shares, 1/V for equal shards and 1 for one owner."""
    return stats.agg(F.sum(F.col("w") * F.col("w")).alias("rho"))


def traffic(itinerary: DataFrame, numbers: int) -> DataFrame:
    """Messages and bytes of each token; a message holds the model, the visited set and two ids."""
    sent = itinerary.where("next_node IS NOT NULL")
    size = F.lit(8 * numbers + 8) + 4 * F.col("n_visited")
    return sent.groupBy("rep", "token").agg(F.count(F.lit(1)).alias("messages"), F.sum(size).cast("long").alias("bytes"))


def running_traffic(itinerary: DataFrame) -> DataFrame:
    """(rep, slot, messages, cumulative)."""
    by = itinerary.where("next_node IS NOT NULL").groupBy("rep", "slot").agg(F.count(F.lit(1)).alias("messages"))
    return by.withColumn("cumulative", F.sum("messages").over(W.partitionBy("rep").orderBy("slot").rowsBetween(W.unboundedPreceding, 0)))


def gap(itinerary: DataFrame, slots: int, by: str = "node") -> DataFrame:
    """Longest stretch of slots without a merge, per node or per node and token, ends of the run included."""
    keys = ["rep", "node"] + (["token"] if by == "node_token" else [])
    merges = itinerary.select(*keys, "slot").distinct()
    before = F.coalesce(F.lag("slot").over(W.partitionBy(*keys).orderBy("slot")), F.lit(-1))
    per = merges.withColumn("run", F.col("slot") - before - 1).groupBy(*keys).agg(F.max("run").alias("inner"), F.max("slot").alias("last"))
    return per.select(*keys, F.greatest(F.col("inner"), F.lit(slots - 1) - F.col("last")).cast("int").alias("gap"))


def excess(itinerary: DataFrame, slots: int, period: int, tokens: int) -> DataFrame:
    """The joint gap over all tokens, less the period's share of each token: realised delta, per repeat."""
    return gap(itinerary, slots).groupBy("rep").agg((F.max("gap") - F.lit(period / tokens)).alias("delta"))


def max_lag(lag_plan: DataFrame) -> DataFrame:
    return lag_plan.groupBy("rep").agg(F.max(F.col("land_slot") - F.col("slot")).cast("int").alias("max_lag"))


def covering(itinerary: DataFrame, stats: DataFrame) -> DataFrame:
    """Average over merges of the squared weights of nodes that tokens visited since they last were here, over rho.

    A token's walk since its last visit to a node is a stretch of its hops; sums over it are differences of running sums.
    """
    order = W.partitionBy("rep", "token").orderBy("ord")
    hops = itinerary.join(F.broadcast(stats.select("node", (F.col("w") * F.col("w")).alias("q"))), "node")
    hops = hops.withColumn("total", F.sum("q").over(order.rowsBetween(W.unboundedPreceding, 0)))
    since = hops.withColumn("part", F.col("total") - F.coalesce(F.lag("total").over(W.partitionBy("rep", "token", "node").orderBy("ord")), F.lit(0.0)))
    return since.crossJoin(F.broadcast(rho(stats))).groupBy("rep").agg((F.avg("part") / F.first("rho")).alias("covering"))  # one row of rho


def hitting_times(edges: Edges, nodes: int) -> np.ndarray:
    """Expected steps of a simple random walk between all pairs, by the fundamental matrix."""
    near = adjacency(edges, nodes)
    p = np.zeros((nodes, nodes))
    for v, out in enumerate(near):
        p[v, out] = 1 / len(out)
    pi = np.array([len(x) for x in near], float)
    pi /= pi.sum()
    z = np.linalg.inv(np.eye(nodes) - p + np.tile(pi, (nodes, 1)))
    return (np.diag(z)[None, :] - z) / pi[None, :]


def sampled_hitting_time(edges: Edges, nodes: int, a: int, b: int, walks: int, seed: int) -> tuple[float, float]:
    """Mean and standard error of steps from a to b over sampled walks, for networks too large for the exact one."""
    near, rng = adjacency(edges, nodes), np.random.Generator(np.random.PCG64(seed))
    out = []
    for _ in range(walks):
        v, n = a, 0
        while v != b:
            v, n = near[v][rng.integers(len(near[v]))], n + 1
        out.append(n)
    return float(np.mean(out)), float(np.std(out, ddof=1) / np.sqrt(walks))


def time_to(curve: DataFrame, level: float) -> DataFrame:
    """First simulated millisecond at which the loss is at most ``level``, null if never."""
    return curve.groupBy("method", "rep").agg(F.min(F.when(F.col("loss") <= level, F.col("ms"))).alias("ms"))


def error_bars(curve: DataFrame) -> DataFrame:
    """Mean, spread and three-deviation bar over repeats at each slot."""
    by = curve.groupBy("method", "slot").agg(F.avg("ms").alias("ms"), F.avg("loss").alias("mean"), F.stddev_samp("loss").alias("sd"), F.count(F.lit(1)).alias("n"))
    return by.withColumn("bar", 3 * F.col("sd"))


def idle(itinerary: DataFrame, slots: int) -> DataFrame:
    """Slots a token spends in transfer, and merges and holds, per token: what links and nodes wait for."""
    moving = F.sum(F.when(F.col("kind") != "hold", F.least("slot_end", F.lit(slots)) - F.col("slot")).otherwise(0))
    held = F.sum(F.when(F.col("kind") == "hold", F.least("slot_end", F.lit(slots)) - F.col("slot")).otherwise(0))
    return itinerary.groupBy("rep", "token").agg(moving.cast("long").alias("moving"), held.cast("long").alias("held"))


def smoothness(shards: DataFrame, lam: float) -> DataFrame:
    """(node, smooth): a bound of each node's smoothness, half the mean squared row norm plus the penalty."""
    square = F.aggregate("features", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return shards.groupBy("node").agg((F.avg(square) / 2 + lam).alias("smooth"))


def grad_noise(shards: DataFrame, models: np.ndarray, lam: float) -> DataFrame:
    """(model_id, node, second_moment): mean squared gradient norm, which also bounds the variance."""
    from tokenmesh.operators.loss import partials

    sums = partials(shards, models, lam, noise=True).groupBy("model_id", "node").agg(F.sum("gradient_square").alias("s"), F.sum("n").alias("n"))
    return sums.select("model_id", "node", (F.col("s") / F.col("n")).alias("second_moment"))


def spread(t, cfg, edges: Edges | None = None) -> DataFrame:
    """(rep, slot, distance, travelled) of a token run, after every slot.

    The virtual mean is where the start model would be after all nodes' weighted steps. ``distance`` is the weighted squared
    distance of the nodes' models from it, which the analysis bounds; ``travelled`` its squared distance from the start.
    """
    import pandas as pd

    from tokenmesh.operators import replay
    from tokenmesh.plans.timeline import program
    from tokenmesh.plans.topology import network

    edges = network(cfg)[0] if edges is None else edges
    weights, lam = t.weights, t.lam(cfg)

    def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rep, out = int(key[0]), []

        def look(slot: int, run: replay.Run) -> None:
            virtual = -(run.folded + np.einsum("v,vkd->kd", weights, run.steps))
            out.append((rep, slot, float(weights @ ((run.m - virtual) ** 2).sum(axis=(1, 2))), float((virtual**2).sum())))

        replay.replay(cfg, program(cfg, edges, weights, rep), weights, lam, *replay._arrays(cfg, rows), rep, at_slot=look)
        return pd.DataFrame(out, columns=["rep", "slot", "distance", "travelled"])

    return replay.drawn_rows(t, cfg).groupBy("rep").applyInPandas(one, "rep int, slot int, distance double, travelled double")
