"""Token training over all nodes side by side: the executor for large shards.

Merges are cut into waves in which no node occurs twice. In a wave every node runs its local steps up to its merge
in a task of its own; the tokens' values at the merges are running sums of the nodes' weighted progress, by token
and coordinate; nodes then take over what the tokens brought. Node state moves to its own rows only, and a job is
needed per wave, not per slot. A token that is parked and folds in each slot makes a wave of each; with large shards use
``fold_on_release``, which folds a parked stretch at once.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.operators.averages import NAMES
from tokenmesh.operators.replay import CHECKPOINTS, Task, drawn_rows, gradients
from tokenmesh.plans import draws
from tokenmesh.plans.config import Cfg
from tokenmesh.plans.topology import Edges, network
from tokenmesh.plans.walk import plan_itinerary
from tokenmesh.sources.tables import saved, saved_anew

STATE = "rep int, node int, model array<double>, anchor array<double>, seen array<array<double>>, landing array<int>, late array<array<double>>, sums array<array<double>>, before array<double>"


def _wave_of(rows: DataFrame, itinerary: DataFrame) -> DataFrame:
    """Each drawn row with the wave of its node's next merge; rows after the last merge get the last wave and one.

    An as-of join: rows and merges of a node in slot order, and the first merge at or after each row.
    """
    ends = itinerary.groupBy("rep", "node", "wave").agg(F.max("slot").alias("slot"))
    last = itinerary.agg(F.max("wave")).first()[0]
    both = rows.select("rep", "node", "slot", "features", "label", F.lit(None).cast("int").alias("wave"), F.lit(0).alias("end"))
    both = both.unionByName(ends.select("rep", "node", "slot", F.lit(None).cast("array<float>").alias("features"), F.lit(None).cast("int").alias("label"), "wave", F.lit(1).alias("end")))
    ahead = F.first("wave", ignorenulls=True).over(W.partitionBy("rep", "node").orderBy("slot", "end").rowsBetween(0, W.unboundedFollowing))
    return both.withColumn("at", F.coalesce(ahead, F.lit(last + 1))).where("end = 0").drop("wave", "end").withColumnRenamed("at", "wave")


def _segment(cfg: Cfg, lam: float, width: int):
    """Local steps of one node in one wave, as a function of its state row and its drawn rows."""
    eta, shape = cfg.step, (cfg.classes, width)

    def run(key: tuple, state: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        out = state.copy()
        s = state.iloc[0]
        m = np.array(s["model"]).reshape(shape)
        sums = np.array([list(x) for x in s["sums"]]).reshape(3, *shape)
        pending = [(int(t), np.array(g).reshape(shape)) for t, g in zip(s["landing"], s["late"], strict=True)]
        offset = cfg.average_offset
        for t, x, y in rows.sort_values("slot")[["slot", "features", "label"]].itertuples(index=False):
            g = eta(float(t)) * gradients(m[None], np.asarray(x, float)[None], np.array([y]), lam)[0]
            pending.append((t + draws.lag(cfg, int(key[0]), int(key[1]), t), g))
            m = m - sum((g for land, g in pending if land == t), np.zeros(shape))
            pending = [p for p in pending if p[0] > t]
            # The slot of the merge itself counts after the merge.
            sums += np.array([1.0, t + 1.0, (offset + t) ** 2])[:, None, None] * m
        out["before"] = [m.ravel().tolist()]
        out["model"] = [m.ravel().tolist()]
        out["sums"] = [[x.ravel().tolist() for x in sums]]
        out["landing"], out["late"] = [[p[0] for p in pending]], [[p[1].ravel().tolist() for p in pending]]
        return out

    return run


def _plus(a, b):
    return F.zip_with(a, b, lambda x, y: x + y)


def _minus(a, b):
    return F.zip_with(a, b, lambda x, y: x - y)


def train(t: Task, cfg: Cfg, edges: Edges | None = None) -> DataFrame:
    """Final models, like ``replay.train`` without intermediate checkpoints."""
    spark = t.shards.sparkSession
    edges = network(cfg)[0] if edges is None else edges
    itinerary = saved(plan_itinerary(spark, cfg, edges))
    rows = saved(_wave_of(drawn_rows(t, cfg), itinerary).repartition("rep", "node"))
    width = len(rows.select("features").first()[0])
    zero = [0.0] * (cfg.classes * width)
    nodes = [(r, v, zero, zero, [zero] * cfg.tokens, [], [], [zero] * 3, zero) for r in range(cfg.reps) for v in range(cfg.nodes)]
    state = spark.createDataFrame(nodes, STATE)
    tokens = spark.createDataFrame([(r, k, zero) for r in range(cfg.reps) for k in range(cfg.tokens)], "rep int, token int, value array<double>")
    shares = spark.createDataFrame([(v, float(w)) for v, w in enumerate(t.weights)], "node int, w double")
    segment = _segment(cfg, t.lam(cfg), width)
    waves = itinerary.agg(F.max("wave")).first()[0] + 1
    for wave in range(waves + 1):
        stepped = state.groupBy("rep", "node").cogroup(rows.where(F.col("wave") == wave).groupBy("rep", "node")).applyInPandas(_guarded(segment), STATE)
        if wave == waves:
            state = saved_anew(stepped)
            break
        events = itinerary.where(F.col("wave") == wave).select("rep", "token", "ord", "node", "slot")
        stepped = saved_anew(stepped.join(F.broadcast(events), ["rep", "node"], "left").join(F.broadcast(shares), "node"))
        progress = stepped.where("ord IS NOT NULL").select("rep", "token", "ord", F.posexplode(F.transform(_minus("model", "anchor"), lambda x: x * F.col("w"))).alias("k", "x"))
        base = tokens.select("rep", "token", F.posexplode("value").alias("k", "v0"))
        order = W.partitionBy("rep", "token", "k").orderBy("ord")
        prefix = progress.join(base, ["rep", "token", "k"]).withColumn("v", F.col("v0") + F.sum("x").over(order))
        values = saved_anew(prefix.groupBy("rep", "token", "ord").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "v"))), lambda s: s["v"]).alias("value")))
        latest = values.groupBy("rep", "token").agg(F.max_by("value", "ord").alias("new"))
        tokens = saved_anew(tokens.join(latest, ["rep", "token"], "left").select("rep", "token", F.coalesce("new", "value").alias("value")))
        met = stepped.join(values, ["rep", "token", "ord"], "left")
        mine = F.element_at("seen", F.col("token") + 1)
        merged = _plus("anchor", _minus("value", mine))
        c = [F.lit(1.0), F.col("slot") + 1.0, F.pow(F.col("slot") + F.lit(cfg.average_offset), 2)]
        change = _minus(merged, F.col("before"))
        sums = F.array(*(_add(F.element_at("sums", j + 1), change, c[j]) for j in range(3)))
        hit = F.col("ord").isNotNull()
        state = saved_anew(met.select(
            "rep", "node", F.when(hit, merged).otherwise(F.col("model")).alias("model"), F.when(hit, merged).otherwise(F.col("anchor")).alias("anchor"),
            F.when(hit, F.transform("seen", lambda s, i: F.when(i == F.col("token"), F.col("value")).otherwise(s))).otherwise(F.col("seen")).alias("seen"),
            "landing", "late", F.when(hit, sums).otherwise(F.col("sums")).alias("sums"), "before",
        ))
    return _checkpoints(state, tokens, shares, cfg, itinerary)


def _add(s, change, c):
    return F.zip_with(s, change, lambda x, d: x + c * d)


def _guarded(segment):
    """Cogroups also meet rows without a state (none) and states without rows (nodes idle in a wave)."""

    def run(key, state: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        if not len(rows):
            return state.assign(before=state["model"])
        return segment(key, state, rows)

    return run


def _checkpoints(state: DataFrame, tokens: DataFrame, shares: DataFrame, cfg: Cfg, itinerary: DataFrame) -> DataFrame:
    slots = np.arange(cfg.slots)
    total = [float(cfg.slots), float((slots + 1).sum()), float(((cfg.average_offset + slots) ** 2).sum())]
    means = [F.struct(F.lit(n).alias("which"), _scaled(F.element_at("sums", j + 1), total[j]).alias("v")) for j, n in enumerate(NAMES[1:])]
    named = F.array(F.struct(F.lit("last").alias("which"), F.col("model").alias("v")), *means)
    parts = state.join(F.broadcast(shares), "node").select("rep", "node", "w", F.inline(named)).select("rep", "node", "which", "w", F.posexplode("v").alias("k", "x"))
    parts = parts.select("rep", "which", "k", (F.col("w") * F.col("x")).alias("x"))
    parts = parts.union(tokens.select("rep", F.lit("token").alias("which"), F.posexplode("value").alias("k", "x")))
    sums = parts.groupBy("rep", "which", "k").agg(F.sum("x").alias("x")).groupBy("rep", "which").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "x"))), lambda s: s["x"]).alias("model"))
    sent = itinerary.groupBy("rep").agg(F.count("next_node").alias("messages"))
    names = [c.split()[0] for c in CHECKPOINTS.split(", ")]
    return sums.join(sent, "rep").withColumn("slot", F.lit(cfg.slots)).withColumn("ms", F.lit(float(cfg.slots))).select(*names)


def _scaled(v, by: float):
    return F.transform(v, lambda x: x / by)
