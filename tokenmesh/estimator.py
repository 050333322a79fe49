"""Fit and transform in the style of pyspark.ml, and comparison of several methods."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tokenmesh.operators import loss, replay, waves
from tokenmesh.plans import shards
from tokenmesh.plans.config import Cfg
from tokenmesh.plans.topology import Edges, network
from tokenmesh.plans.walk import plan_itinerary, routes
from tokenmesh.sources.tables import saved


@dataclass(frozen=True)
class TokenModel:
    """A fitted model: ``transform`` adds class probabilities and the prediction."""

    weights: np.ndarray

    def transform(self, rows: DataFrame) -> DataFrame:
        w = self.weights

        @F.pandas_udf("array<double>")
        def proba(features: pd.Series) -> pd.Series:
            return pd.Series(replay.softmax(np.vstack(features.to_numpy()) @ w.T).tolist())

        scored = rows.withColumn("probability", proba("features"))
        return scored.withColumn("prediction", (F.array_position("probability", F.array_max("probability")) - 1).cast("int"))


@dataclass(frozen=True)
class TokenEstimator:
    """Trains samples (row_id, features, label) by any method of ``Cfg``; the first repeat's last model is kept.

    Token runs whose drawn rows exceed ``one_task`` numbers (nodes * slots * width) run over all nodes side by side, wave by wave.
    """

    cfg: Cfg
    edges: Edges | None = None
    one_task: int = 50_000_000

    def fit(self, rows: DataFrame) -> TokenModel:
        cfg = self.cfg.but(reps=1, every=0)
        t = replay.task(shards.iid_balanced(rows, cfg.nodes, cfg.seed), cfg.nodes)
        width = len(t.shards.select("features").first()["features"])
        large = cfg.method == "token" and cfg.nodes * cfg.slots * width > self.one_task
        best = (waves if large else replay).train(t, cfg, self.edges).where("which = 'last'").first()
        return TokenModel(np.array(best["model"]).reshape(cfg.classes, -1))


@dataclass(frozen=True)
class Run:
    """What a training run leaves: checkpointed models, the merges (token methods only), the loss curve and the traffic by slot."""

    models: DataFrame
    itinerary: DataFrame | None
    curve: DataFrame
    traffic: DataFrame


def train(rows: DataFrame, cfg: Cfg, edges: Edges | None = None) -> Run:
    """Deal samples (row_id, features, label) to the nodes and run one method; traffic is cumulative messages at checkpoints, and their bytes."""
    edges = network(cfg)[0] if edges is None else edges
    t = replay.task(saved(shards.iid_balanced(rows, cfg.nodes, cfg.seed)), cfg.nodes)
    models = saved(replay.models_of(replay.train(t, cfg, edges)).withColumn("method", F.lit(cfg.method)))
    itinerary = plan_itinerary(rows.sparkSession, cfg, edges) if cfg.method == "token" else None
    traffic = models.where("which = 'last'").select("rep", "slot", "ms", "messages", (F.col("messages") * 8 * F.size("model")).alias("bytes"))
    return Run(models, itinerary, loss.curve(models, t.shards, t.lam(cfg), cfg.classes), traffic)


def compare(t: replay.Task, cfgs: dict[str, Cfg], edges: Edges | None = None) -> DataFrame:
    """Loss curves of several methods on the same shards and draws; all their models share one scan."""
    runs = [replay.models_of(replay.train(t, c, edges)).withColumn("method", F.lit(name)) for name, c in cfgs.items()]
    first = next(iter(cfgs.values()))
    return loss.curve(reduce(DataFrame.unionByName, runs), t.shards, t.lam(first), first.classes)


def explain_plan(cfg: Cfg, numbers: int) -> str:
    """Rounds, waves, messages and bytes of a token run, before any training."""
    edges, seed = network(cfg)
    merges = sorted((m.slot, m.node, r, m) for r, ms in enumerate(routes(cfg, edges, 0)) for m in ms)
    waves, seen = 1, set()
    for _, node, _, _ in merges:
        if node in seen:
            waves, seen = waves + 1, set()
        seen.add(node)
    sent = [m for *_, m in merges if m.next_node is not None]
    rounds = max((m.round for *_, m in merges), default=-1) + 1
    return f"network of seed {seed}: {cfg.nodes} nodes, {len(edges)} directed links; {cfg.slots} slots, {rounds} rounds, {len(merges)} merges in {waves} waves, {len(sent)} messages, {sum(8 * numbers + 8 + 4 * m.n_visited for m in sent)} bytes"
