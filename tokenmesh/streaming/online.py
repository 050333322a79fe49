"""Training on a stream: node state in a keyed operator, tokens exchanged between micro-batches.

A keyed operator sees its own node only, so local steps run there and the token's running sum runs between
state reads, in ``foreachBatch``. Batches are idempotent by their number: a batch that is run again starts from
the state version of the batch before.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tokenmesh.operators.replay import gradients
from tokenmesh.plans.config import Cfg
from tokenmesh.plans.topology import Edges, adjacency, network
from tokenmesh.plans.walk import route, starts

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
SAMPLES = "event_id long, ts timestamp, node int, x0 double, x1 double, label int"
STATE = "node int, steps long, model array<double>, anchor array<double>, seen array<double>"
STEPS = "node int, slot long, steps long, model array<double>"


def source(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """The events as a stream of files."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


def samples(events: DataFrame, nodes: int) -> DataFrame:
    """Samples of node streams: an event's value and hour tell whether it is a purchase."""
    ts = F.col("ts").cast("timestamp")
    return events.select(
        "event_id", ts.alias("ts"), F.pmod("user_id", F.lit(nodes)).cast("int").alias("node"), (F.col("value") / 50 - 1).alias("x0"), (F.hour(ts) / 12 - 1).alias("x1"), (F.col("event_type") == "purchase").cast("int").alias("label"),
    )


def slot_counts(rows: DataFrame, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Steps per node and slot; rows later than ``late`` are dropped by the watermark."""
    return rows.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]).groupBy("node", F.window("ts", width)).agg(F.count(F.lit(1)).alias("steps"), F.avg("label").alias("positive"))


def local_training(rows: DataFrame, cfg: Cfg, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Each node's own models: one row per node and micro-batch with its latest slot, steps so far and model.

    State is the node's model and number of steps; rows of a batch are taken in the order of (ts, event_id).
    """
    lam, eta, shape = cfg.lam or 0.0, cfg.step, (cfg.classes, 3)

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        model, steps = (np.array(state.get[0]).reshape(shape), state.get[1]) if state.exists else (np.zeros(shape), 0)
        got = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for x0, x1, label in got[["x0", "x1", "label"]].itertuples(index=False):
            model = model - eta(float(steps)) * gradients(model[None], np.array([[x0, x1, 1.0]]), np.array([label]), lam)[0]
            steps += 1
        state.update((model.ravel().tolist(), steps))
        slot = int(got["ts"].max().timestamp() // pd.Timedelta(width).total_seconds())
        yield pd.DataFrame({"node": [int(key[0])], "slot": [slot], "steps": [steps], "model": [model.ravel().tolist()]})

    return rows.withWatermark("ts", late).groupBy("node").applyInPandasWithState(run, STEPS, "model array<double>, steps long", "append", "NoTimeout")


class TokenRounds:
    """A foreachBatch sink: in each micro-batch every node steps through its own samples, then each token makes one round.

    A round follows the network: depth first from the token's last node, by ``walk.route``, so that every node is visited; tokens take
    their turns in the order of their numbers. A node's step count goes on from batch to batch, and so does the step size.

    The state is (version, node, steps, model, anchor, seen) in Parquet folders by version, with a row for each node, and one for each token r at
    node -1 - r whose ``steps`` is the node it is at. Steps are taken where the samples and states lie; a round needs all models on
    the driver, so networks whose models exceed ``MOST_NUMBERS`` numbers are refused.
    """

    MOST_NUMBERS = 8_000_000

    def __init__(self, path: str, weights: dict[int, float], cfg: Cfg, edges: Edges | None = None):
        self.path, self.weights, self.cfg, self.edges = path, weights, cfg, network(cfg)[0] if edges is None else edges
        if len(weights) * cfg.classes * 3 * (2 + cfg.tokens) > self.MOST_NUMBERS:
            raise ValueError("the models of all nodes are too many numbers for one round on the driver")

    def _read(self, spark: SparkSession, version: int) -> DataFrame:
        if version >= 0:
            return spark.read.schema(STATE).parquet(f"{self.path}/version={version}")
        zero = [0.0] * (self.cfg.classes * 3)
        rows = [(v, 0, zero, zero, zero * self.cfg.tokens) for v in self.weights]
        at = starts(self.cfg, adjacency(self.edges, len(self.weights)), 0)
        return spark.createDataFrame(rows + [(-1 - r, at[r], zero, zero, []) for r in range(self.cfg.tokens)], STATE)

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark, cfg = batch.sparkSession, self.cfg
        lam, eta, shape = cfg.lam or 0.0, cfg.step, (cfg.classes, 3)

        def local(key: tuple, states: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
            if len(states) and key[0] >= 0 and len(rows):
                m, steps = np.array(states["model"].iloc[0]).reshape(shape), int(states["steps"].iloc[0])
                for x0, x1, label in rows.sort_values(["ts", "event_id"])[["x0", "x1", "label"]].itertuples(index=False):
                    m = m - eta(float(steps)) * gradients(m[None], np.array([[x0, x1, 1.0]]), np.array([label]), lam)[0]
                    steps += 1
                states = states.assign(model=[m.ravel().tolist()], steps=[steps])
            return states

        stepped = self._read(spark, number - 1).groupBy("node").cogroup(batch.groupBy("node")).applyInPandas(local, STATE).collect()  # a row per node and token
        size, n = cfg.classes * 3, len(self.weights)
        model, anchor = ({r["node"]: np.array(r[c]) for r in stepped} for c in ("model", "anchor"))
        seen = {r["node"]: np.array(r["seen"]).reshape(-1, size) for r in stepped if r["node"] >= 0}
        steps = {r["node"]: r["steps"] for r in stepped}
        near, mean = adjacency(self.edges, n), {(a, b): ms for a, b, ms in self.edges}
        for r in range(cfg.tokens):
            token, at = model[-1 - r], steps[-1 - r]
            for hop in route(cfg, near, mean, at, number, r, once=True):
                v = hop.node
                token = token + self.weights[v] * (model[v] - anchor[v])
                model[v] = anchor[v] = anchor[v] + token - seen[v][r]
                seen[v][r], steps[-1 - r] = token, v
            model[-1 - r] = token
        rows = [(v, int(steps[v]), model[v].tolist(), anchor[v].tolist(), seen[v].ravel().tolist() if v >= 0 else []) for v in model]
        spark.createDataFrame(rows, STATE).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/version={number}")


def weighted(rows: DataFrame, weights: DataFrame) -> DataFrame:
    """Stream-static join: samples with their node's weight (node, w)."""
    return rows.join(F.broadcast(weights), "node")  # a row per node


def near_merges(rows: DataFrame, merges: DataFrame, slack: str = "1 hour") -> DataFrame:
    """Stream-stream join: samples with merge events (node, merged_at) of their node at most ``slack`` later."""
    a, b = rows.withWatermark("ts", slack).alias("a"), merges.withWatermark("merged_at", slack).alias("b")
    return a.join(b, F.expr(f"a.node = b.node AND merged_at >= ts AND merged_at <= ts + INTERVAL {slack}")).select("a.event_id", "a.node", "ts", "merged_at")
