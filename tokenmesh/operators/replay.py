"""Training: every method's program replayed on drawn rows.

Two executors give the same models. ``replicates`` runs one repeat in one task, many side by side. ``waves`` (in
``tokenmesh.operators.waves``) runs one repeat over all nodes side by side. Both use the steps defined here.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tokenmesh.operators.averages import NAMES, weights_at
from tokenmesh.plans import draws, shards
from tokenmesh.plans.config import Cfg
from tokenmesh.plans.timeline import Program, program
from tokenmesh.plans.topology import Edges, network


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def gradients(models: np.ndarray, x: np.ndarray, y: np.ndarray, lam: float) -> np.ndarray:
    """Gradients of the regularised cross entropy, one model (k, d) and one sample each."""
    p = softmax(np.einsum("vkd,vd->vk", models, x))
    p[np.arange(len(y)), y] -= 1
    return p[:, :, None] * x[:, None, :] + lam * models


class Run:
    """State of one repeat: node models, their anchors, tokens, what nodes last saw of them, and pending gradients."""

    def __init__(self, cfg: Cfg, weights: np.ndarray, lam: float, width: int):
        shape = (cfg.classes, width)
        self.cfg, self.w, self.lam, self.eta = cfg, weights, lam, cfg.step
        self.m = np.zeros((cfg.nodes, *shape))
        self.anchor = self.m.copy()
        self.token = np.zeros((cfg.tokens, *shape))
        self.seen = np.zeros((cfg.nodes, cfg.tokens, *shape))
        self.pending: dict[int, list[tuple[int, np.ndarray]]] = {}
        self.copies: dict[int, np.ndarray] = {}
        self.sums = np.zeros((len(NAMES) - 1, cfg.nodes, *shape))
        self.totals = np.zeros(len(NAMES) - 1)
        # For the checks: steps since the anchor, and what tokens should be by their closed form.
        self.steps, self.folded, self.closed_gap, self.memory_gap = np.zeros_like(self.m), np.zeros(shape), 0.0, 0.0

    def local(self, t: int, x: np.ndarray, y: np.ndarray, rep: int, active: int | None = None) -> None:
        """Start this slot's gradients and apply all that land in it, each with the step size of its start."""
        who = range(self.cfg.nodes) if active is None else [active]
        g = self.eta(float(t)) * gradients(self.m[list(who)], x[list(who)], y[list(who)], self.lam)
        if self.cfg.lag == "none":
            self.m[list(who)] -= g
            self.steps[list(who)] += g
            return
        for v, one in zip(who, g, strict=True):
            self.pending.setdefault(t + draws.lag(self.cfg, rep, v, t), []).append((v, one))
        for v, one in self.pending.pop(t, []):
            self.m[v] -= one
            self.steps[v] += one

    def apply(self, op: tuple) -> None:
        kind, m = op[0], self.m
        if kind == "merge":
            _, v, r = op
            self.token[r] += self.w[v] * (m[v] - self.anchor[v])
            m[v] = self.anchor[v] + (self.token[r] - self.seen[v, r])
            self.anchor[v], self.seen[v, r] = m[v], self.token[r]
            self.folded += self.w[v] * self.steps[v]
            self.steps[v] = 0
            self.closed_gap = max(self.closed_gap, float(np.abs(self.token.sum(axis=0) + self.folded).max()))
            self.memory_gap = max(self.memory_gap, float(np.abs(m[v] - self.seen[v].sum(axis=0)).max()))
        elif kind == "mix":
            self.m = np.einsum("vo,okd->vkd", op[1], m)
        elif kind == "link":
            _, a, b, share = op
            m[b] = share * m[a] + (1 - share) * m[b]
        elif kind == "pass":
            m[op[2]] = m[op[1]]
        elif kind == "keep":
            self.copies[op[1]] = m[op[2]].copy()
        elif kind == "take":
            _, v, got, row = op
            m[v] = sum((row[o] * self.copies.pop(i) for i, o in got), (1 - sum(row[o] for _, o in got)) * m[v])
        else:
            raise ValueError(f"no operation is called {kind}")

    def remember(self, t: int) -> None:
        """Count this slot's models in the averages."""
        c = weights_at(t, self.cfg.average_offset)
        self.totals += c
        self.sums += c[:, None, None, None] * self.m

    def models(self, carrier: int | None) -> dict[str, np.ndarray]:
        mean = lambda m: m[carrier] if carrier is not None else np.einsum("v,vkd->kd", self.w, m)
        out = {"last": mean(self.m)} | {n: mean(s) / c for n, s, c in zip(NAMES[1:], self.sums, self.totals, strict=True)}
        if self.cfg.method == "token":
            out["token"] = self.token.sum(axis=0)
        return out


CHECKPOINTS = "rep int, slot int, ms double, messages long, which string, model array<double>"


def replay(cfg: Cfg, plan: Program, weights: np.ndarray, lam: float, x: np.ndarray, y: np.ndarray, rep: int, mixing: np.ndarray | None = None, at_slot=None) -> list[tuple]:
    """Rows of CHECKPOINTS of one repeat. x is (slots, nodes, width), y (slots, nodes). ``at_slot(t, run)`` may look on."""
    run, out, sent = Run(cfg, weights, lam, x.shape[2]), [], 0
    for t in range(len(plan.clock)):
        run.local(t, x[t], y[t], rep, plan.active[t] if plan.active is not None else None)
        for op in plan.ops.get(t, []):
            run.apply((*op, mixing[op[1]]) if op[0] == "take" else op)
        carrier = None
        if plan.active is not None:  # one model travels: it is what counts
            carrier = plan.active[t + 1] if t + 1 < len(plan.active) else next((o[2] for o in plan.ops.get(t, []) if o[0] == "pass"), plan.active[t])
            run.sums += weights_at(t, cfg.average_offset)[:, None, None, None] * run.m[carrier]
            run.totals += weights_at(t, cfg.average_offset)
        else:
            run.remember(t)
        sent += plan.messages[t]
        if at_slot:
            at_slot(t, run)
        if t + 1 == len(plan.clock) or cfg.every and (t + 1) % cfg.every == 0:
            out += [(rep, t + 1, float(plan.clock[t]), sent, which, model.ravel().tolist()) for which, model in run.models(carrier).items()]
    out += [(rep, len(plan.clock), 0.0, sent, "closed_form_gap", [run.closed_gap]), (rep, len(plan.clock), 0.0, sent, "memory_gap", [run.memory_gap])] if cfg.method == "token" else []
    return out


@dataclass(frozen=True)
class Task:
    """Shards with their sizes on the driver: one number per node."""

    shards: DataFrame
    sizes: tuple[int, ...]

    @property
    def weights(self) -> np.ndarray:
        return np.array(self.sizes) / sum(self.sizes)

    def lam(self, cfg: Cfg) -> float:
        return 1 / sum(self.sizes) if cfg.lam is None else cfg.lam


def task(rows: DataFrame, nodes: int) -> Task:
    """Shards and sizes; empty nodes are an error, since they have nothing to draw."""
    sizes = {r["node"]: r["n"] for r in shards.stats(rows).collect()}
    if set(sizes) != set(range(nodes)):
        raise ValueError("every node needs a row")
    return Task(rows, tuple(sizes[v] for v in range(nodes)))


def drawn_rows(t: Task, cfg: Cfg) -> DataFrame:
    """(rep, node, slot, features, label) of all draws of a run."""
    spark = t.shards.sparkSession
    stats = spark.createDataFrame(list(enumerate(t.sizes)), "node int, n long")
    return draws.fetch(draws.plan(stats, cfg), t.shards).select("rep", "node", "slot", "features", "label")


def _arrays(cfg: Cfg, rows: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    rows = rows.sort_values(["slot", "node"])
    x = np.vstack(rows["features"].to_numpy()).astype(np.float64)
    return x.reshape(cfg.slots, cfg.nodes, -1), rows["label"].to_numpy(np.int64).reshape(cfg.slots, cfg.nodes)


def train(t: Task, cfg: Cfg, edges: Edges | None = None) -> DataFrame:
    """Checkpoints of all repeats, one task per repeat."""
    from tokenmesh.plans.topology import mixing_matrix

    edges = network(cfg)[0] if edges is None else edges
    weights, lam = t.weights, t.lam(cfg)
    columns = [c.split()[0] for c in CHECKPOINTS.split(", ")]

    def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rep = int(key[0])
        mixing = mixing_matrix(edges, cfg.nodes, cfg.mixing, weights) if cfg.method == "gossip_async" else None
        return pd.DataFrame(replay(cfg, program(cfg, edges, weights, rep), weights, lam, *_arrays(cfg, rows), rep, mixing), columns=columns)

    return drawn_rows(t, cfg).groupBy("rep").applyInPandas(one, CHECKPOINTS)


def models_of(checkpoints: DataFrame) -> DataFrame:
    """Rows that hold models, without the checks."""
    return checkpoints.where(~F.col("which").isin("closed_form_gap", "memory_gap"))
