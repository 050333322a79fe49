"""Routes of tokens: where each one is merged, parked and sent, planned before any training.

Routing reads the network, the clock and the draws, never a model. A token is merged at the node that holds it.
It is sent on if its round is unfinished or the slot is a multiple of the period, else it stays for a slot
(``fold_each_slot``) or until the next such slot (``fold_on_release``). It goes to a random neighbour that the
round has not visited, or back to where its node was first entered from.
"""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.functions.portable import exponential_slots, pick, u
from tokenmesh.plans.config import Cfg
from tokenmesh.plans.topology import Edges, adjacency

SCHEMA = "rep int, token int, hop int, round int, kind string, node int, prev int, slot int, slot_end int, next_node int, delay_slots int, n_visited int"


def offset(cfg: Cfg, node: int) -> float:
    """By how much of a slot a node's clock is late."""
    return u(cfg.seed, "offset", node) if cfg.clock == "offset" else 0.0


@dataclass
class Merge:
    """One merge of a token into a node; ``next_node`` is None where the token stays."""

    hop: int
    round: int
    kind: str
    node: int
    prev: int
    slot: int
    slot_end: int
    next_node: int | None
    delay: int | None
    n_visited: int


def starts(cfg: Cfg, near: list[list[int]], rep: int) -> list[int]:
    """Distinct start nodes, as far as there are enough; drawn, or each as far as possible from those before."""
    free, out = list(range(cfg.nodes)), []
    if cfg.start == "spread":
        out.append(pick(cfg.nodes, cfg.seed, "start", rep, 0))
        while len(out) < cfg.tokens:
            hops = _hops(near, out)
            far = max(range(cfg.nodes), key=lambda v: (hops[v], -v))
            out.append(far if hops[far] else pick(cfg.nodes, cfg.seed, "start", rep, len(out)))
        return out
    for r in range(cfg.tokens):
        free = free or list(range(cfg.nodes))
        out.append(free.pop(pick(len(free), cfg.seed, "start", rep, r)))
    return out


def _hops(near: list[list[int]], sources: list[int]) -> list[int]:
    out = [-1] * len(near)
    edge = list(sources)
    for v in edge:
        out[v] = 0
    while edge:
        edge = [o for v in edge for o in near[v] if out[o] < 0 and not out.__setitem__(o, out[v] + 1)]
    return out


def route(cfg: Cfg, near: list[list[int]], mean: dict[tuple[int, int], float], start: int, rep: int, token: int, once: bool = False) -> list[Merge]:
    """All merges of one token before the horizon, or with ``once`` of its first round, however long."""
    out: list[Merge] = []
    visited: set[int] = set()
    parent: dict[int, int] = {}
    node, prev, slot, hop, rnd = start, start, 0, 0, 0
    while once or slot < cfg.slots:
        full = len(visited) == cfg.nodes
        if full and once:
            break
        if full and slot % cfg.period:
            stay = slot + 1 if cfg.parked == "fold_each_slot" else slot + cfg.period - slot % cfg.period
            out.append(Merge(hop, rnd, "hold", node, prev, slot, stay, None, None, len(visited)))
            slot = stay
            continue
        if full:
            visited, rnd = set(), rnd + 1
        if node not in visited:
            visited.add(node)
            parent[node] = prev
        ahead = near[node] if cfg.routing == "any_neighbour" else [v for v in near[node] if v not in visited]
        target = ahead[pick(len(ahead), cfg.seed, "route", rep, token, hop)] if ahead else parent[node]
        wait = exponential_slots(mean.get((node, target), 0.0), u(cfg.seed, "delay", rep, token, hop), offset(cfg, node) - offset(cfg, target))
        out.append(Merge(hop, rnd, "start" if hop == 0 else "arrive", node, prev, slot, slot + wait, target, wait, len(visited)))
        node, prev, slot, hop = target, node, slot + wait, hop + 1
    return out


def routes(cfg: Cfg, edges: Edges, rep: int) -> list[list[Merge]]:
    near, mean = adjacency(edges, cfg.nodes), {(a, b): m for a, b, m in edges}
    return [route(cfg, near, mean, v, rep, r) for r, v in enumerate(starts(cfg, near, rep))]


def plan_itinerary(spark: SparkSession, cfg: Cfg, edges: Edges) -> DataFrame:
    """The merges of all repeats and tokens, planned side by side, with their global order and wave in each repeat.

    A wave is a stretch of the order in which no node occurs twice: its segments don't depend on each other.
    """

    def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        near, mean = adjacency(edges, cfg.nodes), {(a, b): m for a, b, m in edges}
        rep, token = (int(x) for x in key)
        merges = route(cfg, near, mean, starts(cfg, near, rep)[token], rep, token)
        out = pd.DataFrame([(rep, token, m.hop, m.round, m.kind, m.node, m.prev, m.slot, m.slot_end, m.next_node, m.delay, m.n_visited) for m in merges], columns=[c.split()[0] for c in SCHEMA.split(", ")])
        return out.astype({"next_node": "Int32", "delay_slots": "Int32"})

    def cut(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("ord")
        wave, seen, out = 0, set(), []
        for v in rows["node"]:
            if v in seen:
                wave, seen = wave + 1, set()
            seen.add(v)
            out.append(wave)
        return rows.assign(wave=out)

    tokens = spark.range(cfg.reps).select(F.col("id").cast("int").alias("rep"), F.explode(F.sequence(F.lit(0), F.lit(cfg.tokens - 1))).alias("token"))
    merges = tokens.groupBy("rep", "token").applyInPandas(one, SCHEMA)
    ordered = merges.withColumn("ord", F.row_number().over(W.partitionBy("rep").orderBy("slot", "node", "token")).cast("long") - 1)
    return ordered.groupBy("rep").applyInPandas(cut, SCHEMA + ", ord long, wave int")


def rounds(itinerary: DataFrame) -> DataFrame:
    """Hops, first and last slot of every round, and the pause until the next round's start."""
    sent = itinerary.where("kind <> 'hold'")
    by = sent.groupBy("rep", "token", "round").agg(F.count(F.lit(1)).alias("hops"), F.min("slot").alias("first_slot"), F.max("slot_end").alias("end_slot"), F.countDistinct("node").alias("nodes"))
    following = F.lead("first_slot").over(W.partitionBy("rep", "token").orderBy("round"))
    return by.withColumn("pause", following - F.col("end_slot"))
