"""Training runs of every method on a small configuration of the two-class vectors."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tokenmesh.catalog import recursive
from tokenmesh.operators import replay
from tokenmesh.plans import shards, tasks
from tokenmesh.plans.config import Cfg

SMALL = Cfg(nodes=4, slots=32, period=8, seed=11, link_prob=0.5, max_mean_ms=3.0)
CONFIGS = {
    "train_single_token": SMALL,
    "train_single_token_lag": SMALL.but(lag="uniform", max_lag=4),
    "train_single_token_straggler": SMALL.but(lag="straggler", max_lag=3),
    "train_multi_token": SMALL.but(tokens=2),
    "train_multi_token_lag": SMALL.but(tokens=2, lag="constant", max_lag=2),
    "train_parked_release": SMALL.but(parked="fold_on_release"),
    "train_multi_token_release_lag": SMALL.but(tokens=2, parked="fold_on_release", lag="constant", max_lag=2),
    "train_any_neighbour": SMALL.but(routing="any_neighbour"),
    "train_offset_clocks": SMALL.but(clock="offset"),
    "train_local_only": SMALL.but(method="local_only"),
    "train_single_node": SMALL.but(method="single_node", nodes=1),
    "train_server_avg": SMALL.but(method="server_avg", period=6),
    "gossip_sync_h1": SMALL.but(method="gossip_sync", period=1),
    "gossip_sync_h": SMALL.but(method="gossip_sync"),
    "gossip_single_link": SMALL.but(method="gossip_single_link"),
    "gossip_repeated_mix": SMALL.but(method="gossip_repeated_mix", period=4, average_period=8, mixes=2),
    "walk_uniform_train": SMALL.but(method="walk_uniform", slots=48),
    "gossip_async": SMALL.but(method="gossip_async"),
    "gossip_async_majority": SMALL.but(method="gossip_async", quorum="majority"),
    "gossip_async_one": SMALL.but(method="gossip_async", quorum="one"),
    "gossip_exact_avg": SMALL.but(method="gossip_exact_avg", period=4, average_period=8),
}


def small_task(spark: SparkSession, sf_dir: str, cfg: Cfg) -> replay.Task:
    return replay.task(shards.iid_balanced(tasks.two_class(spark, sf_dir, recursive.WIDTH - 1), cfg.nodes, cfg.seed), cfg.nodes)


def coordinates(checkpoints: DataFrame) -> DataFrame:
    """One row per model coordinate, rounded; plus zero, so that there is no negative one."""
    rows = replay.models_of(checkpoints).select("rep", "slot", "which", F.posexplode("model").alias("coord", "value"))
    return rows.select("rep", "slot", "which", "coord", (F.round("value", 6) + 0.0).alias("value"))


def run(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    cfg = CONFIGS[name]
    return coordinates(replay.train(small_task(spark, sf_dir, cfg), cfg))


def in_waves(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same run by the executor for large shards."""
    from tokenmesh.operators import waves

    cfg = CONFIGS[name]
    return coordinates(waves.train(small_task(spark, sf_dir, cfg), cfg))


_WAVES = ("train_parked_release", "train_multi_token_release_lag")
QUERIES = {name: partial(run, name) for name in CONFIGS}
ORACLES = {name: recursive.trained(cfg) for name, cfg in CONFIGS.items()}
QUERIES |= {f"{name}_waves": partial(in_waves, name) for name in _WAVES}
ORACLES |= {f"{name}_waves": ORACLES[name] for name in _WAVES}
