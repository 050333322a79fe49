"""Which row each node draws in each slot, and when its gradient lands."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tokenmesh.functions.portable import pick, pick_col, u_col
from tokenmesh.plans.config import Cfg


def plan(stats: DataFrame, cfg: Cfg) -> DataFrame:
    """(rep, node, slot, idx): one uniform draw with replacement from the own shard."""
    slots = stats.select("node", "n").withColumn("rep", F.explode(F.sequence(F.lit(0), F.lit(cfg.reps - 1)))).withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(cfg.slots - 1))))
    return slots.select("rep", "node", "slot", pick_col(F.col("n"), cfg.seed, "draw", F.col("rep"), F.col("node"), F.col("slot")).alias("idx"))


def fetch(drawn: DataFrame, shards: DataFrame) -> DataFrame:
    """The drawn rows; the samples are read once and only drawn ones leave the join."""
    return drawn.join(shards.select("node", "idx", "features", "label"), ["node", "idx"])


def lag(cfg: Cfg, rep: int, node: int, slot: int) -> int:
    if cfg.lag == "constant" or cfg.lag == "straggler" and node == 0:
        return cfg.max_lag
    return pick(cfg.max_lag + 1, cfg.seed, "lag", rep, node, slot) if cfg.lag == "uniform" else 0


def lag_col(cfg: Cfg, rep: Column, node: Column, slot: Column) -> Column:
    if cfg.lag == "constant":
        return F.lit(cfg.max_lag)
    if cfg.lag == "straggler":
        return F.when(node == 0, cfg.max_lag).otherwise(0)
    return F.floor(u_col(cfg.seed, "lag", rep, node, slot) * (cfg.max_lag + 1)).cast("int") if cfg.lag == "uniform" else F.lit(0)


def lag_plan(stats: DataFrame, cfg: Cfg) -> DataFrame:
    """(rep, node, slot, land_slot) of every started gradient."""
    return plan(stats, cfg).select("rep", "node", "slot", (F.col("slot") + lag_col(cfg, F.col("rep"), F.col("node"), F.col("slot"))).cast("int").alias("land_slot"))
