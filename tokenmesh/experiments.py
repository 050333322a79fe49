"""The reported experiments on the given tables: what is varied, and the curves and traffic that come out.

Tables stand in for the published data sets, so shapes and orders can be compared, levels can't.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tokenmesh.estimator import compare
from tokenmesh.operators import measures, replay
from tokenmesh.plans import shards, tasks
from tokenmesh.plans.config import Cfg

#: Methods of the comparison; periods as reported where they are.
METHODS = {
    "single token": {"method": "token", "period": 50}, "sync gossip H=1": {"method": "gossip_sync", "period": 1}, "sync gossip H=200": {"method": "gossip_sync", "period": 200},
    "async gossip": {"method": "gossip_async"}, "single-link gossip": {"method": "gossip_single_link"}, "uniform walk": {"method": "walk_uniform"},
    "gossip, exact averaging": {"method": "gossip_exact_avg", "period": 1, "average_period": 20}, "gossip, repeated mixing": {"method": "gossip_repeated_mix", "period": 1, "average_period": 20},
    "server averaging": {"method": "server_avg", "period": 50}, "local only": {"method": "local_only"},
}
BASE = Cfg(nodes=10, slots=1000, seed=3, reps=10, every=250)


def sharded(spark: SparkSession, sf_dir: str, name: str, cfg: Cfg, skewed: bool, ratio: float = 0.5) -> tuple[replay.Task, Cfg]:
    make, classes = tasks.TASKS[name]
    rows = make(spark, sf_dir)
    dealt = shards.label_sorted_geometric(rows, cfg.nodes, ratio, cfg.seed) if skewed else shards.iid_balanced(rows, cfg.nodes, cfg.seed)
    from tokenmesh.sources.tables import saved

    return replay.task(saved(dealt), cfg.nodes), replace(cfg, classes=classes)


def bars(curve: DataFrame, cfg: Cfg) -> DataFrame:
    """Bars over repeats; what repeats reach at the horizon, after different numbers of slots, counts as the horizon's slot."""
    return measures.error_bars(curve.withColumn("slot", F.when(F.col("slot") % cfg.every == 0, F.col("slot")).otherwise(cfg.slots)))


def figure(spark: SparkSession, sf_dir: str, name: str = "toxic", skewed: bool = False, cfg: Cfg = BASE, ratio: float = 0.5, methods: dict | None = None) -> DataFrame:
    """Loss over simulated time of all methods, with bars over repeats."""
    t, cfg = sharded(spark, sf_dir, name, cfg, skewed, ratio)
    return bars(compare(t, {m: replace(cfg, **p) for m, p in (methods or METHODS).items()}), cfg)


def balanced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nodes, shuffled equal shards."""
    return figure(spark, sf_dir)


def skewed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nodes, shards sorted by label with geometric sizes."""
    return figure(spark, sf_dir, skewed=True)


def hundred(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A hundred nodes, skewed shards of the planted task."""
    return figure(spark, sf_dir, "planted", True, BASE.but(nodes=100, slots=600, every=200, reps=2), 0.97)


def several_tokens(spark: SparkSession, sf_dir: str, counts: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """A hundred nodes, ten classes, skewed shards: loss and messages by number of tokens, and those of gossip."""
    cfg = BASE.but(nodes=100, slots=600, every=200, reps=2)
    methods = {f"{r} tokens": {"method": "token", "tokens": r, "period": 100} for r in counts} | {"sync gossip H=1": METHODS["sync gossip H=1"], "async gossip": METHODS["async gossip"]}
    t, cfg = sharded(spark, sf_dir, "ten", cfg, True, 0.97)
    curve = compare(t, {m: replace(cfg, **p) for m, p in methods.items()})
    return curve.groupBy("method", "slot").agg(F.avg("ms").alias("ms"), F.avg("messages").alias("messages"), F.avg("loss").alias("loss"))


def periods(spark: SparkSession, sf_dir: str, values: tuple[int, ...] = (1, 10, 50, 200, 1000)) -> DataFrame:
    """The effect of the period on the token method and on gossip, on the skewed shards of the second experiment."""
    methods = {f"{m} H={h}": {"method": m, "period": h} for m in ("token", "gossip_sync") for h in values}
    return figure(spark, sf_dir, "toxic", True, BASE.but(reps=3), methods=methods)


def concentration(spark: SparkSession, sf_dir: str, ratios: tuple[float, ...] = (1.0, 0.8, 0.5, 0.2), cfg: Cfg = BASE.but(slots=1000, every=500, period=50)) -> DataFrame:
    """The token method against the concentration of the data: shuffled shards of geometric sizes, and how far the last model is from the optimum.

    Shards of all ratios are blocks of one shuffled order, and only rows that are drawn are looked up in it; losses and the optimum are scans of all rows in any order.
    """
    import numpy as np

    from tokenmesh.operators import central, loss
    from tokenmesh.plans import draws
    from tokenmesh.sources.tables import saved, stored

    make, classes = tasks.TASKS["planted"]
    cfg = cfg.but(classes=classes)
    rows = make(spark, sf_dir).withColumn("_key", F.md5(F.concat_ws("|", F.lit(str(cfg.seed)), F.lit("shard"), "row_id")))  # not sorted by label: sizes alone differ
    kept = stored(rows.select(*(F.col("features")[k].alias(f"x{k}") for k in range(5)), "label", shards.digest_bucket("_key").alias("bucket")))
    samples = kept.select(F.array(*(f"x{k}" for k in range(5))).alias("features"), "label")
    counts = shards.bucket_sizes(kept)
    total = int(counts.sum())
    dealt = {ratio: shards.geometric_sizes(total, cfg.nodes, ratio) for ratio in ratios}
    places = []
    for sizes in dealt.values():
        plan = draws.plan(spark.createDataFrame(list(enumerate(sizes)), "node int, n long"), cfg).select("node", "idx").distinct().toArrow()  # nodes * slots * repeats at most
        places.append(np.cumsum([0, *sizes[:-1]])[plan["node"].to_numpy()] + plan["idx"].to_numpy())
    picked = saved(shards.at_ranks(rows, "_key", "row_id", np.concatenate(places), counts).select("rank", "features", "label"))
    runs = []
    for ratio, sizes in dealt.items():
        t = replay.Task(shards.in_blocks(picked, sizes).select("node", "idx", "features", "label"), tuple(sizes))
        runs.append(replay.models_of(replay.train(t, cfg)).withColumn("method", F.lit(f"ratio {ratio}")))
    lam = t.lam(cfg)  # of the number of rows
    best = central.optimum(samples, classes, 5, lam)[1]
    curve = bars(loss.curve(reduce(DataFrame.unionByName, runs), samples, lam, classes), cfg)
    rho = spark.createDataFrame([(f"ratio {ratio}", float(sum((n / total) ** 2 for n in sizes))) for ratio, sizes in dealt.items()], "method string, rho double")
    return curve.join(F.broadcast(rho), "method").select("method", "slot", "rho", (F.col("mean") - best).alias("excess"), "bar", "n")  # a row per ratio


def trade_links(pairs: list[tuple[int, int]], number: dict[int, int]) -> list[tuple[int, int, float]]:
    """Links of the trade graph between numbered nations, with drawn mean delays."""
    from tokenmesh.functions.portable import u

    links = sorted({(number[a], number[b]) for a, b in pairs if a in number and b in number})
    return [(a, b, u(BASE.seed, "mean", min(a, b), max(a, b)) * BASE.max_mean_ms) for a, b in links]


def ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations own their suppliers' line items and talk to their trade partners: methods on that network."""
    from tokenmesh.plans import topology
    from tokenmesh.sources.tables import saved, table

    make, classes = tasks.TASKS["planted"]
    owner = table(spark, sf_dir, "lineitem", *tasks.PLANTED_KEY, "l_suppkey").join(F.broadcast(table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")), F.col("l_suppkey") == F.col("s_suppkey"))  # 25 nations' suppliers
    owner = owner.select(tasks.planted_id().alias("row_id"), F.col("s_nationkey").alias("nation"))
    dealt = saved(shards.by_column(make(spark, sf_dir).join(owner, "row_id"), "nation"))
    nations = sorted(r["s_nationkey"] for r in table(spark, sf_dir, "supplier", "s_nationkey").distinct().collect())  # 25 at most
    number = {v: k for k, v in enumerate(nations)}
    edges = trade_links([(r["src"], r["dst"]) for r in topology.trade_graph(spark, sf_dir).collect()], number)
    cfg = BASE.but(nodes=len(nations), slots=600, every=200, reps=3, classes=classes)
    t = replay.task(dealt, len(nations))
    return bars(compare(t, {m: replace(cfg, **METHODS[m]) for m in ("single token", "sync gossip H=200", "async gossip", "uniform walk", "local only")}, edges), cfg)


def text_tasks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages of documents, roles of turns and lengths of pages, learned from letters on skewed shards by several methods."""
    out = []
    for name in ("language", "role", "page"):
        some = {m: METHODS[m] for m in ("single token", "sync gossip H=200", "local only")}
        out.append(figure(spark, sf_dir, name, True, BASE.but(nodes=5, slots=600, every=300, reps=3), methods=some).withColumn("task", F.lit(name)))
    return reduce(DataFrame.unionByName, out)


def clocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes whose slots start together against nodes whose clocks differ by parts of a slot."""
    methods = {f"{c} clocks": {"method": "token", "period": 50, "clock": c} for c in ("aligned", "offset")}
    return figure(spark, sf_dir, "toxic", True, BASE.but(reps=3), methods=methods)


def timelines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, steps, exchanges, waited, per_step): local steps, exchanges and milliseconds spent waiting before a horizon, of nations that talk along the trade graph; no training is run."""
    import numpy as np

    from tokenmesh.plans.timeline import program
    from tokenmesh.plans.topology import trade_graph
    from tokenmesh.sources.tables import table

    pairs = [(r["src"], r["dst"]) for r in trade_graph(spark, sf_dir).collect()]  # nations
    number = {v: k for k, v in enumerate(sorted({a for a, _ in pairs}))}
    made = table(spark, sf_dir, "orders", "o_custkey").groupBy(F.col("o_custkey").alias("c_custkey")).count().join(table(spark, sf_dir, "customer", "c_custkey", "c_nationkey"), "c_custkey")
    orders = {r["c_nationkey"]: r["n"] for r in made.groupBy("c_nationkey").agg(F.sum("count").alias("n")).collect()}
    weights = np.array([orders.get(v, 0) for v in number], float)
    edges = trade_links(pairs, number)
    out, cfg = [], BASE.but(nodes=len(number), slots=400)
    for name, p in METHODS.items():
        plan = program(replace(cfg, **p), edges, weights / weights.sum(), 0)
        steps = len(plan.clock)
        out.append((name, steps, sum(m > 0 for m in plan.messages), sum(plan.messages), round(plan.clock[-1] - steps, 6), round(plan.clock[-1] / steps, 6)))
    return spark.createDataFrame(out, "method string, steps int, exchanges int, messages long, waited double, ms_per_step double")


def lags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The effect of gradient lag on the token method."""
    methods = {f"lag {e}": {"method": "token", "period": 50, "lag": "uniform" if e else "none", "max_lag": e} for e in (0, 5, 20)}
    return figure(spark, sf_dir, "two", True, BASE.but(reps=2), methods=methods)


def averages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loss of the last model and of each average, per slot."""
    from pyspark.sql import Window as W

    from tokenmesh.operators import loss
    from tokenmesh.sources.tables import saved

    t, cfg = sharded(spark, sf_dir, "two", BASE.but(reps=1), False)
    rows = replay.models_of(replay.train(t, cfg)).where("which <> 'token'")
    numbered = saved(rows.withColumn("model_id", F.row_number().over(W.orderBy("slot", "which")).cast("long") - 1))
    return numbered.drop("model").join(loss.losses_of(numbered, t.shards, t.lam(cfg), cfg.classes), "model_id").select("slot", "which", "loss", "accuracy")


QUERIES = {"exp_balanced": balanced, "exp_skewed": skewed, "exp_hundred_nodes": hundred, "exp_several_tokens": several_tokens, "exp_periods": periods, "exp_lags": lags, "exp_averages": averages, "exp_concentration": concentration, "exp_ownership": ownership, "exp_text_tasks": text_tasks, "exp_clocks": clocks, "exp_timelines": timelines}
ORACLES: dict[str, str] = {}
