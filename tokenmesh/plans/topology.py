"""Networks: edge tables (src, dst, mean_ms), both directions of every link."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tokenmesh.functions.portable import u, u_col
from tokenmesh.plans.config import Cfg

#: Networks are planned on the driver up to this many directed links.
MOST_LINKS = 4_000_000
SCHEMA = "src int, dst int, mean_ms double"
Edges = list[tuple[int, int, float]]


def drawn_links(spark: SparkSession, nodes: int, p: float, seed: int) -> DataFrame:
    """(src, dst) with src < dst of the random graph: every pair with probability p. Pairs of nodes, never of rows."""
    a, b = spark.range(nodes).select(F.col("id").cast("int").alias("src")), spark.range(nodes).select(F.col("id").cast("int").alias("dst"))
    return a.join(b, F.col("src") < F.col("dst")).where(u_col(seed, "edge", F.col("src"), F.col("dst")) < p)


def symmetric(links: DataFrame) -> DataFrame:
    return links.select("src", "dst").union(links.select("dst", "src"))


def with_means(links: DataFrame, seed: int, most: float = 10.0) -> DataFrame:
    """A mean delay for each link, uniform up to ``most`` ms, equal in both directions."""
    return links.withColumn("mean_ms", u_col(seed, "mean", F.least("src", "dst"), F.greatest("src", "dst")) * most)


def random_graph(spark: SparkSession, nodes: int, p: float, seed: int, most: float = 10.0) -> DataFrame:
    return with_means(symmetric(drawn_links(spark, nodes, p, seed)), seed, most)


def reachable(nodes: int, links: Iterable[tuple[int, int]]) -> list[int]:
    """A component number per node."""
    parent = list(range(nodes))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in links:
        parent[max(root(a), root(b))] = min(root(a), root(b))
    return [root(v) for v in range(nodes)]


def _pairs(cfg: Cfg, seed: int) -> list[tuple[int, int]]:
    n = cfg.nodes
    if cfg.graph == "random":
        return [(a, b) for a in range(n) for b in range(a + 1, n) if u(seed, "edge", a, b) < cfg.link_prob]
    if cfg.graph == "grid":
        w = int(np.ceil(np.sqrt(n)))
        return [(v, o) for v in range(n) for o in (v + 1, v + w) if o < n and (o != v + 1 or o % w)]
    shapes = {
        "ring": [(v, (v + 1) % n) for v in range(n)] if n > 2 else [(0, 1)][: n - 1],
        "path": [(v, v + 1) for v in range(n - 1)],
        "star": [(0, v) for v in range(1, n)],
        "complete": [(a, b) for a in range(n) for b in range(a + 1, n)],
    }
    return shapes[cfg.graph]


def network(cfg: Cfg) -> tuple[Edges, int]:
    """Edges of the configured network and the seed that drew it.

    A random graph that is not connected is drawn again with the next seed (``redraw``), or its components
    are chained by their smallest nodes (``repair``).
    """
    if cfg.nodes * (cfg.nodes - 1) * (cfg.link_prob if cfg.graph == "random" else 1) > MOST_LINKS and cfg.graph in ("random", "complete"):
        raise ValueError("this network is too large to be planned on the driver")
    seed = cfg.seed
    links = _pairs(cfg, seed)
    while len(roots := sorted(set(reachable(cfg.nodes, links)))) > 1:
        if cfg.connect == "repair":
            links += list(zip(roots, roots[1:], strict=False))
        else:
            seed += 1
            links = _pairs(cfg, seed)
    mean = {(a, b): u(seed, "mean", min(a, b), max(a, b)) * cfg.max_mean_ms for a, b in links}
    return sorted([(a, b, m) for (a, b), m in mean.items()] + [(b, a, m) for (a, b), m in mean.items()]), seed


def checked(edges: DataFrame, nodes: int) -> Edges:
    """A table's edges on the driver, if they are few enough, symmetric and connected."""
    if edges.count() > MOST_LINKS:
        raise ValueError("this network is too large to be planned on the driver")
    out = sorted((r["src"], r["dst"], r["mean_ms"]) for r in edges.select("src", "dst", "mean_ms").collect())
    if {(a, b) for a, b, _ in out} != {(b, a) for a, b, _ in out}:
        raise ValueError("every link must have its reverse")
    if len(set(reachable(nodes, [(a, b) for a, b, _ in out]))) > 1:
        raise ValueError("the network is not connected")
    return out


def frame(spark: SparkSession, edges: Edges) -> DataFrame:
    return spark.createDataFrame(edges, SCHEMA)


def adjacency(edges: Edges, nodes: int) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in range(nodes)]
    for a, b, _ in edges:
        out[a].append(b)
    return [sorted(x) for x in out]


def mixing_matrix(edges: Edges, nodes: int, kind: str = "metropolis", weights: np.ndarray | None = None) -> np.ndarray:
    """Row v: how node v's next model is composed. Metropolis weights are symmetric and doubly stochastic."""
    near = adjacency(edges, nodes)
    out = np.zeros((nodes, nodes))
    for v in range(nodes):
        for o in near[v]:
            out[v, o] = {"metropolis": 1 / (1 + max(len(near[v]), len(near[o]))), "uniform": 1 / (1 + len(near[v]))}.get(kind) or weights[o]
        out[v, v] = 1 - out[v].sum() if kind == "metropolis" else (1 / (1 + len(near[v])) if kind == "uniform" else weights[v])
    return out / out.sum(axis=1, keepdims=True)


def trade_graph(spark: SparkSession, sf_dir: str, partners: int = 4) -> DataFrame:
    """(src, dst): nations and the suppliers' nations they buy most from, made symmetric."""
    read = lambda t, *c: spark.read.parquet(f"{sf_dir}/{t}.parquet").select(*c)
    bought = read("orders", "o_orderkey", "o_custkey").join(read("customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    sold = read("lineitem", "l_orderkey", "l_suppkey", "l_extendedprice", "l_discount").join(read("supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    money = sold.join(bought, F.col("l_orderkey") == F.col("o_orderkey")).where("c_nationkey <> s_nationkey")
    flows = money.groupBy(F.col("c_nationkey").alias("src"), F.col("s_nationkey").alias("dst")).agg(F.sum(F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 2).cast("decimal(18,2)")).alias("revenue"))
    from pyspark.sql import Window as W

    best = flows.withColumn("k", F.row_number().over(W.partitionBy("src").orderBy(F.desc("revenue"), "dst"))).where(F.col("k") <= partners)
    return symmetric(best.select("src", "dst")).distinct()
