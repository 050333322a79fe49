"""Connected components of an edge table, without collecting any of it.

Joins are hinted as sort-merge joins: Spark splits those where a key is frequent, and no side of them passes through the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tokenmesh.llm.common import saved


def _kept(rows: DataFrame) -> DataFrame:
    """Small rows saved, without the planner's guess of their size.

    A saved table keeps the guess, and that of a join is the product of both sides': from round to round its digits double, until
    planning takes longer than the work and fills the driver's memory.
    """
    out = saved(rows)
    spark = out.sparkSession
    return DataFrame(spark._jsparkSession.createDataFrame(out._jdf.toJavaRDD(), out._jdf.schema()), spark)


def _ordered(edges: DataFrame) -> DataFrame:
    return edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct()


def _further(jump: DataFrame) -> DataFrame:
    """Every pointer (node, root) replaced by its target's pointer; moved tells whether that changed anything."""
    ahead = jump.select(F.col("node").alias("root"), F.col("root").alias("next")).hint("merge")
    return jump.join(ahead, "root").select("node", F.col("next").alias("root"), (F.col("root") != F.col("next")).alias("moved"))


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of edges (a, b); a component is named by its smallest node.

    Each round every node points to the smallest node next to it (or itself). Pointers are doubled until all show
    their tree's root, and the edges are drawn between roots; those inside a tree vanish. Every tree has two nodes
    at least, so the number of rounds, and that of doublings in each, grows with the logarithm of the nodes.
    """
    edges = _kept(_ordered(edges))
    labels = None
    while not edges.isEmpty():
        both = edges.union(edges.select("b", "a"))
        near = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("p")).select("node", F.least("node", "p").alias("root"))
        jump = _kept(near)
        while True:
            jump = _kept(_further(jump))
            if jump.where("moved").isEmpty():
                break
            jump = jump.select("node", "root")
        jump = jump.select("node", "root")
        a, b = (jump.select(F.col("node").alias(c), F.col("root").alias(f"r{c}")).hint("merge") for c in "ab")
        edges = _kept(_ordered(edges.join(a, "a").join(b, "b").select(F.col("ra").alias("a"), F.col("rb").alias("b"))))
        if labels is None:
            labels = jump.select("node", F.col("root").alias("component"))
        else:
            step = jump.select(F.col("node").alias("component"), "root").hint("merge")
            labels = _kept(labels.join(step, "component", "left").select("node", F.coalesce("root", "component").alias("component")))
    if labels is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return labels


def widened(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Components (node, component) after further edges (a, b), found on the components these join."""
    if edges.isEmpty():
        return labels
    named = lambda c: labels.select(F.col("node").alias(c), F.col("component").alias(f"c{c}")).hint("merge")
    ends = edges.join(named("a"), "a", "left").join(named("b"), "b", "left").select("a", "b", F.coalesce("ca", "a").alias("ca"), F.coalesce("cb", "b").alias("cb"))
    ends = _kept(ends)
    new = ends.select(F.col("a").alias("node"), F.col("ca").alias("component")).union(ends.select("b", "cb")).distinct()
    known = _kept(labels.union(new).distinct())  # a node has one component so far
    step = components(ends.select(F.col("ca").alias("a"), F.col("cb").alias("b"))).select(F.col("node").alias("component"), F.col("component").alias("root")).hint("merge")
    return _kept(known.join(step, "component", "left").select("node", F.coalesce("root", "component").alias("component")))
