"""Connected components by contraction, on tables only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node of ``edges`` (a, b); the component is its smallest node.

    Each round points every node at its smallest neighbour or itself and joins what points alike, so at least half the
    nodes of a component that is still apart go. Aggregates are combined before they are shuffled; joins on a node with
    very many edges are left to the engine's skew splitting.
    """
    live = cut(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    roots = None
    while not live.isEmpty():
        both = live.unionByName(live.select(F.col("b").alias("a"), F.col("a").alias("b")))
        step = cut(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("to")), "step")
        if roots is None:
            roots = step.withColumnRenamed("to", "component")
        else:
            ahead = step.select(F.col("node").alias("component"), "to")
            roots = roots.join(ahead, "component", "left").select("node", F.coalesce("to", "component").alias("component"))
        roots = cut(roots, "roots")
        left, right = step.toDF("a", "to_a"), step.toDF("b", "to_b")
        moved = live.join(left, "a").join(right, "b").where("to_a <> to_b")
        live = cut(moved.select(F.least("to_a", "to_b").alias("a"), F.greatest("to_a", "to_b").alias("b")).distinct(), "edges")
    if roots is None:
        return live.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return roots
