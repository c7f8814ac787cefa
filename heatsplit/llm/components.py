"""Connected components of an edge table, by repeated contraction to smallest neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b), component = smallest node reachable.

    Each round points every node at its smallest neighbour and replaces the ends
    of all edges by what they point at; the pointers are then applied in turn.
    Rounds end when no edge joins two nodes, after about log(nodes) of them."""
    edges, pointers = staged(edges.select("a", "b").where("a <> b").distinct(), "edges"), []
    while not edges.isEmpty():
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        to = staged(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("p")), "pointers")
        pointers.append(to)
        moved = edges.join(to.select("a", F.col("p").alias("pa")), "a").join(to.select(F.col("a").alias("b"), F.col("p").alias("pb")), "b")
        edges = staged(moved.where("pa <> pb").select(F.greatest("pa", "pb").alias("a"), F.least("pa", "pb").alias("b")).distinct(), "edges")
    if not pointers:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    out = pointers[0].select(F.col("a").alias("node"), F.col("p").alias("component"))
    for to in pointers[1:]:
        step = to.select(F.col("a").alias("component"), "p")
        out = out.join(step, "component", "left").select("node", F.coalesce("p", "component").alias("component"))
    return out
