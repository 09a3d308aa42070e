"""Connected components of an edge table, by contracting every node into its least neighbour."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .common import materialize


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of the (u, v) edges; nodes of one component share a root, which is one of them.

    Each round maps every node to the least of itself and its neighbours and keeps the edges between different images, so
    the edges shrink from round to round: stars are gone after two, and as the nodes are hashes, which come in no order along
    a path, long paths shrink by a constant factor. Every table is written to the checkpoint folder, so no lineage grows.
    """
    edges = materialize(edges.where("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct())
    rounds: list[DataFrame] = []
    while True:
        ends = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        near = ends.groupBy("u").agg(F.min("v").alias("near"))
        image = materialize(near.select(F.col("u").alias("node"), F.least("u", "near").alias("root")))
        rounds.append(image)
        u = image.select(F.col("node").alias("u"), F.col("root").alias("a"))
        v = image.select(F.col("node").alias("v"), F.col("root").alias("b"))
        left = edges.join(u, "u").join(v, "v").where("a <> b")
        edges = materialize(left.select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct())
        if edges.isEmpty():
            break
    found = rounds.pop()
    while rounds:
        later = found.select(F.col("node").alias("root"), F.col("root").alias("last"))
        found = rounds.pop().join(later, "root", "left").select("node", F.coalesce("last", "root").alias("root"))
    return materialize(found)
