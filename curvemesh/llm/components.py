"""Connected components of a link table, by repeated hooking and contraction.

Every round hooks each node to the smallest neighbour, flattens the resulting
forest by pointer jumping and contracts the links to the roots. Only nodes that
are smaller than all their neighbours survive a round, so the link table at least
halves its nodes each time. All minima are partial aggregates, so a node with very
many links is never gathered in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.llm.common import Scratch, empty


def connected_components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """``links(a, b)`` (long, any direction, repeats allowed) -> ``(node, root)``.

    ``root`` is the smallest node reachable. Nodes without links are absent; self
    links and nulls are ignored; an empty table gives an empty table.
    """
    spark = scratch.spark
    edges = scratch.keep(
        links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b").distinct(), "links"
    )
    labels: DataFrame | None = None
    while not edges.isEmpty():
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(
            edges.select(F.col("b").alias("u"), F.col("a").alias("v"))
        )
        parents = scratch.keep(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("p")), "parents")
        while True:
            once = parents.select(F.col("u").alias("u1"), F.col("p").alias("p1"))
            twice = parents.join(once, F.col("p") == F.col("u1")).select("u", F.col("p").alias("old"), F.col("p1").alias("p"))
            jumped = scratch.keep(twice, "jumped")
            done = jumped.filter("old <> p").isEmpty()
            scratch.drop(parents)
            parents = jumped.select("u", "p")
            parents._curvemesh_path = jumped._curvemesh_path
            if done:
                break
        if labels is None:
            merged = parents.select(F.col("u").alias("node"), F.col("p").alias("root"))
        else:
            merged = labels.join(parents, F.col("root") == F.col("u"), "left").select("node", F.coalesce("p", "root").alias("root"))
        kept = scratch.keep(merged, "labels")
        pa = parents.select(F.col("u").alias("ua"), F.col("p").alias("pa"))
        pb = parents.select(F.col("u").alias("ub"), F.col("p").alias("pb"))
        contracted = (
            edges.join(pa, F.col("a") == F.col("ua")).join(pb, F.col("b") == F.col("ub")).filter("pa <> pb")
            .select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct()
        )
        nxt = scratch.keep(contracted, "links")
        scratch.drop(edges, parents, *([labels] if labels is not None else []))
        edges, labels = nxt, kept
    return labels if labels is not None else empty(spark, "node bigint, root bigint")
