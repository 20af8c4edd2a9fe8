"""Connected groups of a small graph by spreading the smallest label."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.scratch import cut


def smallest_reachable(nodes: DataFrame, edges: DataFrame, max_rounds: int = 1000) -> DataFrame:
    """``nodes(node)``, ``edges(a, b)`` in both directions -> ``(node, label)``.

    Each round takes the smallest label of the neighbours and then follows the label to its own label, so
    long chains shorten by half. A round is one written table; it stops when nothing changes.
    """
    nodes, edges = cut(nodes, "nodes"), cut(edges, "edges")
    label = nodes.select("node", F.col("node").alias("label"))
    for _ in range(max_rounds):
        seen = label.select(F.col("node").alias("n2"), F.col("label").alias("l2"))
        low = edges.join(seen, F.col("a") == F.col("n2")).groupBy("b").agg(F.min("l2").alias("low"))
        hooked = label.join(low, F.col("node") == F.col("b"), "left").select("node", F.col("label").alias("old"), F.least("label", F.coalesce("low", "label")).alias("mid"))
        hooked = cut(hooked, "hooked")
        jump = hooked.select(F.col("node").alias("n3"), F.col("mid").alias("l3"))
        done = hooked.filter("old <> mid").isEmpty()
        label = hooked.select("node", F.col("mid").alias("label")) if done else cut(hooked.join(jump, F.col("mid") == F.col("n3")).select("node", F.col("l3").alias("label")), "label")
        if done:
            return label
    raise RuntimeError(f"labels still change after {max_rounds} rounds")
