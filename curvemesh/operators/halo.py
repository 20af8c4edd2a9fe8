"""Boundary points, communication volume and exchanges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.operators.grid import ring
from curvemesh.operators.partition import neighbours

WORD = 8


def border(points: DataFrame, bsx: int, bsy: int, g: int = 1) -> DataFrame:
    """Points within ``g`` of the edge of their rectangle: only these can touch another part."""
    lx, ly = F.col("x") % bsx, F.col("y") % bsy
    return points.filter((lx < g) | (lx >= bsx - g) | (ly < g) | (ly >= bsy - g))


def cross_edges(points: DataFrame, bsx: int, bsy: int, g: int = 1) -> DataFrame:
    """``(part, halo_part, x, y)``: active points of ``halo_part`` that ``part`` needs, once each.

    ``points(x, y, part)`` in rectangles of ``bsx × bsy``. Only border points are exploded to their
    neighbours, so the shuffle follows the perimeter of the parts and not their area.
    """
    steps = F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in range(-g, g + 1) for dy in range(-g, g + 1) if dx or dy])
    edge = border(points.select("x", "y", "part"), bsx, bsy, g)
    asks = edge.select("part", "x", "y", F.explode(steps).alias("s"))
    asks = asks.select(F.col("part").alias("asking"), (F.col("x") + F.col("s.dx")).alias("nx"), (F.col("y") + F.col("s.dy")).alias("ny")).distinct()
    met = asks.join(edge, (F.col("nx") == F.col("x")) & (F.col("ny") == F.col("y")) & (F.col("asking") != F.col("part")))
    return met.select(F.col("asking").alias("part"), F.col("part").alias("halo_part"), "x", "y")


def spcv_1d(points: DataFrame, edges: DataFrame, side: str = "receive") -> DataFrame:
    """``(part, n_active, n_halo, spcv)`` of every part with points: bytes of one exchange of a 2D variable.

    ``receive`` counts distinct halo points of a part, ``send`` distinct (point, destination) pairs.
    """
    who = "part" if side == "receive" else "halo_part"
    halo = edges.groupBy(F.col(who).alias("p")).agg(F.count("*").alias("n"))
    own = points.groupBy("part").agg(F.count("*").alias("n_active"))
    n = F.coalesce("n", F.lit(0).cast("bigint"))
    return own.join(halo, F.col("part") == F.col("p"), "left").select("part", "n_active", n.alias("n_halo"), (n * WORD).alias("spcv"))


def spcv_2d(parts: DataFrame, bsx: int, bsy: int, g: int = 2) -> DataFrame:
    """``(part, spcv)`` of padded blocks: the whole ring of each block, land or not."""
    return parts.groupBy("part").agg((F.count("*") * (ring(bsx, bsy, g) * WORD)).alias("spcv"))


def spcv_bounds(spark: SparkSession, cases: list[tuple[int, int, int, int]]) -> DataFrame:
    """``(w, l, b, observed, min_bytes, max_bytes, headroom)`` for ``b`` equal blocks: joined in the best rectangle, and apart."""
    rows = spark.createDataFrame(cases, "w int, l int, b int, observed int")
    tried = rows.select("*", F.explode(F.sequence(F.lit(1), F.col("b"))).alias("i")).filter("b % i = 0")
    joined = (F.col("w") * F.col("i") + 2) * (F.col("l") * F.col("b") / F.col("i") + 2) - F.col("w") * F.col("l") * F.col("b")
    out = tried.groupBy("w", "l", "b", "observed").agg((F.min(joined) * WORD).cast("bigint").alias("min_bytes"))
    apart = F.col("b") * ((F.col("w") + 2) * (F.col("l") + 2) - F.col("w") * F.col("l")) * WORD
    return out.select("w", "l", "b", "observed", "min_bytes", apart.cast("bigint").alias("max_bytes"), ((F.col("observed") - F.col("min_bytes")) / F.col("observed")).alias("headroom"))


def messages(edges: DataFrame) -> DataFrame:
    """``(src, dst, n_points, bytes)``: one message for each pair of parts."""
    return edges.groupBy(F.col("halo_part").alias("src"), F.col("part").alias("dst")).agg(F.count("*").alias("n_points")).withColumn("bytes", F.col("n_points") * WORD)


def exchange_plan(edges: DataFrame) -> DataFrame:
    """Messages with their points in order; a message is as large as one border, so the list is bounded by a part's perimeter."""
    return edges.groupBy(F.col("halo_part").alias("src"), F.col("part").alias("dst")).agg(F.sort_array(F.collect_list(F.struct("y", "x"))).alias("points"))


def exchange_2d(state: DataFrame, edges: DataFrame) -> DataFrame:
    """``(part, x, y, value)`` of every halo point. ``state(x, y, value)``."""
    return edges.select("part", "x", "y").join(state, ["x", "y"])


def exchange_3d(state: DataFrame, edges: DataFrame, aggregate: bool = True) -> DataFrame:
    """Halo of a 3D variable, ``state(x, y, levels)``. Aggregated, whole columns travel; else each level is a message of its own and is
    gathered again at its destination."""
    if aggregate:
        return edges.select("part", "x", "y").join(state, ["x", "y"])
    levels = state.select("x", "y", F.posexplode("levels").alias("level", "value"))
    sent = edges.select("part", "x", "y").join(levels, ["x", "y"])
    whole = sent.groupBy("part", "x", "y").agg(F.sort_array(F.collect_list(F.struct("level", "value"))).alias("v"))
    return whole.select("x", "y", "part", F.transform("v", lambda s: s["value"]).alias("levels"))


def message_count(msgs: DataFrame, km: int, n_vars: int = 1) -> DataFrame:
    """``(aggregated, n_messages, bytes)`` of an exchange of ``n_vars`` 3D variables, level by level and aggregated."""
    total = msgs.agg(F.count("*").alias("n"), F.sum("bytes").alias("b"))
    kinds = F.array(F.struct(F.lit(False).alias("aggregated"), F.lit(km).alias("f")), F.struct(F.lit(True).alias("aggregated"), F.lit(1).alias("f")))
    return total.select(F.explode(kinds).alias("k"), "n", "b").select("k.aggregated", (F.col("n") * F.col("k.f") * n_vars).alias("n_messages"), (F.col("b") * (km * n_vars)).alias("bytes"))


__all__ = ["border", "cross_edges", "exchange_2d", "exchange_3d", "exchange_plan", "message_count", "messages", "neighbours", "spcv_1d", "spcv_2d", "spcv_bounds"]
