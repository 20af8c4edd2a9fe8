"""Partitions of live blocks: along the curve, and cartesian."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from curvemesh.functions.curves import with_curve_key
from curvemesh.operators.components import smallest_reachable
from curvemesh.operators.grid import idiv
from curvemesh.scratch import cut
from curvemesh.spec import CurveSpec, GridSpec, fitting_side

BUCKETS = 1024


def covering_side(points: DataFrame, least: int, x: str = "x", y: str = "y") -> int:
    """``least``, or the smallest side of a curve that covers all coordinates if those reach beyond it."""
    top = points.agg(F.max(F.greatest(x, y)).alias("top")).first().top
    return least if top is None or top < least else fitting_side(int(top) + 1)


def curve_rank(blocks: DataFrame, curve: CurveSpec, weight: str | None = None, buckets: int = BUCKETS) -> DataFrame:
    """Adds ``curve_key``, ``rank`` (dense from 0), ``n_total`` and, with ``weight``, ``before`` and ``w_total`` (running and whole weight).

    Two levels: counts of key buckets are summed to prefixes (at most ``buckets`` rows, broadcast), and
    a window numbers the blocks inside each bucket. No window spans all blocks. A block outside the curve's square is an error.
    """
    w = F.col(weight) if weight else F.lit(0)
    width = max(1, -(-curve.side * curve.side // buckets))
    outside = F.raise_error(F.concat(F.lit(f"block outside the curve of side {curve.side}: "), F.coalesce(F.col("block_x").cast("string"), F.lit("null")), F.lit(", "), F.coalesce(F.col("block_y").cast("string"), F.lit("null"))))
    keyed = with_curve_key(blocks, curve, "block_x", "block_y").withColumn("curve_key", F.coalesce("curve_key", outside.cast("bigint"))).withColumn("__bucket", idiv(F.col("curve_key"), width))
    sums = keyed.groupBy("__bucket").agg(F.count("*").alias("n"), F.sum(w).alias("w"))
    run = Window.orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    prefix = sums.select(F.col("__bucket"), F.coalesce(F.sum("n").over(run), F.lit(0)).alias("__n0"), F.coalesce(F.sum("w").over(run), F.lit(0)).alias("__w0"), F.sum("n").over(whole).alias("n_total"), F.sum("w").over(whole).alias("w_total"))
    inside = Window.partitionBy("__bucket").orderBy("curve_key")
    out = keyed.join(F.broadcast(prefix), "__bucket").withColumn("rank", F.col("__n0") + F.row_number().over(inside) - 1)
    if weight:
        out = out.withColumn("before", F.col("__w0") + F.coalesce(F.sum(w).over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        return out.drop("__bucket", "__n0", "__w0")
    return out.drop("__bucket", "__n0", "__w0", "w_total")


def cut_equal(ranked: DataFrame, parts: int) -> DataFrame:
    """Nearly equal numbers of blocks in each of ``parts`` segments."""
    return ranked.withColumn("part", idiv(F.col("rank") * parts, F.col("n_total")).cast("int"))


def cut_chunk(ranked: DataFrame, b: int) -> DataFrame:
    """``b`` blocks in each part."""
    return ranked.withColumn("part", idiv(F.col("rank"), b).cast("int"))


def cut_weighted(ranked: DataFrame, parts: int, weight: str = "n_active") -> DataFrame:
    """Nearly equal weight: a block goes where the middle of its weight lies."""
    middle = F.col("before") * 2 + F.col(weight)
    return ranked.withColumn("part", F.least(idiv(middle * parts, F.col("w_total") * 2), F.lit(parts - 1)).cast("int"))


def jumps(ranked: DataFrame) -> DataFrame:
    """``(rank, is_jump)``: whether the block before on the curve isn't a neighbour. Joined on ranks, no global window."""
    a = ranked.select("rank", "block_x", "block_y")
    b = ranked.select((F.col("rank") + 1).alias("r1"), F.col("block_x").alias("bx"), F.col("block_y").alias("by"))
    far = F.abs(F.col("block_x") - F.col("bx")) + F.abs(F.col("block_y") - F.col("by")) > 1
    return a.join(b, F.col("rank") == F.col("r1"), "left").select("rank", F.coalesce(far, F.lit(False)).alias("is_jump"))


def cut_gap_aware(ranked: DataFrame, parts: int, tol: int) -> DataFrame:
    """Equal cut whose borders move by up to ``tol`` blocks to the nearest jump of the live curve (ties to the earlier).

    Borders and jumps meet in an equality join on rank, border by border.
    """
    spark = ranked.sparkSession
    gap = jumps(ranked).filter("is_jump").select(F.col("rank").alias("jump"))
    total = ranked.select("n_total").limit(1)
    wanted = spark.range(1, parts).crossJoin(F.broadcast(total)).select(F.col("id").alias("border"), F.ceil(F.col("id") * F.col("n_total") / F.lit(parts)).cast("bigint").alias("at"))
    near = wanted.select("border", "at", F.explode(F.sequence(F.col("at") - tol, F.col("at") + tol)).alias("try")).join(gap, F.col("try") == F.col("jump"))
    best = near.groupBy("border").agg(F.min(F.struct(F.abs(F.col("try") - F.col("at")).alias("d"), F.col("try").alias("r"))).alias("m")).select(F.col("border").alias("b2"), F.col("m.r").alias("moved"))
    starts = wanted.join(best, F.col("border") == F.col("b2"), "left").select(F.coalesce("moved", "at").alias("start"))
    hits = starts.groupBy("start").agg(F.count("*").alias("n_start"))
    marked = ranked.join(hits, F.col("rank") == F.col("start"), "left").withColumn("s", F.coalesce("n_start", F.lit(0)))
    return _running(marked, "s", "part").drop("start", "n_start", "s")


def _running(ranked: DataFrame, value: str, name: str, width: int = 4096) -> DataFrame:
    """Running sum over ``rank``, by prefixes of rank buckets."""
    b = ranked.withColumn("__b", idiv(F.col("rank"), width))
    sums = b.groupBy("__b").agg(F.sum(value).alias("v"))
    pre = sums.select("__b", F.coalesce(F.sum("v").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__v0"))
    inside = Window.partitionBy("__b").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    return b.join(F.broadcast(pre), "__b").withColumn(name, (F.col("__v0") + F.sum(value).over(inside)).cast("int")).drop("__b", "__v0")


def minmax_bottleneck(ranked: DataFrame, parts: int, weight: str = "n_active", max_blocks: int = 1_000_000) -> int:
    """Smallest possible largest weight of ``parts`` segments, by binary search with greedy sweeps on the driver.

    A reference value for the quality of the cuts; refuses more than ``max_blocks`` blocks.
    """
    if ranked.limit(max_blocks + 1).count() > max_blocks:
        raise ValueError("too many blocks for the exact reference; use cut_weighted")
    w = [r[0] for r in ranked.orderBy("rank").select(weight).collect()]
    lo, hi = max(max(w, default=0), -(-sum(w) // parts)), sum(w)
    while lo < hi:
        mid, used, held = (lo + hi) // 2, 1, 0
        for v in w:
            if held + v > mid:
                used, held = used + 1, 0
            held += v
        lo, hi = (lo, mid) if used <= parts else (mid + 1, hi)
    return lo


def near_square(nx: int, ny: int, parts: int) -> tuple[int, int]:
    """Processor grid ``px × py`` with evenly divided blocks that are nearest to square (ties to fewer columns)."""
    fits = [(abs(nx // p - ny // (parts // p)), p) for p in range(1, parts + 1) if parts % p == 0 and nx % p == 0 and ny % (parts // p) == 0]
    if not fits:
        raise ValueError(f"{parts} parts don't divide {nx}×{ny} evenly")
    px = min(fits)[1]
    return px, parts // px


def cartesian(points: DataFrame, nx: int, ny: int, px: int, py: int, numbering: str = "x") -> DataFrame:
    """Points with the ``part`` of a ``px × py`` processor grid, numbered along x or along y first."""
    i, j = idiv(F.col("x"), nx // px), idiv(F.col("y"), ny // py)
    return points.select("*", (j * px + i if numbering == "x" else i * py + j).cast("int").alias("part"))


def cartesian_counts(spark: SparkSession, nx: int, ny: int, lo: int, hi: int) -> DataFrame:
    """``(p, px, py, bsx, bsy)`` of legal processor counts from ``lo`` to ``hi``, nearest to square."""
    ps = spark.range(lo, hi + 1).select(F.col("id").alias("p"))
    grids = ps.select("p", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("p"))).alias("px")).filter((F.col("p") % F.col("px") == 0) & (F.lit(nx) % F.col("px") == 0)).withColumn("py", idiv(F.col("p"), F.col("px")))
    fits = grids.filter(F.lit(ny) % F.col("py") == 0).select("p", "px", "py", idiv(F.lit(nx), F.col("px")).alias("bsx"), idiv(F.lit(ny), F.col("py")).alias("bsy"))
    best = F.min(F.struct(F.abs(F.col("bsx") - F.col("bsy")).alias("d"), "px", "py", "bsx", "bsy")).alias("m")
    return fits.groupBy("p").agg(best).select("p", "m.px", "m.py", "m.bsx", "m.bsy")


def cuts(parts: DataFrame) -> DataFrame:
    """``(part, first_rank, last_rank, first_key, last_key, n_active)`` of a curve partition."""
    return parts.groupBy("part").agg(F.min("rank").alias("first_rank"), F.max("rank").alias("last_rank"), F.min("curve_key").alias("first_key"), F.max("curve_key").alias("last_key"), F.sum("n_active").alias("n_active"))


def assign(points: DataFrame, parts: DataFrame, spec: GridSpec) -> DataFrame:
    """Points with their block's part: an equality join on the block (broadcast by size if Spark sees fit)."""
    b = points.select("*", idiv(F.col("x"), spec.bsx).alias("block_x"), idiv(F.col("y"), spec.bsy).alias("block_y"))
    return b.join(parts.select("block_x", "block_y", "part"), ["block_x", "block_y"]).drop("block_x", "block_y")


def assign_by_cuts(points: DataFrame, table: DataFrame, spec: GridSpec, max_cuts: int = 100_000) -> DataFrame:
    """Points with a part found in the cut table: a range join on the curve key.

    The cut table has one row a part; up to ``max_cuts`` rows it is broadcast, beyond that both sides meet in key buckets.
    """
    curve = spec.curve()
    keyed = with_curve_key(points.select("*", idiv(F.col("x"), spec.bsx).alias("__bx"), idiv(F.col("y"), spec.bsy).alias("__by")), curve, "__bx", "__by").drop("__bx", "__by")
    width = max(1, curve.side * curve.side // 4096)
    ranges = table.select(F.col("part"), "first_key", "last_key")
    if ranges.limit(max_cuts + 1).count() <= max_cuts:
        ranges = F.broadcast(ranges)
    spread = ranges.select("part", "first_key", "last_key", F.explode(F.sequence(idiv(F.col("first_key"), width), idiv(F.col("last_key"), width))).alias("__cell"))
    met = (idiv(F.col("curve_key"), width) == F.col("__cell")) & F.col("curve_key").between(F.col("first_key"), F.col("last_key"))
    return keyed.join(spread, met).drop("__cell", "first_key", "last_key")


def neighbours(diagonal: bool) -> list[tuple[int, int]]:
    return [(dx, dy) for dx in (-1, 0, 1) for dy in (-1, 0, 1) if (dx or dy) and (diagonal or not (dx and dy))]


def part_pieces(parts: DataFrame, diagonal: bool = False) -> DataFrame:
    """``(part, piece, n_blocks)``: connected pieces of each part; a piece is named by its smallest rank.

    Labels spread to neighbours of the same part and along label pointers until nothing changes. Only blocks move, never points.
    """
    steps = F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx, dy in neighbours(diagonal)])
    base = cut(parts.select("part", "block_x", "block_y", "rank"), "blocks")
    near = base.select(F.col("part").alias("p1"), F.col("rank").alias("b"), F.explode(steps).alias("s"), "block_x", "block_y")
    near = near.select("p1", "b", (F.col("block_x") + F.col("s.dx")).alias("nx"), (F.col("block_y") + F.col("s.dy")).alias("ny"))
    other = base.select(F.col("part").alias("p2"), F.col("rank").alias("a"), F.col("block_x").alias("ox"), F.col("block_y").alias("oy"))
    edges = near.join(other, (F.col("p1") == F.col("p2")) & (F.col("nx") == F.col("ox")) & (F.col("ny") == F.col("oy"))).select("a", "b")
    label = smallest_reachable(base.select(F.col("rank").alias("node")), edges)
    return base.join(label, F.col("rank") == F.col("node")).groupBy("part", F.col("label").alias("piece")).agg(F.count("*").alias("n_blocks"))


def partition_audit(parts: DataFrame) -> DataFrame:
    """``(check_name, value)``: blocks placed twice, empty parts within the range, difference of the part sizes."""
    sizes = parts.groupBy("part").agg(F.count("*").alias("n"))
    twice = parts.groupBy("block_x", "block_y").agg(F.count("*").alias("n")).agg(F.count_if(F.col("n") > 1).alias("v"))
    return (
        twice.select(F.lit("placed_twice").alias("check_name"), F.col("v").alias("value"))
        .union(sizes.agg((F.max("part") + 1 - F.count("*")).cast("bigint").alias("v")).select(F.lit("empty_parts"), "v"))
        .union(sizes.agg((F.max("n") - F.min("n")).alias("v")).select(F.lit("size_difference"), "v"))
    )


def cut_edges(parts: DataFrame) -> DataFrame:
    """``(part, cut_edges)``: block borders to other parts, from two neighbours a block."""
    steps = F.array(F.struct(F.lit(1).alias("dx"), F.lit(0).alias("dy")), F.struct(F.lit(0).alias("dx"), F.lit(1).alias("dy")))
    a = parts.select(F.col("part").alias("pa"), F.explode(steps).alias("s"), "block_x", "block_y").select("pa", (F.col("block_x") + F.col("s.dx")).alias("nx"), (F.col("block_y") + F.col("s.dy")).alias("ny"))
    met = a.join(parts.select("part", "block_x", "block_y"), (F.col("nx") == F.col("block_x")) & (F.col("ny") == F.col("block_y")) & (F.col("pa") != F.col("part")))
    return met.select(F.explode(F.array("pa", "part")).alias("part")).groupBy("part").agg(F.count("*").alias("cut_edges"))
