"""Meshes, blocks and the elimination of empty blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from curvemesh.functions.curves import curve_key
from curvemesh.spec import GridSpec

MAX_ELLIPSES = 10_000


def idiv(a: Column, b) -> Column:
    """Integer quotient, towards minus infinity."""
    return F.floor(a / (b if isinstance(b, Column) else F.lit(b))).cast("bigint")


def mesh_from(df: DataFrame, x: Column, y: Column, weight: Column | None = None, spec: GridSpec | None = None, on_outside: str = "drop") -> DataFrame:
    """``(x, y, weight)``: occupied points of a table, one partial and one final aggregation.

    Rows with a null coordinate are dropped. ``on_outside``: 'drop' leaves points outside ``spec`` out, 'clamp'
    moves them to the border, 'error' raises when the plan runs.
    """
    rows = df.select(x.cast("bigint").alias("x"), y.cast("bigint").alias("y"), (F.lit(1) if weight is None else weight).alias("w"))
    rows = rows.filter("x is not null and y is not null")
    if spec is not None:
        inside = F.col("x").between(0, spec.nx - 1) & F.col("y").between(0, spec.ny - 1)
        if on_outside == "drop":
            rows = rows.filter(inside)
        elif on_outside == "clamp":
            rows = rows.select(F.least(F.greatest("x", F.lit(0)), F.lit(spec.nx - 1)).alias("x"), F.least(F.greatest("y", F.lit(0)), F.lit(spec.ny - 1)).alias("y"), "w")
        elif on_outside == "error":
            rows = rows.filter(F.when(inside, True).otherwise(F.raise_error(F.lit("point outside the mesh")).cast("boolean")))
        else:
            raise ValueError(f"unknown on_outside {on_outside!r}")
    return rows.groupBy("x", "y").agg(F.sum("w").alias("weight"))


def continents(spark: SparkSession, nation: DataFrame, nx: int, ny: int) -> DataFrame:
    """``(x, y)`` of ocean points: those in none of the ellipses that stand for nations.

    Integer arithmetic throughout. The ellipses are broadcast (one row a nation; more than 10,000 are an error) into an
    anti join, so land is never materialised.
    """
    if nation.limit(MAX_ELLIPSES + 1).count() > MAX_ELLIPSES:
        raise ValueError(f"more than {MAX_ELLIPSES} ellipses")
    k, r = F.col("n_nationkey").cast("bigint"), F.col("n_regionkey").cast("bigint")
    land = nation.select(
        idiv((r * 19 + 8 + k * 7 % 13) * nx, 100).alias("cx"), idiv((k * 29 % 89 + 6) * ny, 100).alias("cy"),
        idiv((k % 4 + 5) * nx, 100).alias("rx"), idiv((k % 4 + 6) * ny, 100).alias("ry"),
    )
    cells = spark.range(nx * ny).select((F.col("id") % nx).alias("x"), idiv(F.col("id"), nx).alias("y"))
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    inside = dx * dx * F.col("ry") * F.col("ry") + dy * dy * F.col("rx") * F.col("rx") <= F.col("rx") * F.col("rx") * F.col("ry") * F.col("ry")
    return cells.join(F.broadcast(land), inside, "left_anti")


def with_block(points: DataFrame, spec: GridSpec) -> DataFrame:
    """Adds block and local coordinates."""
    return points.select("*", idiv(F.col("x"), spec.bsx).alias("block_x"), idiv(F.col("y"), spec.bsy).alias("block_y"), (F.col("x") % spec.bsx).alias("lx"), (F.col("y") % spec.bsy).alias("ly"))


def block_histogram(points: DataFrame, spec: GridSpec) -> DataFrame:
    """``(block_x, block_y, n_active, frac_active)`` of blocks with active points: land blocks are absent."""
    b = points.select(idiv(F.col("x"), spec.bsx).alias("block_x"), idiv(F.col("y"), spec.bsy).alias("block_y"))
    return b.groupBy("block_x", "block_y").agg(F.count("*").alias("n_active")).withColumn("frac_active", F.col("n_active") / F.lit(spec.bsx * spec.bsy))


def live_blocks(hist: DataFrame) -> DataFrame:
    return hist.filter("n_active > 0")


def all_blocks(hist: DataFrame, spec: GridSpec) -> DataFrame:
    """Land blocks kept, with 0 points."""
    grid = hist.sparkSession.range(spec.nbx * spec.nby).select((F.col("id") % spec.nbx).alias("block_x"), idiv(F.col("id"), spec.nbx).alias("block_y"))
    return grid.join(hist.select("block_x", "block_y", "n_active"), ["block_x", "block_y"], "left").select("block_x", "block_y", F.coalesce("n_active", F.lit(0).cast("bigint")).alias("n_active"))


def block_table(points: DataFrame, nx: int, ny: int, sizes: list[tuple[int, int]]) -> DataFrame:
    """``(bsx, bsy, side, nblocks, pct_land, n, m, p)`` of all block sizes from one pass over the points."""
    from curvemesh.spec import factorize

    kinds = F.array(*[F.struct(F.lit(a).alias("bsx"), F.lit(b).alias("bsy"), F.lit(nx // a).alias("side"), *[F.lit(e).alias(c) for c, e in zip("nmp", factorize(nx // a), strict=True)]) for a, b in sizes])
    # a point yields one row a size; distinct blocks meet after partial aggregation; quotients of coordinates below 0 go towards 0, as in SQL
    rows = points.select("x", "y", F.explode(kinds).alias("s")).select(F.col("s.*"), F.expr("x div s.bsx").alias("bx"), F.expr("y div s.bsy").alias("by")).distinct()
    out = rows.groupBy("bsx", "bsy", "side", "n", "m", "p").agg(F.count("*").alias("nblocks"))
    return out.select("bsx", "bsy", "side", "nblocks", (F.lit(100.0) * (F.col("side") * F.col("side") - F.col("nblocks")) / (F.col("side") * F.col("side"))).alias("pct_land"), "n", "m", "p")


def block_candidates(spark: SparkSession, nx: int, ny: int) -> DataFrame:
    """Block sizes that divide the mesh into a square grid with a side made of 2, 3 and 5."""
    from curvemesh.functions.curves import factor_side

    a = spark.range(1, nx + 1).select(F.col("id").alias("bsx")).filter(F.lit(nx) % F.col("bsx") == 0).withColumn("side", idiv(F.lit(nx), F.col("bsx")))
    fit = a.filter(F.lit(ny) % F.col("side") == 0).withColumn("bsy", idiv(F.lit(ny), F.col("side"))).withColumn("f", factor_side(F.col("side")))
    return fit.filter("f.rest = 1").select("bsx", "bsy", "side", F.col("f.n").alias("n"), F.col("f.m").alias("m"), F.col("f.p").alias("p"))


def ring(w, l, g):  # noqa: E741
    """Points of a ring of width ``g`` round a rectangle."""
    return (w + 2 * g) * (l + 2 * g) - w * l


def halo_overhead(spark: SparkSession, sizes: list[tuple[int, int]], g: int) -> DataFrame:
    """Stored points over interior points of padded blocks."""
    rows = spark.createDataFrame(sizes, "bsx int, bsy int")
    w, h = F.col("bsx"), F.col("bsy")
    return rows.select("bsx", "bsy", ((w + 2 * g) * (h + 2 * g) / (w * h)).alias("overhead"))


def land_share(hist: DataFrame, spec: GridSpec) -> DataFrame:
    """Share of land among the interior points of live blocks."""
    size = spec.bsx * spec.bsy
    return hist.agg(((F.count("*") * size - F.sum("n_active")) / (F.count("*") * size)).alias("land_share"))


def coarsen(hist: DataFrame, f: int) -> DataFrame:
    """Blocks ``f`` times as large from a finer histogram."""
    return hist.groupBy(idiv(F.col("block_x"), f).alias("block_x"), idiv(F.col("block_y"), f).alias("block_y")).agg(F.sum("n_active").alias("n_active"))


def local_numbering(points: DataFrame, halo: DataFrame, spec: GridSpec) -> DataFrame:
    """``(part, local_id, x, y, is_halo)``: active points of a part first, its halo behind them.

    ``points(x, y, part)``; ``halo(part, x, y)``. Windows are per part, never global.
    """
    both = points.select("part", "x", "y", F.lit(False).alias("is_halo")).union(halo.select("part", "x", "y", F.lit(True)))
    w = Window.partitionBy("part").orderBy("is_halo", "y", "x")
    return both.select("part", (F.row_number().over(w) - 1).alias("local_id"), "x", "y", "is_halo")


def layout_words(hist: DataFrame, parts: DataFrame, halo_counts: DataFrame, spec: GridSpec, g: int = 2) -> DataFrame:
    """Words of one 2D variable in each part: padded blocks against active points plus halo."""
    padded = (spec.bsx + 2 * g) * (spec.bsy + 2 * g)
    two = parts.groupBy("part").agg((F.count("*") * padded).alias("words_2d"), F.sum("n_active").alias("n_active"))
    return two.join(halo_counts.select("part", "n_halo"), "part", "left").select("part", "words_2d", (F.col("n_active") + F.coalesce("n_halo", F.lit(0))).alias("words_1d"))


def block_key(spec: GridSpec, order="2first") -> Column:
    return curve_key(F.col("block_x"), F.col("block_y"), spec.curve(order))
