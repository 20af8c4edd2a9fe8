"""Curve, block, partition, volume and network queries with SQL twins (mesh 360×240 at scale 0.01)."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.functions import curves, motifs
from curvemesh.operators import grid, halo, measure, partition, torus
from curvemesh.plans import sqlgen as q
from curvemesh.scratch import cut
from curvemesh.sources.tables import table
from curvemesh.spec import CurveSpec, GridSpec

QUERIES: dict = {}
ORACLES: dict = {}
NX, NY = 360, 240
DIMS = (8, 8, 4)


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


# ---- curves

def _cells(spark: SparkSession, side: int) -> DataFrame:
    return spark.range(side * side).select((F.col("id") % side).alias("x"), grid.idiv(F.col("id"), side).alias("y"))


def _curve_query(name: str, spec: CurveSpec) -> None:
    query(name, q.with_(q.curve(spec)) + "select x, y, k as curve_key from curve")(lambda spark, sf: curves.with_curve_key(_cells(spark, spec.side), spec))


def line_cells(spark: SparkSession, sf: str, side: int) -> DataFrame:
    """Cells of a periodic square of ``side`` that the part-supplier mesh of ``lineitem`` occupies."""
    return table(spark, sf, "lineitem").select((F.col("l_partkey") % side).alias("x"), (F.col("l_suppkey") % side).alias("y")).distinct()


LINE_CELLS = "(select distinct l_partkey % {0} as x, l_suppkey % {0} as y from lineitem)"
HILBERT = CurveSpec(32, (2,) * 5)
query("curve_hilbert", q.with_(q.curve(HILBERT)) + f"select x, y, k as curve_key from curve join {LINE_CELLS.format(32)} using (x, y)")(lambda spark, sf: curves.with_curve_key(line_cells(spark, sf, 32), HILBERT))
_curve_query("curve_mpeano", CurveSpec(27, (3,) * 3))
_curve_query("curve_quintic", CurveSpec(25, (5, 5)))
NESTED = [CurveSpec.of(s) for s in (8, 16, 30, 40, 60, 75, 80, 120)]
query("curve_nested", q.with_(*[q.curve(s, f"c{s.side}") for s in NESTED]) + " union all ".join(f"select {s.side} as side, x, y, k as curve_key from c{s.side}" for s in NESTED))(
    lambda spark, sf: _union([curves.with_curve_key(_cells(spark, s.side), s).select(F.lit(s.side).alias("side"), "x", "y", "curve_key") for s in NESTED]))
ORDERS = {"2first": CurveSpec.of(60), "5first": CurveSpec.of(60, "5first"), "mixed": CurveSpec.of(60, (3, 2, 5, 2))}
query("curve_order_ablation", q.with_(*[q.curve(s, f"c{n}") for n, s in ORDERS.items()]) + " union all ".join(
    f"select '{n}' as factor_order, cast(sum(abs(a.k - b.k)) as bigint) as spread from c{n} a join c{n} b on b.x = a.x + 1 and b.y = a.y" for n in ORDERS))(
    lambda spark, sf: _union([_spread(curves.with_curve_key(_cells(spark, 60), s)).select(F.lit(n).alias("factor_order"), "spread") for n, s in ORDERS.items()]))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _spread(keyed: DataFrame) -> DataFrame:
    """Sum of key distances of neighbours in a row: smaller is more local."""
    right = keyed.select((F.col("x") - 1).alias("x"), "y", F.col("curve_key").alias("k2"))
    return keyed.join(right, ["x", "y"]).agg(F.sum(F.abs(F.col("curve_key") - F.col("k2"))).alias("spread"))


@query("curve_roundtrip", q.with_(q.curve(CurveSpec.of(60))) + "select k as pos, x, y from curve")
def curve_roundtrip(spark, sf):
    return spark.range(3600).select(F.col("id").alias("pos"), curves.curve_cell(F.col("id"), CurveSpec.of(60)).alias("c")).select("pos", "c.x", "c.y")


@query("curve_motifs", "select t.*, (select count(*) from lineitem where l_partkey % radix = x and l_suppkey % radix = y) as n_lines from (values " + ", ".join(f"({r},{i},{c[0]},{c[1]},'{a[0]}{a[1]}','{b[0]}{b[1]}')" for r in (2, 3, 5) for i, (c, a, b) in enumerate(motifs.visits(r))) + ") t(radix, rank, x, y, entry, exit)")
def curve_motifs(spark, sf):
    """Cells of the motifs with the lines whose part and supplier fall on them."""
    radix = F.explode(F.array(*[F.lit(r) for r in (2, 3, 5)])).alias("radix")
    met = table(spark, sf, "lineitem").select("l_partkey", "l_suppkey", radix).groupBy("radix", (F.col("l_partkey") % F.col("radix")).alias("x"), (F.col("l_suppkey") % F.col("radix")).alias("y")).agg(F.count("*").alias("n"))
    cells = _union([curves.motif_table(spark, r) for r in (2, 3, 5)])
    return cells.join(met, ["radix", "x", "y"], "left").select("radix", "rank", "x", "y", "entry", "exit", F.coalesce("n", F.lit(0)).alias("n_lines"))


SIDES_SQL = "with recursive p(v, n, m, p) as (select cast(1 as bigint), 0, 0, 0 union select * from (select v * 2, n + 1, m, p from p where v * 2 <= {0} union all select v * 3, n, m + 1, p from p where v * 3 <= {0} union all select v * 5, n, m, p + 1 from p where v * 5 <= {0}))"


@query("side_factors", SIDES_SQL.format(300) + " select v as side, n, m, p from p")
def side_factors(spark, sf):
    return spark.range(1, 301).select(F.col("id").alias("side"), curves.factor_side(F.col("id")).alias("f")).filter("f.rest = 1").select("side", "f.n", "f.m", "f.p")


@query("side_coverage", SIDES_SQL.format(4096) + " select s as factor_set, count(*) as n_sides from (select distinct v, n, m, p from p), (values ('2'), ('2,3'), ('2,3,5')) t(s) where (s = '2' and m = 0 and p = 0) or (s = '2,3' and p = 0) or s = '2,3,5' group by s")
def side_coverage(spark, sf):
    return curves.side_coverage(spark, 4096)


LINE_MESH = "select (max(l_partkey) // 360 + 1) * 360 as nx, (max(l_suppkey) // 240 + 1) * 240 as ny from lineitem"


def line_mesh(spark, sf) -> tuple[int, int]:
    """Size of the part-supplier mesh of ``lineitem``, padded to whole multiples of 360x240."""
    top = table(spark, sf, "lineitem").agg(F.max("l_partkey").alias("x"), F.max("l_suppkey").alias("y")).first()
    return (top.x // 360 + 1) * 360, (top.y // 240 + 1) * 240


@query("block_candidates", SIDES_SQL.format(10_000_000) + f" select nx // v as bsx, ny // v as bsy, v as side, n, m, p from p, ({LINE_MESH}) l where nx % v = 0 and ny % v = 0")
def block_candidates(spark, sf):
    return grid.block_candidates(spark, *line_mesh(spark, sf))


@query("curve_rect", q.with_(q.curve(CurveSpec.of(24))) + "select x, y, k as curve_key, row_number() over (order by k) - 1 as rank from curve where x < 20 and y < 12")
def curve_rect(spark, sf):
    cells = spark.range(240).select((F.col("id") % 20).alias("block_x"), grid.idiv(F.col("id"), 20).alias("block_y"))
    out = partition.curve_rank(cells, CurveSpec.of(24), buckets=16)
    return out.select(F.col("block_x").alias("x"), F.col("block_y").alias("y"), "curve_key", "rank")


@query("order_ablation", q.with_(q.curve(CurveSpec.of(64))) + """
, keyed as (
  select 'curve' as ord, x, y, k from curve union all select 'row', x, y, y * 64 + x from curve union all select 'column', x, y, x * 64 + y from curve
  union all select 'snake', x, y, y * 64 + case when y % 2 = 0 then x else 63 - x end from curve
  union all select 'morton', x, y, cast((select sum(((x >> b) & 1) * (1 << (2 * b)) + ((y >> b) & 1) * (1 << (2 * b + 1))) from range(6) r(b)) as bigint) from curve
)
select a.ord as cell_order, count(*) filter (where a.k // 64 <> b.k // 64) as cut_edges from keyed a join keyed b
on a.ord = b.ord and ((b.x = a.x + 1 and b.y = a.y) or (b.x = a.x and b.y = a.y + 1)) group by 1""")
def order_ablation(spark, sf):
    cells = _cells(spark, 64)
    x, y = F.col("x"), F.col("y")
    kinds = {"curve": curves.curve_key(x, y, CurveSpec.of(64)), "row": curves.rowmajor_key(x, y, 64), "column": curves.colmajor_key(x, y, 64), "snake": curves.snake_key(x, y, 64), "morton": curves.morton_key(x, y, 6)}
    keyed = _union([cells.select(F.lit(n).alias("cell_order"), x.alias("block_x"), y.alias("block_y"), grid.idiv(k, 64).cast("int").alias("part")) for n, k in kinds.items()])
    steps = F.array(F.struct(F.lit(1).alias("dx"), F.lit(0).alias("dy")), F.struct(F.lit(0).alias("dx"), F.lit(1).alias("dy")))
    a = keyed.select("cell_order", F.col("part").alias("pa"), "block_x", "block_y", F.explode(steps).alias("s")).select("cell_order", "pa", (F.col("block_x") + F.col("s.dx")).alias("block_x"), (F.col("block_y") + F.col("s.dy")).alias("block_y"))
    return a.join(keyed, ["cell_order", "block_x", "block_y"]).groupBy("cell_order").agg(F.count_if(F.col("pa") != F.col("part")).alias("cut_edges"))


@query("curve_arrow_equiv", f"select 0 as differences, count(*) as n_cells from {LINE_CELLS.format(120)}")
def curve_arrow_equiv(spark, sf):
    spec = CurveSpec.of(120)
    both = curves.with_curve_key(line_cells(spark, sf, 120), spec).select("curve_key", curves.curve_key_arrow(spec)("x", "y").alias("k2"))
    return both.agg(F.count_if(~F.col("curve_key").eqNullSafe(F.col("k2"))).cast("int").alias("differences"), F.count("*").alias("n_cells"))


@query("curve_audit", f"select c as check_name, cast(0 as bigint) as violations, (select count(*) from {LINE_CELLS.format(240)}) as n_cells from (values ('bijection'), ('unit_step'), ('ends_on_axis'), ('round_trip')) t(c)")
def curve_audit(spark, sf):
    """The properties on the cells that lines occupy."""
    cells = cut(line_cells(spark, sf, 240), "cells")
    return curves.curve_audit(spark, CurveSpec.of(240), cells).crossJoin(F.broadcast(cells.agg(F.count("*").alias("n_cells"))))


@query("curve_ranges", q.with_(q.curve(CurveSpec.of(60))) + ", b as (select k, k - row_number() over (order by k) as g from curve where x >= 7 and x < 23 and y >= 11 and y < 40) select min(k) as lo, max(k) + 1 as hi from b group by g")
def curve_ranges(spark, sf):
    return spark.createDataFrame(curves.curve_ranges(CurveSpec.of(60), 7, 11, 23, 40, 10_000), "lo bigint, hi bigint")


# ---- meshes and blocks

def mask(spark, sf, nx=NX, ny=NY) -> DataFrame:
    """Ocean points of the continents mesh, which has one size at every scale of the tables, as in the SQL twins."""
    return grid.continents(spark, table(spark, sf, "nation"), nx, ny)


def spec_for(sf, bsx, bsy) -> GridSpec:
    return GridSpec(NX, NY, bsx, bsy)


def hist_for(spark, sf, bsx, bsy) -> DataFrame:
    return grid.block_histogram(mask(spark, sf), spec_for(sf, bsx, bsy))


def sfc(spark, sf, bsx, bsy, b=1, p=None, weight=None) -> DataFrame:
    spec = spec_for(sf, bsx, bsy)
    ranked = partition.curve_rank(hist_for(spark, sf, bsx, bsy), spec.curve(), weight)
    return partition.cut_equal(ranked, p) if p else partition.cut_chunk(ranked, b)


def sfc_points(spark, sf, bsx, bsy, b=1, p=None) -> DataFrame:
    return partition.assign(mask(spark, sf), sfc(spark, sf, bsx, bsy, b, p), spec_for(sf, bsx, bsy))


def cart_counts(sf) -> tuple[int, int]:
    """Processors along each axis: blocks of 18x15 points, so that their number compares with the curve's."""
    return NX // 18, NY // 15


def cart_points(spark, sf, px=None, py=None, numbering="x") -> DataFrame:
    if px is None:
        px, py = cart_counts(sf)
    return partition.cartesian(mask(spark, sf), NX, NY, px, py, numbering)


MASK = q.with_(q.mask(NX, NY))
query("mesh_lineitem", "select l_partkey as x, l_suppkey as y, cast(sum(l_quantity) as double) as weight from lineitem group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "lineitem"), F.col("l_partkey"), F.col("l_suppkey"), F.col("l_quantity")))
query("mesh_orders", "select datediff('day', date '1995-01-01', cast(o_orderdate as date)) // 21 as x, cast(floor(o_totalprice / 4000) as bigint) as y, count(*) as weight from orders group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "orders"), grid.idiv(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")), 21), F.floor(F.col("o_totalprice") / 4000)))
query("mesh_shipments", "select datediff('day', date '1995-01-01', cast(l_shipdate as date)) // 10 as x, cast(floor(l_extendedprice / 500) as bigint) as y, count(*) as weight from lineitem group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "lineitem"), grid.idiv(F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")), 10), F.floor(F.col("l_extendedprice") / 500)))
query("mesh_events", "select user_id as x, cast(floor((epoch(ts) - epoch(timestamp '2024-01-01')) / 3600) as bigint) as y, count(*) as weight from events group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "events"), F.col("user_id"), F.floor((F.unix_timestamp("ts") - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 3600)))
query("mesh_embeddings", "select cast(floor((embedding[1] + 0.5) * 40) as bigint) as x, cast(floor((embedding[2] + 0.5) * 40) as bigint) as y, count(*) as weight from (select list_transform(embedding, lambda v: cast(v as double)) as embedding from embeddings) group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "embeddings"), F.floor((F.col("embedding")[0].cast("double") + 0.5) * 40), F.floor((F.col("embedding")[1].cast("double") + 0.5) * 40)))
query("mesh_documents", "select n_chars // 200 as x, doc_id // 20 as y, count(*) as weight from documents group by 1, 2")(
    lambda s, sf: grid.mesh_from(table(s, sf, "documents"), grid.idiv(F.col("n_chars"), 200), grid.idiv(F.col("doc_id"), 20)))
query("mask_continents", MASK + "select x, y from mask")(lambda s, sf: mask(s, sf))
query("block_points", MASK + "select x, y, x // 18 as block_x, y // 12 as block_y, x % 18 as lx, y % 12 as ly from mask")(lambda s, sf: grid.with_block(mask(s, sf), spec_for(sf, 18, 12)))
HIST = q.with_(q.mask(NX, NY), q.blocks(18, 12))
query("block_histogram", HIST + "select *, n_active / 216.0::double as frac_active from blocks")(lambda s, sf: hist_for(s, sf, 18, 12))
query("live_blocks", HIST + "select block_x, block_y from blocks where n_active > 0")(lambda s, sf: grid.live_blocks(hist_for(s, sf, 18, 12)).select("block_x", "block_y"))
query("all_blocks", HIST + "select g.block_x, g.block_y, coalesce(n_active, 0) as n_active from (select i % 20 as block_x, i // 20 as block_y from range(400) t(i)) g left join blocks b on g.block_x = b.block_x and g.block_y = b.block_y")(
    lambda s, sf: grid.all_blocks(hist_for(s, sf, 18, 12), spec_for(sf, 18, 12)))
FINE = [(36, 24), (24, 16), (18, 12), (15, 10), (12, 8), (9, 6), (6, 4), (3, 2)]
COARSE = [(40, 48), (20, 24), (10, 12)]


def _table1_sql(nx, ny, sizes) -> str:
    rows = []
    for a, b in sizes:
        side = nx // a
        n, m, p = (CurveSpec.of(side).factors.count(f) for f in (2, 3, 5))
        rows.append(f"select {a} as bsx, {b} as bsy, {side} as side, count(*) as nblocks, 100.0::double * ({side * side} - count(*)) / {side * side} as pct_land, {n} as n, {m} as m, {p} as p from (select distinct x // {a}, y // {b} from mask)")
    return q.with_(q.mask(nx, ny)) + " union all ".join(rows)


query("table1_fine", _table1_sql(NX, NY, FINE))(lambda s, sf: grid.block_table(mask(s, sf, 360, 240), 360, 240, FINE))
FULL = [(144, 96), (120, 80), (90, 60), (72, 48), (60, 40), (48, 32), (45, 30), (36, 24), (30, 20), (24, 16), (18, 12), (15, 10), (12, 8)]


@query("table1_full", _table1_sql(3600, 2400, FULL))
def table1_full(spark, sf):
    """All block sizes of the full mesh. Every size is a multiple of 3x2, so the points are reduced to such cells before they meet the sizes."""
    cells = mask(spark, sf, 3600, 2400).select((grid.idiv(F.col("x"), 3) * 3).alias("x"), (grid.idiv(F.col("y"), 2) * 2).alias("y")).distinct()
    return grid.block_table(cells, 3600, 2400, FULL)


query("table1_coarse", _table1_sql(320, 384, COARSE))(lambda s, sf: grid.block_table(mask(s, sf, 320, 384), 320, 384, COARSE))
query("table1_embeddings", "with m as (select distinct cast(floor((e[1] + 0.5) * 40) as bigint) as x, cast(floor((e[2] + 0.5) * 40) as bigint) as y from (select list_transform(embedding, lambda v: cast(v as double)) as e from embeddings))"
      + " union all ".join(f" select {a} as bsx, {a} as bsy, {40 // a} as side, count(*) as nblocks, 100.0::double * ({(40 // a) ** 2} - count(*)) / {(40 // a) ** 2} as pct_land, {n} as n, {m} as m, {p} as p from (select distinct x // {a}, y // {a} from m)" for a, n, m, p in ((1, 3, 0, 1), (2, 2, 0, 1), (4, 1, 0, 1))))(
    lambda s, sf: grid.block_table(QUERIES["mesh_embeddings"](s, sf), 40, 40, [(1, 1), (2, 2), (4, 4)]))
query("halo_overhead", "select a as bsx, b as bsy, cast((a + 4) * (b + 4) as double) / (a * b) as overhead from (values " + ", ".join(f"({a},{b})" for a, b in FINE) + ") t(a, b)")(lambda s, sf: grid.halo_overhead(s, FINE, 2))
query("land_share", HIST + "select cast(count(*) * 216 - sum(n_active) as double) / (count(*) * 216) as land_share from blocks")(lambda s, sf: grid.land_share(hist_for(s, sf, 18, 12), spec_for(sf, 18, 12)))
query("coarsen_blocks", q.with_(q.mask(NX, NY), q.blocks(24, 16)) + "select * from blocks")(lambda s, sf: grid.coarsen(hist_for(s, sf, 12, 8), 2))

SFC1 = [q.sfc(NX, NY, 18, 12, b=1), q.points_sfc(18, 12)]
CART = [q.mask(NX, NY), q.points_cart(NX, NY, 20, 16)]


def _edges(points: DataFrame, bsx: int, bsy: int, g: int = 1) -> DataFrame:
    return halo.cross_edges(points, bsx, bsy, g)


@query("numbering_1d", q.with_(*SFC1, q.cross()) + "select part, row_number() over (partition by part order by is_halo, y, x) - 1 as local_id, x, y, is_halo from (select part, x, y, false as is_halo from pts union all select part, x, y, true from cross_e)")
def numbering_1d(spark, sf):
    pts = sfc_points(spark, sf, 18, 12)
    return grid.local_numbering(pts, _edges(pts, 18, 12), spec_for(sf, 18, 12))


@query("layout_words", q.with_(*SFC1, q.cross(), q.volume()) + "select part, cast(22 * 16 as bigint) as words_2d, n_active + n_halo as words_1d from vol")
def layout_words(spark, sf):
    spec, pts = spec_for(sf, 18, 12), sfc_points(spark, sf, 18, 12)
    return grid.layout_words(hist_for(spark, sf, 18, 12), sfc(spark, sf, 18, 12), halo.spcv_1d(pts, _edges(pts, 18, 12)), spec)


# ---- partitions

RANKED = q.with_(q.mask(NX, NY), q.curve(CurveSpec.of(20)), q.blocks(18, 12), q.ranked())
BLOCK_COLUMNS = ("block_x", "block_y", "n_active", "rank", "part")
query("sfc_rank", RANKED + "select block_x, block_y, curve_key, rank from ranked")(lambda s, sf: sfc(s, sf, 18, 12).select("block_x", "block_y", "curve_key", "rank"))
query("sfc_parts", q.with_(q.sfc(NX, NY, 18, 12, p=50)) + "select block_x, block_y, n_active, rank, part from parts")(lambda s, sf: sfc(s, sf, 18, 12, p=50).select(*BLOCK_COLUMNS))
query("sfc_chunks", q.with_(q.sfc(NX, NY, 12, 8, b=2)) + "select block_x, block_y, n_active, rank, part from parts")(lambda s, sf: sfc(s, sf, 12, 8, b=2).select(*BLOCK_COLUMNS))
WEIGHTED = RANKED + """, parts as (select *, cast(least((2 * (sum(n_active) over (order by rank) - n_active) + n_active) * 50 // (2 * sum(n_active) over ()), 49) as int) as part from ranked)
select block_x, block_y, n_active, rank, part from parts"""


def weighted(spark, sf, parts=50):
    return partition.cut_weighted(partition.curve_rank(hist_for(spark, sf, 18, 12), spec_for(sf, 18, 12).curve(), "n_active"), parts)


query("sfc_weighted", WEIGHTED)(lambda s, sf: weighted(s, sf).select(*BLOCK_COLUMNS))
query("sfc_gap_aware", RANKED + """, gap as (select a.rank from ranked a join ranked b on a.rank = b.rank + 1 where abs(a.block_x - b.block_x) + abs(a.block_y - b.block_y) > 1
), want as (select i as border, (i * (select count(*) from ranked) + 49) // 50 as aim from range(1, 50) t(i)
), start as (select coalesce((select g.rank from gap g where abs(g.rank - aim) <= 2 order by abs(g.rank - aim), g.rank limit 1), aim) as s from want)
select block_x, block_y, n_active, rank, cast((select count(*) from start where s <= rank) as int) as part from ranked""")(
    lambda s, sf: partition.cut_gap_aware(partition.curve_rank(hist_for(s, sf, 18, 12), spec_for(sf, 18, 12).curve()), 50, 2).select(*BLOCK_COLUMNS))


@query("cut_quality")
def cut_quality(spark, sf):
    """Largest weight of the equal, the weighted and the best possible cut."""
    ranked = partition.curve_rank(hist_for(spark, sf, 18, 12), spec_for(sf, 18, 12).curve(), "n_active")
    rows = [(n, f(ranked).groupBy("part").agg(F.sum("n_active").alias("w")).agg(F.max("w")).first()[0]) for n, f in (("equal", lambda r: partition.cut_equal(r, 50)), ("weighted", lambda r: partition.cut_weighted(r, 50)))]
    rows.append(("minmax", partition.minmax_bottleneck(ranked, 50)))
    return spark.createDataFrame(rows, "cut string, max_active bigint")


query("cart_parts", q.with_(*CART) + "select part, count(*) as n_active from pts group by part")(lambda s, sf: cart_points(s, sf).groupBy("part").agg(F.count("*").alias("n_active")))
query("cart_counts", f"""with l as ({LINE_MESH}), f as (select nx, ny, p, px, p // px as py from l, range(200, 401) t(p), range(1, 401) u(px) where px <= p and p % px = 0 and nx % px = 0 and ny % greatest(p // px, 1) = 0)
select p, px, py, nx // px as bsx, ny // py as bsy from f qualify row_number() over (partition by p order by abs(nx // px - ny // py), px) = 1""")(lambda s, sf: partition.cartesian_counts(s, *line_mesh(s, sf), 200, 400))
ADVISE = [(36, 24), (24, 16), (18, 12), (12, 8)]


@query("advise_target", q.with_(q.mask(NX, NY)) + """, n(bsx, bsy, blocks) as (""" + " union all ".join(f"select {a}, {b}, count(*) from (select distinct x // {a}, y // {b} from mask)" for a, b in ADVISE) + """
), c as (select bsx, bsy, b, (blocks + b - 1) // b as nprocs from n, range(1, 9) t(b))
select *, row_number() over (order by b, abs(nprocs - 240), bsx) as choice_rank from c where abs(nprocs - 240) <= 60""")
def advise_target(spark, sf):
    """Block sizes and blocks a part near 240 parts, fewest blocks a part first."""
    sizes = grid.block_table(mask(spark, sf), NX, NY, ADVISE).select("bsx", "bsy", "nblocks")
    tried = sizes.select("bsx", "bsy", F.explode(F.sequence(F.lit(1).cast("bigint"), F.lit(8).cast("bigint"))).alias("b"), "nblocks").withColumn("nprocs", grid.idiv(F.col("nblocks") + F.col("b") - 1, F.col("b"))).filter("abs(nprocs - 240) <= 60")
    from pyspark.sql import Window

    return tried.select("bsx", "bsy", "b", "nprocs", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("b", F.abs(F.col("nprocs") - 240), "bsx")).cast("bigint").alias("choice_rank"))


PIECES = q.with_(q.sfc(NX, NY, 18, 12, b=4)).replace("with ", "with recursive ", 1) + """, reach(part, start, rank) as (
  select part, rank, rank from parts union
  select r.part, r.start, b.rank from reach r join parts a on a.rank = r.rank join parts b on b.part = a.part and abs(a.block_x - b.block_x) + abs(a.block_y - b.block_y) = 1)
, piece as (select part, rank, min(start) as piece from reach group by part, rank)
"""
query("part_pieces", PIECES + "select part, piece, count(*) as n_blocks from piece group by 1, 2")(lambda s, sf: partition.part_pieces(sfc(s, sf, 18, 12, b=4)))
query("curve_jumps", RANKED + "select a.rank, coalesce(abs(a.block_x - b.block_x) + abs(a.block_y - b.block_y) > 1, false) as is_jump from ranked a left join ranked b on a.rank = b.rank + 1")(lambda s, sf: partition.jumps(sfc(s, sf, 18, 12)))


@query("pieces_vs_volume", PIECES + ", " + q.points_sfc(18, 12) + ", " + q.cross() + ", " + q.volume() + ", np as (select part, count(distinct piece) as pieces from piece group by part) select pieces, count(*) as n_parts, avg(spcv) as avg_spcv, max(spcv) as max_spcv from np join vol using (part) group by pieces")
def pieces_vs_volume(spark, sf):
    parts = sfc(spark, sf, 18, 12, b=4)
    pts = sfc_points(spark, sf, 18, 12, b=4)
    pieces = partition.part_pieces(parts).groupBy("part").agg(F.count("*").alias("pieces"))
    vol = halo.spcv_1d(pts, _edges(pts, 18, 12))
    return pieces.join(vol, "part").groupBy("pieces").agg(F.count("*").alias("n_parts"), F.avg("spcv").alias("avg_spcv"), F.max("spcv").alias("max_spcv"))


@query("point_parts", q.with_(q.sfc(NX, NY, 18, 12, p=50), q.points_sfc(18, 12)) + "select x, y, part from pts")
def point_parts(spark, sf):
    return partition.assign_by_cuts(mask(spark, sf), partition.cuts(sfc(spark, sf, 18, 12, p=50)), spec_for(sf, 18, 12)).select("x", "y", "part")


query("partition_audit", "select * from (values ('placed_twice', cast(0 as bigint)), ('empty_parts', 0), ('size_difference', 1)) t(check_name, value)")(lambda s, sf: partition.partition_audit(sfc(s, sf, 18, 12, p=50)))
query("cut_edges", q.with_(q.sfc(NX, NY, 18, 12, p=50)) + "select a.part, count(*) as cut_edges from parts a join parts b on abs(a.block_x - b.block_x) + abs(a.block_y - b.block_y) = 1 and a.part <> b.part group by a.part")(lambda s, sf: partition.cut_edges(sfc(s, sf, 18, 12, p=50)))

# ---- volume and exchange

VOL = q.with_(*SFC1, q.cross(), q.volume())


@query("cross_edges", q.with_(*SFC1, q.cross()) + "select part, halo_part, x, y from cross_e")
def cross_edges(spark, sf):
    return _edges(sfc_points(spark, sf, 18, 12), 18, 12)


@query("spcv_1d", VOL + "select * from vol")
def spcv_1d(spark, sf):
    pts = sfc_points(spark, sf, 18, 12)
    return halo.spcv_1d(pts, _edges(pts, 18, 12))


@query("spcv_send_recv", VOL + "select count(*) as receive_points, count(*) as send_points from cross_e")
def spcv_send_recv(spark, sf):
    pts = sfc_points(spark, sf, 18, 12)
    e = _edges(pts, 18, 12)
    a, b = (halo.spcv_1d(pts, e, side).agg(F.sum("n_halo").alias(n)) for side, n in (("receive", "receive_points"), ("send", "send_points")))
    return a.crossJoin(F.broadcast(b))


query("spcv_2d", q.with_(q.sfc(NX, NY, 12, 8, b=2)) + "select part, cast(count(*) * (16 * 12 - 12 * 8) * 8 as bigint) as spcv from parts group by part")(lambda s, sf: halo.spcv_2d(sfc(s, sf, 12, 8, b=2), 12, 8))
CASES = [(24, 16, 2, 1088), (18, 12, 3, 1128), (36, 24, 1, 992), (12, 8, 2, 576)]
BOUNDS = "with c(w, l, b, observed) as (values " + ", ".join(map(str, CASES)) + "), m as (select w, l, b, observed, min(((w * i + 2) * (l * (b // i) + 2) - w * l * b) * 8) as min_bytes from c, range(1, 10) t(i) where i <= b and b % i = 0 group by all) select {} from m"
query("spcv_bounds", BOUNDS.format("w, l, b, observed, cast(min_bytes as bigint) as min_bytes, cast(b * ((w + 2) * (l + 2) - w * l) * 8 as bigint) as max_bytes, (observed - min_bytes) / observed::double as headroom"))(lambda s, sf: halo.spcv_bounds(s, CASES))
query("spcv_headroom", BOUNDS.format("w, l, b, round((observed - min_bytes) / observed::double, 6) as headroom"))(lambda s, sf: halo.spcv_bounds(s, CASES).select("w", "l", "b", F.round("headroom", 6).alias("headroom")))
query("exchange_plan", q.with_(*SFC1, q.cross()) + "select halo_part as src, part as dst, count(*) as n_points, string_agg(y || ':' || x, ' ' order by y, x) as points from cross_e group by 1, 2")(
    lambda s, sf: halo.exchange_plan(cross_edges(s, sf)).select("src", "dst", F.size("points").cast("bigint").alias("n_points"), F.array_join(F.transform("points", lambda p: F.concat_ws(":", p["y"].cast("string"), p["x"].cast("string"))), " ").alias("points")))
query("exchange_2d", q.with_(*SFC1, q.cross()) + "select part, x, y, (x * 7 + y * 3) % 1000 as value from cross_e")(
    lambda s, sf: halo.exchange_2d(mask(s, sf).withColumn("value", (F.col("x") * 7 + F.col("y") * 3) % 1000), cross_edges(s, sf)).select("part", "x", "y", "value"))


def _columns(spark, sf) -> DataFrame:
    return mask(spark, sf).withColumn("levels", F.transform(F.sequence(F.lit(0).cast("bigint"), F.lit(39).cast("bigint")), lambda k: (F.col("x") * 7 + F.col("y") * 3 + k * 11) % 1000))


E3_SQL = q.with_(*SFC1, q.cross()) + "select part, x, y, cast((select sum((x * 7 + y * 3 + k * 11) % 1000 * (k + 1)) from range(40) r(k)) as bigint) as checksum from cross_e"


def _e3(aggregate):
    def run(spark, sf):
        got = halo.exchange_3d(_columns(spark, sf), cross_edges(spark, sf), aggregate)
        total = F.aggregate(F.arrays_zip("levels", F.sequence(F.lit(1), F.lit(40)).alias("k")), F.lit(0).cast("bigint"), lambda acc, z: acc + z["levels"] * z["k"])
        return got.select("part", "x", "y", total.alias("checksum"))

    return run


query("exchange_3d_levels", E3_SQL)(_e3(False))
query("exchange_3d_aggregated", E3_SQL)(_e3(True))
query("message_aggregation", q.with_(*SFC1, q.cross()) + ", m as (select part, halo_part, count(*) * 8 as bytes from cross_e group by 1, 2) select a as aggregated, count(*) * case when a then 1 else 40 end as n_messages, cast(sum(bytes) * 40 as bigint) as bytes from m, (values (true), (false)) t(a) group by a")(
    lambda s, sf: halo.message_count(halo.messages(cross_edges(s, sf)), 40))
query("halo_width", q.with_(*SFC1, q.cross(name="e1"), q.cross(name="e2", g=2)) + "select 1 as g, count(*) * 8 as bytes from e1 union all select 2, count(*) * 8 from e2")(
    lambda s, sf: _union([_edges(sfc_points(s, sf, 18, 12), 18, 12, g).agg((F.count("*") * 8).alias("bytes")).select(F.lit(g).alias("g"), "bytes") for g in (1, 2)]))

# ---- network

MSG = q.with_(*SFC1, q.cross()) + ", msg as (select halo_part as src, part as dst, count(*) as n_points, count(*) * 8 as bytes from cross_e group by 1, 2)"
ROUTE = """, ends as (select *, cast(ceil(bytes / 224.0) as bigint) + case when bytes > 1000 then 2 else 0 end as packets,
  src // 2 % 8 as ax, src // 16 % 8 as ay, src // 128 as az, dst // 2 % 8 as bx, dst // 16 % 8 as by_, dst // 128 as bz from msg
), route as (select *, case when 2 * ((bx - ax + 8) % 8) <= 8 then (bx - ax + 8) % 8 else (bx - ax + 8) % 8 - 8 end as dx,
  case when 2 * ((by_ - ay + 8) % 8) <= 8 then (by_ - ay + 8) % 8 else (by_ - ay + 8) % 8 - 8 end as dy,
  case when 2 * ((bz - az + 4) % 4) <= 4 then (bz - az + 4) % 4 else (bz - az + 4) % 4 - 4 end as dz from ends)"""
LOAD = ROUTE + """, hop as (
  select (ax + case when dx > 0 then i else -i end + 8) % 8 + ay * 8 + az * 64 as node, case when dx > 0 then 'X+' else 'X-' end as direction, packets from route, range(8) t(i) where i < abs(dx)
  union all select bx + (ay + case when dy > 0 then i else -i end + 8) % 8 * 8 + az * 64, case when dy > 0 then 'Y+' else 'Y-' end, packets from route, range(8) t(i) where i < abs(dy)
  union all select bx + by_ * 8 + (az + case when dz > 0 then i else -i end + 4) % 4 * 64, case when dz > 0 then 'Z+' else 'Z-' end, packets from route, range(8) t(i) where i < abs(dz)
), load as (select node, direction, cast(sum(packets) as bigint) as packets from hop group by 1, 2)"""
NODES = DIMS[0] * DIMS[1] * DIMS[2]


def messages_for(spark, sf, kind="sfc"):
    if kind == "sfc":
        return halo.messages(cross_edges(spark, sf))
    return halo.messages(_edges(cart_points(spark, sf, numbering=kind), 18, 15))


def routes_for(spark, sf, kind="sfc", mapping="linear"):
    placed = torus.place(torus.parts_range(spark, NODES * 2), DIMS, 2, mapping)
    return torus.routed(messages_for(spark, sf, kind), placed, DIMS)


query("torus_place", "select cast(i as int) as part, i // 2 as node, i // 2 % 8 as tx, i // 16 % 8 as ty, i // 128 as tz from range(512) t(i)")(lambda s, sf: torus.place(torus.parts_range(s, 512), DIMS))


@query("torus_mapping")
def torus_mapping(spark, sf):
    return _union([torus.network_summary(routes_for(spark, sf, mapping=m), DIMS).select(F.lit(m).alias("mapping"), "*") for m in ("linear", "yfirst", "curve", "shuffled")])


query("packet_estimate", MSG + ROUTE + "select src, dst, bytes, packets from route")(lambda s, sf: messages_for(s, sf).select("src", "dst", "bytes", torus.packets(F.col("bytes")).alias("packets")))
query("injected_avg", MSG + ROUTE + f"select sum(packets) / {NODES}::double as i_avg from route where dx <> 0 or dy <> 0 or dz <> 0")(lambda s, sf: torus.network_summary(routes_for(s, sf), DIMS).select("i_avg"))
query("link_load", MSG + LOAD + "select * from load")(lambda s, sf: torus.link_load(routes_for(s, sf), DIMS))
query("link_load_adaptive", MSG + ROUTE + "select cast(sum(packets * (abs(dx) + abs(dy) + abs(dz)) * 6) as bigint) as all_sixths from route")(
    lambda s, sf: torus.link_load(routes_for(s, sf), DIMS, "adaptive", 64).agg(F.sum("packets").alias("all_sixths")))
query("packet_total", MSG + LOAD + f"select sum(packets) / {NODES}::double as sigma from load")(lambda s, sf: torus.link_load(routes_for(s, sf), DIMS).agg((F.sum("packets") / math.prod(DIMS)).alias("sigma")))
query("link_max", MSG + LOAD + "select direction, max(packets) as max_packets, cast(sum(packets) as bigint) as all_packets from load group by 1")(lambda s, sf: torus.link_max(torus.link_load(routes_for(s, sf), DIMS)))
SUMMARY = f"select count(*) as n_messages, sum(packets) / {NODES}::double as i_avg, sum(packets * (abs(dx) + abs(dy) + abs(dz))) / {NODES}::double as sigma, sum(packets * (abs(dx) + abs(dy) + abs(dz))) / sum(packets)::double as mean_hops, max(abs(dx) + abs(dy) + abs(dz)) as max_hops from route where dx <> 0 or dy <> 0 or dz <> 0"
query("mean_hops", MSG + ROUTE + SUMMARY)(lambda s, sf: torus.network_summary(routes_for(s, sf), DIMS))
query("hop_max", MSG + ROUTE + "select src, dst, abs(dx) + abs(dy) + abs(dz) as hops from route")(lambda s, sf: routes_for(s, sf).select("src", "dst", "hops"))
query("torus_diameter", "select a as nx, b as ny, c as nz, a // 2 + b // 2 + c // 2 as diameter from (values (8, 8, 4), (32, 32, 16), (16, 16, 8)) t(a, b, c)")(
    lambda s, sf: s.createDataFrame([(*d, torus.diameter(d)) for d in ((8, 8, 4), (32, 32, 16), (16, 16, 8))], "nx int, ny int, nz int, diameter int"))
query("hotspots", MSG + LOAD + "select * from load where packets * 100 >= (select max(packets) from load) * 90")(lambda s, sf: torus.hotspots(torus.link_load(routes_for(s, sf), DIMS)))
query("fig5_hotspots", MSG + LOAD + "select direction, count(*) as n_hot from load where packets * 100 >= (select max(packets) from load) * 90 group by 1")(
    lambda s, sf: torus.hotspots(torus.link_load(routes_for(s, sf), DIMS), 90).groupBy("direction").agg(F.count("*").alias("n_hot")))
query("hotspot_regions")(lambda s, sf: torus.hotspot_regions(torus.link_load(routes_for(s, sf), DIMS), DIMS, 90))
query("message_histogram", MSG + "select bytes // 64 * 64 as bucket, count(*) as n_messages, cast(sum(bytes) as bigint) as bytes from msg group by 1")(lambda s, sf: torus.message_histogram(messages_for(s, sf)))
query("reduction_model", "select cast(n as int) as nprocs, cast(ceil(log2(n)) as bigint) as tree_steps, round(1.5 * pow(n, 1.0 / 3.0), 6) as torus_hops from (values (512), (7545), (9658), (28972), (32000)) t(n)")(
    lambda s, sf: measure.reduction_model(s, [512, 7545, 9658, 28972, 32000]))
CARTX = q.with_(*CART, q.cross()) + ", msg as (select halo_part as src, part as dst, count(*) * 8 as bytes from cross_e group by 1, 2)"
CARTY = q.with_(q.mask(NX, NY), q.points_cart(NX, NY, 20, 16, numbering="y"), q.cross()) + ", msg as (select halo_part as src, part as dst, count(*) * 8 as bytes from cross_e group by 1, 2)"
query("table4", " union all ".join(f"select '{n}' as config, * from ({sql + ROUTE + SUMMARY})" for n, sql in (("CART x-first", CARTX), ("CART y-first", CARTY), ("SFC", MSG))))(
    lambda s, sf: _union([torus.network_summary(routes_for(s, sf, k), DIMS).select(F.lit(n).alias("config"), "*") for n, k in (("CART x-first", "x"), ("CART y-first", "y"), ("SFC", "sfc"))]))

# ---- statistics of runs

STATS = "select '{c}' as config, {n} as nprocs, sum(n_active) / {n}::double as avg_active, max(n_active) as max_active, (max(n_active) - sum(n_active) / {n}::double) / (sum(n_active) / {n}::double) as lb_active, sum(spcv) / {n}::double as avg_spcv, max(spcv) as max_spcv, (max(spcv) - sum(spcv) / {n}::double) / (sum(spcv) / {n}::double) as lb_spcv from vol"


def run_stats(per_part: DataFrame, config: str, n: int | None = None) -> DataFrame:
    """One row of a run's statistics; empty parts of a cartesian run count in the averages."""
    sums = per_part.agg(F.count("*").alias("c"), *[f(c).alias(f"{a}_{c}") for c in ("n_active", "spcv") for a, f in (("s", F.sum), ("m", F.max))])
    size = F.lit(n) if n else F.col("c")
    cols = []
    for c, name in (("n_active", "active"), ("spcv", "spcv")):
        avg = F.col(f"s_{c}") / size
        cols += [avg.alias(f"avg_{name}"), F.col(f"m_{c}").alias(f"max_{name}"), F.try_divide(F.col(f"m_{c}") - avg, avg).alias(f"lb_{name}")]
    return sums.select(F.lit(config).alias("config"), size.cast("bigint").alias("nprocs"), *cols)


def _config(spark, sf, bsx, bsy, b, name):
    pts = sfc_points(spark, sf, bsx, bsy, b)
    return run_stats(halo.spcv_1d(pts, _edges(pts, bsx, bsy)), name)


def _cart_stats(spark, sf):
    """Both runs on one cartesian partition: land-free, and padded, where every block sends its whole ring of two."""
    px, py = cart_counts(sf)
    pts = cut(cart_points(spark, sf), "cart")
    per_part = cut(halo.spcv_1d(pts, _edges(pts, 18, 15)), "cart-volume")
    one = run_stats(per_part, "CART+1D", px * py)
    ring = F.lit(grid.ring(18, 15, 2) * 8)
    padded = run_stats(per_part, "CART+2D", px * py).select("config", "nprocs", "avg_active", "max_active", "lb_active", ring.cast("double").alias("avg_spcv"), ring.cast("bigint").alias("max_spcv"), F.lit(0.0).alias("lb_spcv"))
    return _union([padded, one])


def _stats_sql(*ctes, config, n=None):
    return q.with_(*ctes, q.cross(), q.volume()) + STATS.format(c=config, n=n or "(select count(*) from vol)")


def _sfc_sql(bsx, bsy, b, name):
    return _stats_sql(q.sfc(NX, NY, bsx, bsy, b=b), q.points_sfc(bsx, bsy), config=name)


T3 = [(12, 8, 2, "SFC+1D 12x8x2"), (18, 12, 1, "SFC+1D 18x12x1")]
T5 = [(36, 24, 1, "36x24x1"), (24, 16, 2, "24x16x2"), (18, 12, 3, "18x12x3")]
CART2D_SQL = _stats_sql(*CART, config="CART+2D", n=320).replace("from vol", "from (select n_active, 8 * (22 * 19 - 18 * 15) as spcv from vol)").replace("sum(spcv) / 320::double as avg_spcv", "max(spcv)::double as avg_spcv").replace("(max(spcv) - sum(spcv) / 320::double) / (sum(spcv) / 320::double) as lb_spcv", "0::double as lb_spcv")
query("table3", " union all ".join(f"select * from ({x})" for x in [CART2D_SQL, _stats_sql(*CART, config="CART+1D", n=320), *[_sfc_sql(*t) for t in T3]]))(lambda s, sf: _union([_cart_stats(s, sf), *[_config(s, sf, *t) for t in T3]]))
query("table5", " union all ".join(f"select * from ({_sfc_sql(*t)})" for t in T5))(lambda s, sf: _union([_config(s, sf, *t) for t in T5]))
query("nactive_stats", f"select config, nprocs, avg_active, max_active from ({_sfc_sql(*T3[1])})")(lambda s, sf: _config(s, sf, *T3[1]).select("config", "nprocs", "avg_active", "max_active"))
query("spcv_stats", f"select config, nprocs, avg_spcv, max_spcv from ({_sfc_sql(*T3[1])})")(lambda s, sf: _config(s, sf, *T3[1]).select("config", "nprocs", "avg_spcv", "max_spcv"))
query("load_balance", q.with_(*CART) + "select (max(n) - avg(n)) / avg(n) as lb from (select count(*) as n from pts group by part)")(lambda s, sf: cart_points(s, sf).groupBy("part").agg(F.count("*").alias("n")).agg(measure.lb(F.col("n")).alias("lb")))
C320 = q.with_(q.mask(320, 384))


@query("fig1_blocks", C320 + "select x // 20 as block_x, y // 24 as block_y, count(*) as n_active, count(*) / 480.0::double as frac_active from mask group by 1, 2 order by abs(count(*) - 288), 1, 2 limit 1")
def fig1_blocks(spark, sf):
    """The block whose ocean share is nearest to 60 %."""
    h = grid.block_histogram(mask(spark, sf, 320, 384), GridSpec(320, 384, 20, 24))
    return h.orderBy(F.abs(F.col("n_active") - 288), "block_x", "block_y").limit(1)


F3 = [q.mask(320, 384), q.curve(CurveSpec.of(16)), q.blocks(20, 24), q.ranked(), q.parts_equal(8)]


@query("fig3_parts", q.with_(*F3) + "select 'SFC' as config, part, cast(sum(n_active) as bigint) as n_active from parts group by part union all select 'CART', cast((y // 96) * 2 + x // 160 as int), count(*) from mask group by 2")
def fig3_parts(spark, sf):
    """Eight parts of the coarse mesh, along a level-4 Hilbert curve and cartesian."""
    spec = GridSpec(320, 384, 20, 24)
    m = mask(spark, sf, 320, 384)
    a = partition.cut_equal(partition.curve_rank(grid.block_histogram(m, spec), spec.curve()), 8).groupBy("part").agg(F.sum("n_active").alias("n_active"))
    b = partition.cartesian(m, 320, 384, *partition.near_square(320, 384, 8)).groupBy("part").agg(F.count("*").alias("n_active"))
    return a.select(F.lit("SFC").alias("config"), "part", "n_active").union(b.select(F.lit("CART"), "part", "n_active"))


def _model(spark, sf, machine):
    rows = []
    for bsx, bsy in ((36, 24), (24, 16), (18, 12), (12, 8)):
        rows.append(_config(spark, sf, bsx, bsy, 1, "SFC+1D").withColumn("spcv", F.col("max_spcv")))
    for px, py in ((5, 4), (10, 8), (20, 16), (30, 20)):
        nx, ny = NX, NY
        pts = cart_points(spark, sf, px, py)
        st = run_stats(halo.spcv_1d(pts, _edges(pts, nx // px, ny // py)), "CART", px * py)
        rows.append(st.withColumn("config", F.lit("CART+1D")).withColumn("spcv", F.col("max_spcv")))
        rows.append(st.withColumn("config", F.lit("CART+2D")).withColumn("spcv", F.lit(halo.ring(nx // px, ny // py, 2) * 8).cast("bigint")))
    al = _union(rows)
    t = measure.model_seconds(F.col("max_active"), F.col("spcv"), F.lit(0), 100, F.col("nprocs"), machine)
    return measure.scaling_curve(al.select("config", "nprocs", measure.sim_rate(t).alias("rate")))


query("fig4_model")(lambda s, sf: _model(s, sf, "A"))
query("fig6_model")(lambda s, sf: _model(s, sf, "B").filter("config <> 'CART+1D'"))
RUNS = "with " + measure.runs_sql()
query("sim_rate", RUNS + " select machine, config, nprocs, 86400.0::double / (365.0::double * total_s) as rate from runs")(lambda s, sf: measure.published_runs(s).select("machine", "config", "nprocs", measure.sim_rate(F.col("total_s")).alias("rate")))
query("peak_share", RUNS + " select machine, config, nprocs, gflops, 100.0::double * gflops / (nprocs * case machine when 'A' then 2.8::double else 4.0::double end) as pct_peak from runs")(lambda s, sf: measure.peak_share(measure.published_runs(s)))
CHARGES = """with runs as (select l_returnflag as flag, count(*) as n_lines, sum(l_extendedprice * (1 - l_discount)) as net, sum(l_extendedprice * l_discount) as discount, sum(l_extendedprice * (1 - l_discount) * l_tax) as tax from lineitem group by 1)"""


def charges(spark, sf) -> DataFrame:
    """Components of what lines were charged, by return flag."""
    price, off = F.col("l_extendedprice"), F.col("l_discount")
    return table(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("n_lines"), F.sum(price * (1 - off)).alias("net"), F.sum(price * off).alias("discount"), F.sum(price * (1 - off) * F.col("l_tax")).alias("tax"))


query("component_share", CHARGES + " select flag, c as component, v as amount, v / (net + discount + tax) as share from (select *, unnest(['net', 'discount', 'tax']) as c, unnest([net, discount, tax]) as v from runs)")(
    lambda s, sf: charges(s, sf).select("flag", "net", "discount", "tax", F.explode(F.array(*[F.struct(F.lit(n).alias("component"), F.col(n).alias("amount")) for n in ("net", "discount", "tax")])).alias("c")).select("flag", "c.component", "c.amount", (F.col("c.amount") / (F.col("net") + F.col("discount") + F.col("tax"))).alias("share")))
query("scaling_curve", RUNS + ", r as (select machine || ' ' || config as config, nprocs, rate from runs) select config, nprocs, rate, rate / first_value(rate) over w as speedup, rate / first_value(rate) over w * first_value(nprocs) over w / nprocs as efficiency from r window w as (partition by config order by nprocs)")(
    lambda s, sf: measure.scaling_curve(measure.published_runs(s).select(F.concat_ws(" ", "machine", "config").alias("config"), "nprocs", "rate")))
CLAIMS = {"net gain": "b.net / b.n_lines / (a.net / a.n_lines)", "tax share": "b.tax / b.net / (a.tax / a.net)", "discount share": "b.discount / b.net / (a.discount / a.net)"}
query("claims", CHARGES + " union all ".join(f" select '{n}' as claim, b.flag as flag, {e} as ratio from runs a, runs b where a.flag = 'A' and b.flag <> 'A'" for n, e in CLAIMS.items()))(lambda s, sf: _claims(charges(s, sf)))


def _claims(runs):
    """Ratios of every flag's charges to those of flag A."""
    pairs = F.array(*[F.struct(F.lit(n).alias("claim"), F.expr(e).alias("ratio")) for n, e in CLAIMS.items()])
    met = runs.alias("b").join(F.broadcast(runs.filter("flag = 'A'")).alias("a"), F.col("b.flag") != F.col("a.flag"))
    return met.select(F.col("b.flag").alias("flag"), F.explode(pairs).alias("p")).select("p.claim", "flag", "p.ratio")


WHATIF = " union all ".join(f"select machine, config, nprocs, '{c}' as component, {s}::double as saved, total_s - {c}_s * {s}::double as new_total_s, (total_s - (total_s - {c}_s * {s}::double)) / total_s as gain from runs" for c, s in (("barotropic", 0.5), ("update", 0.5), ("barotropic", 0.2)))
query("what_if", RUNS + WHATIF)(lambda s, sf: _union([measure.what_if(measure.published_runs(s), c, v) for c, v in (("barotropic", 0.5), ("update", 0.5), ("barotropic", 0.2))]))
query("machine_compare", RUNS + " select c as component, max(s) filter (where machine = 'A') as a_seconds, max(s) filter (where machine = 'B') as b_seconds from (select machine, unnest(['update', 'baroclinic', 'barotropic']) as c, unnest([update_s, baroclinic_s, barotropic_s]) as s from runs where nprocs in (28972, 9658)) group by c")(
    lambda s, sf: measure.component_share(measure.published_runs(s).filter("nprocs in (28972, 9658)")).groupBy("component").pivot("machine", ["A", "B"]).agg(F.max("seconds")).select("component", F.col("A").alias("a_seconds"), F.col("B").alias("b_seconds")))
query("machines", "select * from (values ('A', 20480, 2, 700, 2.8::double, 'L1=32 KB,L2=2 KB,L3=4 MB (shared)', 6, 175), ('B', 10000, 1, 2000, 4.0::double, 'L1=64 KB,L2=1 MB', 6, 7600)) t(name, nodes, cpus_per_node, mhz, peak_gflops, cache_list, links, link_mb_s)")(
    lambda s, sf: measure.machines(s).withColumn("cache_list", F.array_join(F.transform(F.array_sort(F.map_entries("caches")), lambda e: F.concat_ws("=", e["key"], e["value"])), ",")).drop("caches"))
query("published_check", RUNS + " select machine, config, nprocs, abs(86400.0::double / (365.0::double * total_s) - rate) < 0.011 as rate_ok, abs(update_s + baroclinic_s + barotropic_s - total_s) < 0.011 as total_ok, max_spcv = case when config = 'CART+2D' then 8 * ((bsx + 4) * (bsy + 4) - bsx * bsy) else 8 * ((bsx + 2) * (bsy + 2) - bsx * bsy) end as ring_ok from runs")(
    lambda s, sf: measure.published_runs(s).select("machine", "config", "nprocs", (F.abs(measure.sim_rate(F.col("total_s")) - F.col("rate")) < 0.011).alias("rate_ok"), (F.abs(F.col("update_s") + F.col("baroclinic_s") + F.col("barotropic_s") - F.col("total_s")) < 0.011).alias("total_ok"),
                                                   (F.col("max_spcv") == F.when(F.col("config") == "CART+2D", grid.ring(F.col("bsx"), F.col("bsy"), 2)).otherwise(grid.ring(F.col("bsx"), F.col("bsy"), 1)) * 8).alias("ring_ok")))
query("task_balance")(lambda s, sf: sfc_points(s, sf, 18, 12, p=16).repartition(16, "part").groupBy(F.spark_partition_id().alias("task")).agg(F.count("*").alias("n_rows")).agg(F.max("n_rows").alias("max_rows"), measure.lb(F.col("n_rows")).alias("lb")))


HASH_X, HASH_Y = 2654435761, 2246822519


def _balance(points: DataFrame, side: int, parts: int = 16, grow: bool = True) -> DataFrame:
    """LB of weights: equal-weight cuts along the curve, and hashing by cell. A mesh beyond the square of ``side`` gets a larger one.

    Without ``grow`` the square is the mesh, as in SQL: cells outside it, also those below 0, are dealt by hash only.
    """
    along = points
    if grow:
        side = partition.covering_side(points, side)
    else:
        along = points.filter(F.col("x").between(0, side - 1) & F.col("y").between(0, side - 1))
    ranked = partition.curve_rank(along.select(F.col("x").alias("block_x"), F.col("y").alias("block_y"), F.col("weight").alias("n_active")), CurveSpec.of(side), "n_active")
    a = partition.cut_weighted(ranked, parts).groupBy("part").agg(F.sum("n_active").alias("w")).agg(F.max("w").alias("max_weight"), F.sum("w").alias("all_weight"))
    # the placement without a curve: cells dealt by a multiplicative hash of both coordinates
    slot = F.expr(f"(cast(x as bigint) * {HASH_X} + cast(y as bigint) * {HASH_Y}) % {1 << 32} * {parts} div {1 << 32}")
    b = points.groupBy(slot.alias("part")).agg(F.sum("weight").alias("w")).agg(F.max("w").alias("max_weight"), F.sum("w").alias("all_weight"))
    both = a.select(F.lit("curve").alias("method"), "max_weight", "all_weight").union(b.select(F.lit("hash"), "max_weight", "all_weight"))
    return both.select("method", F.col("max_weight").cast("bigint").alias("max_weight"), F.col("all_weight").cast("bigint").alias("all_weight"))


def _balance_sql(mesh_sql: str, side: int, parts: int = 16) -> str:
    return q.with_(q.curve(CurveSpec.of(side))) + f""", m as ({mesh_sql}), r as (select weight, sum(weight) over (order by k) - weight as before, sum(weight) over () as total from m join curve c on m.x = c.x and m.y = c.y)
, p as (select least((2 * before + weight) * {parts} // (2 * total), {parts - 1}) as part, sum(weight) as w from r group by 1)
, h as (select (cast(x as bigint) * {HASH_X} + cast(y as bigint) * {HASH_Y}) % 4294967296 * {parts} // 4294967296 as part, sum(weight) as w from m group by 1)
select method, cast(max(w) as bigint) as max_weight, cast(sum(w) as bigint) as all_weight from (select 'curve' as method, w from p union all select 'hash', w from h) group by 1"""


query("balance_events", _balance_sql(ORACLES["mesh_events"], 720))(lambda s, sf: _balance(QUERIES["mesh_events"](s, sf), 720))
query("balance_documents", _balance_sql(ORACLES["mesh_documents"], 600))(lambda s, sf: _balance(QUERIES["mesh_documents"](s, sf), 600))
query("balance_embeddings", _balance_sql(ORACLES["mesh_embeddings"], 40))(lambda s, sf: _balance(QUERIES["mesh_embeddings"](s, sf), 40, grow=False))
