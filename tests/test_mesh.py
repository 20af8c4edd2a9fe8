"""Worked values and invariants of partitions, volumes and traffic."""

import pytest
from pyspark.sql import functions as F

from curvemesh.operators import grid, halo, measure, partition, solver, torus
from curvemesh.plans import mesh_queries as m, stream_queries
from curvemesh.spec import CurveSpec, GridSpec


def test_rings_and_bounds(spark):
    assert [8 * grid.ring(*a) for a in ((18, 15, 2), (18, 15, 1), (18, 12, 1), (36, 24, 1), (24, 32, 1))] == [1184, 560, 512, 992, 928]
    got = {(r.w, r.b): (r.min_bytes, r.max_bytes, round(r.headroom, 3)) for r in halo.spcv_bounds(spark, m.CASES).collect()}
    assert got[(24, 2)] == (928, 1344, 0.147) and got[(18, 3)] == (896, 1536, 0.206)


def test_reference_values(spark, sf):
    """Design-time values of the continents mesh at 360×240."""
    rows = {r.config: r for r in m.QUERIES["table3"](spark, sf).collect()}
    cart, a, b = rows["CART+1D"], rows["SFC+1D 12x8x2"], rows["SFC+1D 18x12x1"]
    assert (round(cart.avg_active, 1), cart.max_active, round(cart.lb_active, 3), cart.max_spcv, round(cart.lb_spcv, 3)) == (180.9, 270, 0.493, 560, 0.623)
    assert (a.nprocs, round(a.avg_active, 1), a.max_active, round(a.lb_active, 3), a.max_spcv) == (362, 159.9, 192, 0.201, 544)
    assert (b.nprocs, round(b.avg_active, 1), b.max_active, round(b.lb_active, 3), b.max_spcv) == (349, 165.8, 216, 0.303, 512)
    assert cart.lb_active > b.lb_active > a.lb_active  # the order reported: cartesian is worst
    fives = m.QUERIES["table5"](spark, sf).collect()
    assert sorted(r.max_spcv for r in fives) == [992, 1056, 1088]


def test_full_block_and_edges(spark):
    """A full block in the middle of a full mesh: 216 points and 512 bytes; send and receive agree."""
    spec = GridSpec(54, 36, 18, 12)
    pts = spark.range(54 * 36).select((F.col("id") % 54).alias("x"), grid.idiv(F.col("id"), 54).alias("y"))
    parts = partition.cut_chunk(partition.curve_rank(grid.block_histogram(pts, spec), spec.curve()), 1)
    placed = partition.assign(pts, parts, spec)
    e = halo.cross_edges(placed, 18, 12)
    per = halo.spcv_1d(placed, e).collect()
    assert max(r.spcv for r in per) == 512 and {r.n_active for r in per} == {216}
    assert halo.spcv_1d(placed, e, "send").agg(F.sum("n_halo")).first()[0] == sum(r.n_halo for r in per)


@pytest.mark.parametrize("buckets", [1, 7, 1000])
def test_rank_is_dense(spark, sf, buckets):
    ranks = [r.rank for r in partition.curve_rank(m.hist_for(spark, sf, 18, 12), CurveSpec.of(20), buckets=buckets).collect()]
    assert sorted(ranks) == list(range(349))


def test_degenerate_partitions(spark):
    blocks = spark.createDataFrame([(0, 0, 5), (0, 3, 5)], "block_x bigint, block_y bigint, n_active bigint")
    ranked = partition.curve_rank(blocks, CurveSpec.of(4), "n_active")
    one = partition.cut_equal(ranked, 1)
    assert {r.part for r in one.collect()} == {0}
    assert partition.part_pieces(one).count() == 2 and partition.jumps(one).filter("is_jump").count() == 1
    assert {r.part for r in partition.cut_equal(ranked, 5).collect()} == {0, 2}
    empty = partition.curve_rank(blocks.filter("false"), CurveSpec.of(4))
    assert empty.count() == 0
    with pytest.raises(ValueError):
        partition.near_square(10, 10, 7)


def test_weighted_cut_beats_equal(spark, sf):
    w = {r.cut: r.max_active for r in m.QUERIES["cut_quality"](spark, sf).collect()}
    assert w["minmax"] <= w["weighted"] <= w["equal"]


def test_packets_hops_and_conservation(spark, sf):
    got = spark.createDataFrame([(b,) for b in (0, 224, 225, 1000, 1001)], "b int").select(torus.packets(F.col("b")).alias("p")).collect()
    assert [r.p for r in got] == [0, 1, 2, 5, 7] and torus.diameter((32, 32, 16)) == 40
    d = spark.createDataFrame([(0, 31, 32), (0, 16, 32), (0, 8, 16)], "a int, b int, n int").select(F.abs(torus.offset(F.col("a"), F.col("b"), 32)).alias("d")).collect()
    assert [r.d for r in d][:2] == [1, 16]
    routes = m.routes_for(spark, sf)
    want = routes.agg(F.sum(F.col("packets") * F.col("hops"))).first()[0]
    assert torus.link_load(routes, (8, 8, 4)).agg(F.sum("packets")).first()[0] == want
    assert torus.link_load(routes, (8, 8, 4), "adaptive", 64).agg(F.sum("packets")).first()[0] == 6 * want


def test_operator_square_and_solution(spark):
    pts = spark.createDataFrame([(x, y, 1) for x in (0, 1) for y in (0, 1)], "x bigint, y bigint, depth bigint")
    a = solver.build_operator(pts, 1, 2)
    rows = {(r.row_id, r.col_id): r.coef for r in a.collect()}
    assert rows[(0, 0)] == 10 and sorted(v for (i, j), v in rows.items() if i == 0 and j != 0) == [-4, -4, -1]
    for variant in ("single", "classic"):
        x, report = solver.pcg(a, spark.createDataFrame([(i, 5.0) for i in range(4)], "id bigint, value double"), 1e-10, 20, variant)
        assert all(abs(r.value - 5.0) < 1e-8 for r in x.collect())
        assert report.reductions == (report.iterations + 1 if variant == "single" else 2 * report.iterations + 1)


def test_load_balance_formula(spark):
    v = spark.createDataFrame([(270,), (94,)], "v int").agg(measure.lb(F.col("v")).alias("lb")).first().lb
    assert abs(v - (270 - 182) / 182) < 1e-12
    assert spark.createDataFrame([], "v int").agg(measure.lb(F.col("v")).alias("lb")).first().lb is None


def test_mesh_outside(spark):
    df = spark.createDataFrame([(0, 0), (9, 9), (None, 1)], "a int, b int")
    spec = GridSpec(4, 4, 2, 2)
    assert grid.mesh_from(df, F.col("a"), F.col("b"), spec=spec).count() == 1
    assert {(r.x, r.y) for r in grid.mesh_from(df, F.col("a"), F.col("b"), spec=spec, on_outside="clamp").collect()} == {(0, 0), (3, 3)}
    with pytest.raises(Exception):
        grid.mesh_from(df, F.col("a"), F.col("b"), spec=spec, on_outside="error").collect()


def test_no_point_beyond_the_given_square_is_lost(spark, tmp_path):
    cells = spark.range(3000).selectExpr("id as x", "id % 700 as y", "1L as weight")
    row = m._balance(cells, 720).first()
    assert row.all_weight == 3000 and row.max_weight <= 2 * 3000 // 16
    with pytest.raises(Exception, match="outside the curve"):
        partition.curve_rank(cells.selectExpr("x as block_x", "y as block_y"), CurveSpec.of(720)).collect()
    assert partition.covering_side(cells, 720) == 3000 and partition.covering_side(cells, 3001) == 3001
    assert partition.covering_side(cells.limit(0), 720) == 720
    events = spark.range(3000).selectExpr("id as event_id", "timestamp_ntz'2024-01-02 00:00:00' as ts", "id as user_id", "'click' as event_type", "1.0D as value", "'' as payload")
    events.write.parquet(f"{tmp_path}/events.parquet")
    for name in ("stream_drift", "stream_recut"):
        got = stream_queries.QUERIES[name](spark, str(tmp_path)).collect()
        assert max(r.all_weight for r in got) == 3000
