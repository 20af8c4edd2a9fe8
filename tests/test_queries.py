"""Queries against their SQL twins."""

import pytest

from curvemesh import catalog
from tests.conftest import same

SLOW = {"pcg_single", "pcg_classic", "pcg_cost", "barotropic_step"}


@pytest.mark.parametrize("name", sorted(set(catalog.ORACLES) - SLOW))
def test_equals_sql(spark, duck, sf, name):
    df = catalog.QUERIES[name](spark, sf)
    ours = df.select(*sorted(df.columns)).collect()
    found = duck.execute(catalog.ORACLES[name])
    columns = [d[0] for d in found.description]
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    theirs = [[r[i] for i in order] for r in found.fetchall()]
    assert sorted(df.columns) == sorted(columns)
    assert same(ours) == same(theirs)


def test_every_query_without_sql_is_named():
    assert set(catalog.QUERIES) - set(catalog.ORACLES) <= {
        "cut_quality", "torus_mapping", "hotspot_regions", "fig4_model", "fig6_model", "task_balance", "precond_compare", "pcg_residuals",
        "sample_hash", "approx_cells", "approx_cuts", "bin_quantile_price", "fn_hash", "stream_late", "stream_drift", "stream_recut",
    }


def test_mesh_has_one_size_at_every_scale(spark, duck, tmp_path):
    """More orders than the small scale has do not change the mesh, whose size SQL fixes."""
    spark.range(50_001).selectExpr("id as o_orderkey").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame(duck.execute("select cast(n_nationkey as bigint), cast(n_regionkey as bigint) from nation").fetchall(), "n_nationkey bigint, n_regionkey bigint").write.parquet(f"{tmp_path}/nation.parquet")
    for name in ("advise_target", "all_blocks", "block_histogram", "cart_parts", "coarsen_blocks", "land_share", "live_blocks", "load_balance"):
        df = catalog.QUERIES[name](spark, str(tmp_path))
        columns = sorted(df.columns)
        assert same(df.select(*columns).collect()) == same(duck.execute(f"select {', '.join(columns)} from ({catalog.ORACLES[name]})").fetchall()), name


@pytest.mark.parametrize("name", ["block_points", "mask_continents"])
def test_mesh_points_at_one_size(spark, duck, tmp_path, name):
    """The points themselves, too, with as many orders as the 0.1 scale has."""
    spark.range(150_000).selectExpr("id as o_orderkey").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame(duck.execute("select cast(n_nationkey as bigint), cast(n_regionkey as bigint) from nation").fetchall(), "n_nationkey bigint, n_regionkey bigint").write.parquet(f"{tmp_path}/nation.parquet")
    df = catalog.QUERIES[name](spark, str(tmp_path))
    columns = sorted(df.columns)
    assert same(df.select(*columns).collect()) == same(duck.execute(f"select {', '.join(columns)} from ({catalog.ORACLES[name]})").fetchall())


@pytest.mark.parametrize("name", ["balance_embeddings", "table1_embeddings"])
def test_embeddings_beyond_the_square_on_both_sides(spark, tmp_path, name):
    import duckdb

    spark.range(4000).selectExpr("id as vec_id", "array(cast(id % 61 / 48D - 0.62D as float), cast(id % 59 / 45D - 0.63D as float)) as embedding").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from read_parquet('{tmp_path}/embeddings.parquet/*.parquet')")
    df = catalog.QUERIES[name](spark, str(tmp_path))
    columns = sorted(df.columns)
    assert same(df.select(*columns).collect()) == same(con.execute(f"select {', '.join(columns)} from ({catalog.ORACLES[name]})").fetchall())


@pytest.mark.parametrize("name", ["block_candidates", "cart_counts", "claims", "component_share", "cross_blocks", "cte_recursive_curve", "curve_arrow_equiv", "curve_audit", "curve_hilbert", "curve_motifs"])
def test_queries_follow_the_lines_of_their_table(spark, tmp_path, name):
    """Another lineitem gives another result, equal to SQL on it."""
    import duckdb

    rows = spark.range(900).selectExpr("id * 7 % 700 as l_partkey", "id % 300 as l_suppkey", "100D + id as l_extendedprice", "id % 7 / 100D as l_discount", "id % 5 / 100D as l_tax", "case id % 3 when 0 then 'A' when 1 then 'N' else 'R' end as l_returnflag")
    found = []
    for k, part in enumerate((rows, rows.filter("l_suppkey < 7 and l_partkey < 300"))):
        part.coalesce(1).write.parquet(f"{tmp_path}/{k}/lineitem.parquet")
        con = duckdb.connect()
        con.execute(f"create view lineitem as select * from read_parquet('{tmp_path}/{k}/lineitem.parquet/*.parquet')")
        df = catalog.QUERIES[name](spark, f"{tmp_path}/{k}")
        columns = sorted(df.columns)
        found.append(same(df.select(*columns).collect()))
        assert found[-1] == same(con.execute(f"select {', '.join(columns)} from ({catalog.ORACLES[name]})").fetchall())
    assert found[0] != found[1]


def test_large_orders_are_shuffled_and_hashed_in_bounded_tables(spark, duck, sf, monkeypatch):
    from curvemesh.plans import relational_queries as r

    monkeypatch.setattr(r, "MOST_BROADCAST", 14_999)
    monkeypatch.setattr(r, "HASH_ROWS", 1000)
    df = catalog.QUERIES["join_inner_3ways"](spark, sf)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and plan.count("SortMergeJoin") == 2 and "ShuffledHashJoin" in plan
    assert same(df.select("hint", "n", "s").collect()) == same(duck.execute(catalog.ORACLES["join_inner_3ways"]).fetchall())
