"""Relational operators and scalar functions that the methods and their users need, each on a given table."""

from __future__ import annotations

from pyspark.sql import Observation, Window
from pyspark.sql import functions as F

from curvemesh.functions import binning
from curvemesh.functions.curves import curve_key
from curvemesh.operators import measure
from curvemesh.plans import sqlgen as q
from curvemesh.scratch import new_path
from curvemesh.sources.tables import table
from curvemesh.spec import CurveSpec

QUERIES: dict = {}
ORACLES: dict = {}


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def _t(name):
    return lambda s, sf: table(s, sf, name)


line, orders, events, part, docs, pages, nation = (_t(n) for n in ("lineitem", "orders", "events", "part", "documents", "pages", "nation"))
c = F.col

# ---- scans, sources and sinks
query("scan_lineitem", "select count(*) as n, cast(sum(l_linenumber) as bigint) as s from lineitem where l_returnflag = 'R'")(lambda s, sf: line(s, sf).filter("l_returnflag = 'R'").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("s")))


@query("roundtrip_formats", "select f as format, count(*) as n, cast(sum(n_nationkey * n_regionkey) as bigint) as s from nation, (values ('csv'), ('json'), ('orc')) t(f) group by f")
def roundtrip_formats(spark, sf):
    out, df = None, nation(spark, sf)
    for kind in ("csv", "json", "orc"):
        at = new_path(spark, kind)
        df.write.format(kind).save(at)
        one = spark.read.schema(df.schema).format(kind).load(at).agg(F.count("*").alias("n"), F.sum(c("n_nationkey") * c("n_regionkey")).alias("s")).select(F.lit(kind).alias("format"), "n", "s")
        out = one if out is None else out.union(one)
    return out


@query("source_grid", "select i % 24 as x, i // 24 as y from range(576) t(i)")
def source_grid(spark, sf):
    from curvemesh.sources.grid_source import register

    register(spark)
    return spark.read.format("curvegrid").option("side", 24).option("segments", 4).load().select("x", "y")


@query("write_clustered", "select count(*) as n, cast(sum(l_partkey) as bigint) as s from lineitem")
def write_clustered(spark, sf):
    from curvemesh.sources.clustered import write

    at = write(line(spark, sf), "l_partkey", "l_suppkey", CurveSpec.of(2048), 8, new_path(spark, "clustered"))
    return spark.read.parquet(at).agg(F.count("*").alias("n"), F.sum("l_partkey").alias("s"))


@query("box_query_lineitem", "select l_partkey, l_suppkey, count(*) as n from lineitem where l_partkey >= 100 and l_partkey < 200 and l_suppkey >= 10 and l_suppkey < 40 group by 1, 2")
def box_query_lineitem(spark, sf):
    """A box read through key intervals on the clustered copy."""
    from curvemesh.sources.clustered import curve_prune, write

    spec = CurveSpec.of(2048)
    at = write(line(spark, sf), "l_partkey", "l_suppkey", spec, 8, new_path(spark, "clustered"))
    return curve_prune(spark.read.parquet(at), "l_partkey", "l_suppkey", spec, (100, 10, 200, 40)).groupBy("l_partkey", "l_suppkey").agg(F.count("*").alias("n"))


@query("bucketed_blocks", "select block, n_lines, n_parts from (select l_partkey // 18 as block, count(*) as n_lines from lineitem group by 1) join (select p_partkey // 18 as block, count(*) as n_parts from part group by 1) using (block)")
def bucketed_blocks(spark, sf):
    """Two tables bucketed by block id: aggregated and joined without another shuffle."""
    sides = []
    for df, key, n in ((line(spark, sf), "l_partkey", "n_lines"), (part(spark, sf), "p_partkey", "n_parts")):
        at = new_path(spark, "bucketed")
        name = "blocks_" + at.rpartition("-")[2]
        df.select(F.floor(c(key) / 18).alias("block"), c(key)).write.bucketBy(16, "block").sortBy("block").option("path", at).saveAsTable(name)
        sides.append(spark.table(name).groupBy("block").agg(F.count("*").alias(n)))
    return sides[0].hint("merge").join(sides[1], "block").select("block", "n_lines", "n_parts")


@query("sink_run_records", "with " + measure.runs_sql() + " select machine, config, nprocs, rate from runs")
def sink_run_records(spark, sf):
    """Run records appended batch by batch to one store, then read back."""
    at, runs = new_path(spark, "records"), measure.published_runs(spark)
    for machine in ("A", "B"):
        runs.filter(c("machine") == machine).write.mode("append").partitionBy("config").parquet(at)
    return spark.read.schema(runs.schema).parquet(at).select("machine", "config", "nprocs", "rate")


@query("agg_observe", "select count(*) as n_rows, cast(sum(l_linenumber) as bigint) as s, cast(max(l_partkey) as bigint) as top from lineitem")
def agg_observe(spark, sf):
    """Totals observed while the rows are written, without a pass of their own."""
    seen = Observation()
    line(spark, sf).observe(seen, F.count("*").alias("n_rows"), F.sum("l_linenumber").alias("s"), F.max("l_partkey").alias("top")).select("l_orderkey", "l_linenumber").write.parquet(new_path(spark, "observed"))
    return spark.createDataFrame([tuple(seen.get[k] for k in ("n_rows", "s", "top"))], "n_rows bigint, s bigint, top bigint")


# ---- projection and predicate
query("project_block", "select l_orderkey, l_linenumber, l_partkey // 18 as block_x, case when l_quantity > 25 then 'large' else 'small' end as kind from lineitem")(lambda s, sf: line(s, sf).select("l_orderkey", "l_linenumber", F.floor(c("l_partkey") / 18).alias("block_x"), F.when(c("l_quantity") > 25, "large").otherwise("small").alias("kind")))
query("filter_box", "select l_orderkey, l_linenumber from lineitem where l_partkey between 100 and 300 and l_suppkey between 10 and 40")(lambda s, sf: line(s, sf).filter(c("l_partkey").between(100, 300) & c("l_suppkey").between(10, 40)).select("l_orderkey", "l_linenumber"))
query("filter_in", "select l_orderkey, l_linenumber from lineitem where l_returnflag in ('A', 'R') and l_linenumber is not null")(lambda s, sf: line(s, sf).filter(c("l_returnflag").isin("A", "R") & c("l_linenumber").isNotNull()).select("l_orderkey", "l_linenumber"))
query("filter_like", "select p_partkey from part where p_name like '%1%' and regexp_matches(p_type, '^[A-Z]')")(lambda s, sf: part(s, sf).filter(c("p_name").like("%1%") & c("p_type").rlike("^[A-Z]")).select("p_partkey"))
query("filter_ellipse", "select l_orderkey, l_linenumber from lineitem where (l_partkey - 1000) * (l_partkey - 1000) * 400 + (l_suppkey - 50) * (l_suppkey - 50) * 40000 <= 16000000")(lambda s, sf: line(s, sf).filter((c("l_partkey") - 1000) * (c("l_partkey") - 1000) * 400 + (c("l_suppkey") - 50) * (c("l_suppkey") - 50) * 40000 <= 16000000).select("l_orderkey", "l_linenumber"))
query("sample_hash")(lambda s, sf: line(s, sf).filter(F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(10)) == 0).select("l_orderkey", "l_linenumber"))

# ---- joins
MOST_BROADCAST, HASH_ROWS = 1_000_000, 100_000


def _hash_parts(n):
    return max(8, -(-n // HASH_ROWS))


J3 = "select '{h}' as hint, count(*) as n, cast(sum(o_orderkey) as bigint) as s from lineitem join orders on l_orderkey = o_orderkey"


@query("join_inner_3ways", " union all ".join(J3.format(h=h) for h in ("broadcast", "merge", "shuffle_hash")))
def join_inner_3ways(spark, sf):
    """One join by each method. Orders beyond ``MOST_BROADCAST`` rows are shuffled instead of broadcast; a hash table holds about ``HASH_ROWS`` of them."""
    out, o = None, orders(spark, sf).select("o_orderkey")
    n = o.count()
    for hint in ("broadcast", "merge", "shuffle_hash"):
        left, right = line(spark, sf).select("l_orderkey"), o
        if hint == "shuffle_hash":
            # a number of partitions that is named isn't merged again by the planner
            left, right = left.repartition(_hash_parts(n), "l_orderkey"), right.repartition(_hash_parts(n), "o_orderkey")
        met = left.join(right.hint("merge" if hint == "broadcast" and n > MOST_BROADCAST else hint), c("l_orderkey") == c("o_orderkey"))
        one = met.agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("s")).select(F.lit(hint).alias("hint"), "n", "s")
        out = one if out is None else out.union(one)
    return out


query("join_left_parts", "select i as part, count(l_orderkey) as n from range(40) t(i) left join lineitem on l_suppkey // 4 = i group by 1")(lambda s, sf: s.range(40).withColumnRenamed("id", "part").join(line(s, sf).select("l_orderkey", F.floor(c("l_suppkey") / 4).alias("p")), c("part") == c("p"), "left").groupBy("part").agg(F.count("l_orderkey").alias("n")))
query("join_full_two_meshes", "select coalesce(a.x, b.x) as x, a.n as n_a, b.n as n_b from (select l_suppkey as x, count(*) as n from lineitem where l_returnflag = 'A' group by 1) a full join (select l_partkey // 20 as x, count(*) as n from lineitem where l_returnflag = 'R' group by 1) b on a.x = b.x")(
    lambda s, sf: line(s, sf).filter("l_returnflag = 'A'").groupBy(c("l_suppkey").alias("x")).agg(F.count("*").alias("n_a")).join(line(s, sf).filter("l_returnflag = 'R'").groupBy(F.floor(c("l_partkey") / 20).alias("x")).agg(F.count("*").alias("n_b")), "x", "full"))
query("join_semi_active", "select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity > 45)")(lambda s, sf: orders(s, sf).join(line(s, sf).filter("l_quantity > 45"), c("o_orderkey") == c("l_orderkey"), "left_semi").select("o_orderkey"))
query("join_anti_land", "select p_partkey from part where not exists (select 1 from lineitem where l_partkey = p_partkey and l_returnflag = 'R')")(lambda s, sf: part(s, sf).join(line(s, sf).filter("l_returnflag = 'R'"), c("p_partkey") == c("l_partkey"), "left_anti").select("p_partkey"))
@query("cross_blocks", "with m as (select max(l_partkey) + 1 as nx, max(l_suppkey) + 1 as ny from lineitem) select * from (select distinct l_partkey * 20 // nx as block_x from lineitem, m) cross join (select distinct l_suppkey * 20 // ny as block_y from lineitem, m)")
def cross_blocks(spark, sf):
    """Every pair of a part block and a supplier block, twenty of each at most."""
    rows = line(spark, sf)
    top = rows.agg((F.max("l_partkey") + 1).alias("nx"), (F.max("l_suppkey") + 1).alias("ny"))
    a, b = (rows.crossJoin(F.broadcast(top)).select(F.expr(f"{k} * 20 div {n}").alias(o)).distinct() for k, n, o in (("l_partkey", "nx", "block_x"), ("l_suppkey", "ny", "block_y")))
    return a.crossJoin(F.broadcast(b))


query("join_theta_ellipse", "select n_nationkey, count(*) as n from nation join part on abs(p_partkey - n_nationkey * 80) <= p_size group by 1")(lambda s, sf: part(s, sf).join(nation(s, sf), F.abs(c("p_partkey") - c("n_nationkey") * 80) <= c("p_size")).groupBy("n_nationkey").agg(F.count("*").alias("n")))
query("join_range_parts", "select r as part, count(*) as n from range(13) t(r) join lineitem on l_partkey >= r * 150 and l_partkey < r * 150 + 150 group by 1")(
    lambda s, sf: line(s, sf).withColumn("cell", F.floor(c("l_partkey") / 64)).join(s.range(13).select(c("id").alias("part"), (c("id") * 150).alias("lo"), (c("id") * 150 + 150).alias("hi")).withColumn("cell", F.explode(F.sequence(F.floor(c("lo") / 64), F.floor((c("hi") - 1) / 64)))), "cell").filter("l_partkey >= lo and l_partkey < hi").groupBy("part").agg(F.count("*").alias("n")))


@query("join_neighbour", "with m as (select distinct l_partkey as x, l_suppkey as y from lineitem), o as (select x + i - 1 as x, y + j - 1 as y from m, range(3) r(i), range(3) s(j) where i <> 1 or j <> 1) select count(*) as n from o join m on o.x = m.x and o.y = m.y")
def join_neighbour(spark, sf):
    m = line(spark, sf).select(c("l_partkey").alias("x"), c("l_suppkey").alias("y")).distinct()
    asks = m.select(F.explode(F.array(*[F.struct((c("x") + i).alias("x"), (c("y") + j).alias("y")) for i in (-1, 0, 1) for j in (-1, 0, 1) if i or j])).alias("a")).select("a.*")
    return asks.join(m, ["x", "y"]).agg(F.count("*").alias("n"))


@query("asof_events", "select e.event_id, max(b.ts) as last_ts from (select * from events where event_type = (select min(event_type) from events)) e left join (select * from events where event_type = (select max(event_type) from events)) b on b.user_id = e.user_id and b.ts < e.ts group by 1")
def asof_events(spark, sf):
    """Last event of one type before each event of another, per user, in one window."""
    kinds = events(spark, sf).agg(F.min("event_type").alias("a"), F.max("event_type").alias("b"))
    e = events(spark, sf).crossJoin(F.broadcast(kinds)).filter((c("event_type") == c("a")) | (c("event_type") == c("b")))
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(c("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_ts", F.max(F.when(c("event_type") == c("b"), c("ts"))).over(w)).filter("event_type = a").select("event_id", "last_ts")


@query("join_salted", J3.format(h="salted"))
def join_salted(spark, sf):
    """A skewed join key spread over eight salts."""
    a = line(spark, sf).withColumn("salt", F.pmod(F.xxhash64("l_linenumber", "l_partkey"), F.lit(8)).cast("int"))
    b = orders(spark, sf).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(7))))
    return a.join(b, (c("l_orderkey") == c("o_orderkey")) & (a["salt"] == b["salt"])).agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("s")).select(F.lit("salted").alias("hint"), "n", "s")


# ---- aggregation
query("agg_block_stats", "select l_suppkey // 10 as block_y, count(*) as n, cast(min(l_partkey) as bigint) as lo, cast(max(l_partkey) as bigint) as hi, round(avg(l_quantity), 6) as avg_q, round(var_samp(l_quantity), 6) as var_q, count(*) filter (where l_tax > 0.04) as n_tax from lineitem group by 1")(
    lambda s, sf: line(s, sf).groupBy(F.floor(c("l_suppkey") / 10).alias("block_y")).agg(F.count("*").alias("n"), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("avg_q"), F.round(F.var_samp("l_quantity"), 6).alias("var_q"), F.count_if(c("l_tax") > 0.04).alias("n_tax")))
query("agg_collect_plan", "select l_orderkey, string_agg(l_linenumber, ',' order by l_linenumber) as lines from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_orderkey").agg(F.array_join(F.transform(F.sort_array(F.collect_list("l_linenumber")), lambda v: v.cast("string")), ",").alias("lines")))
query("agg_max_by", "select l_suppkey, max(struct_pack(q := l_quantity, k := l_orderkey * 10 + l_linenumber)).k as k from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_suppkey").agg(F.max_by(c("l_orderkey") * 10 + c("l_linenumber"), F.struct("l_quantity", c("l_orderkey") * 10 + c("l_linenumber"))).alias("k")))
query("agg_distinct_halo", "select l_returnflag, count(distinct (l_partkey, l_suppkey)) as cells, count(distinct l_suppkey) as supps from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_returnflag").agg(F.count_distinct("l_partkey", "l_suppkey").alias("cells"), F.count_distinct("l_suppkey").alias("supps")))
query("approx_cells")(lambda s, sf: line(s, sf).agg(F.approx_count_distinct(F.struct("l_partkey", "l_suppkey"), 0.02).alias("approx"), F.count_distinct("l_partkey", "l_suppkey").alias("exact")))
query("approx_cuts")(lambda s, sf: line(s, sf).agg(F.percentile_approx("l_partkey", [0.25, 0.5, 0.75], 1000).alias("cuts")))
query("rollup_region_block", "select n_regionkey, n_nationkey, count(*) as n, grouping_id(n_regionkey, n_nationkey) as g from nation group by rollup (n_regionkey, n_nationkey)")(lambda s, sf: nation(s, sf).rollup("n_regionkey", "n_nationkey").agg(F.count("*").alias("n"), F.grouping_id().alias("g")))
query("cube_config", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")(lambda s, sf: line(s, sf).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
GS = "select l_returnflag, l_linestatus, count(*) as n from {t} group by grouping sets ((l_returnflag), (l_linestatus), ())"
query("grouping_sets_mesh", GS.format(t="lineitem"))(lambda s, sf: s.sql(GS.format(t="{t}"), t=line(s, sf)))
query("pivot_runs", "select l_linenumber, count(*) filter (where l_returnflag = 'A') as a, count(*) filter (where l_returnflag = 'N') as n, count(*) filter (where l_returnflag = 'R') as r from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).select("l_linenumber", *[F.coalesce(c(x), F.lit(0)).alias(x.lower()) for x in "ANR"]))
query("unpivot_runs", "select p_partkey, unnest(['size', 'price']) as measure, unnest([cast(p_size as double), p_retailprice]) as value from part")(lambda s, sf: part(s, sf).select("p_partkey", c("p_size").cast("double").alias("size"), c("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "measure", "value"))

# ---- windows, order, sets
query("win_rank", "select l_orderkey, l_linenumber, row_number() over w as rn, rank() over (partition by l_suppkey order by l_quantity) as rk, dense_rank() over (partition by l_suppkey order by l_quantity) as dr from lineitem window w as (partition by l_suppkey order by l_quantity, l_orderkey, l_linenumber)")(
    lambda s, sf: line(s, sf).select("l_orderkey", "l_linenumber", F.row_number().over(Window.partitionBy("l_suppkey").orderBy("l_quantity", "l_orderkey", "l_linenumber")).alias("rn"), F.rank().over(Window.partitionBy("l_suppkey").orderBy("l_quantity")).alias("rk"), F.dense_rank().over(Window.partitionBy("l_suppkey").orderBy("l_quantity")).alias("dr")))
query("win_ntile_cut", "select tile, count(*) as n from (select ntile(7) over (partition by l_returnflag order by l_orderkey, l_linenumber) as tile from lineitem) group by 1")(lambda s, sf: line(s, sf).select(F.ntile(7).over(Window.partitionBy("l_returnflag").orderBy("l_orderkey", "l_linenumber")).alias("tile")).groupBy("tile").agg(F.count("*").alias("n")))
query("win_lag_jump", "select user_id, count(*) filter (where g > 86400) as jumps from (select user_id, epoch(ts) - epoch(lag(ts) over (partition by user_id order by ts, event_id)) as g from events) group by 1")(lambda s, sf: events(s, sf).select("user_id", (F.unix_micros(c("ts").cast("timestamp")) - F.lag(F.unix_micros(c("ts").cast("timestamp"))).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).alias("g")).groupBy("user_id").agg(F.count_if(c("g") > 86400 * 1_000_000).alias("jumps")))
query("win_running_weight", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderkey rows unbounded preceding) as run from orders")(lambda s, sf: orders(s, sf).select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("run")))
query("win_range_days", "select o_orderkey, count(*) over (partition by o_custkey order by datediff('day', date '1995-01-01', cast(o_orderdate as date)) range between 30 preceding and current row) as n30 from orders")(lambda s, sf: orders(s, sf).withColumn("d", F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))).select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("d").rangeBetween(-30, 0)).alias("n30")))
query("win_moving", "select o_orderkey, sum(o_custkey) over (partition by o_orderpriority order by o_orderkey rows between 2 preceding and 2 following)::bigint as m from orders")(lambda s, sf: orders(s, sf).select("o_orderkey", F.sum("o_custkey").over(Window.partitionBy("o_orderpriority").orderBy("o_orderkey").rowsBetween(-2, 2)).alias("m")))
query("sort_curve", q.with_(q.curve(CurveSpec.of(64))) + "select k as curve_key, count(*) as n from lineitem join curve on l_partkey % 64 = x and l_suppkey % 64 = y group by 1 order by 1")(lambda s, sf: line(s, sf).select(curve_key(c("l_partkey") % 64, c("l_suppkey") % 64, CurveSpec.of(64)).alias("curve_key")).groupBy("curve_key").agg(F.count("*").alias("n")).orderBy("curve_key"))
query("topk_blocks", "select l_partkey, count(*) as n from lineitem group by 1 order by n desc, 1 limit 10")(lambda s, sf: line(s, sf).groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(10))
query("topk_per_part", "select l_suppkey, l_orderkey, l_linenumber from lineitem qualify row_number() over (partition by l_suppkey order by l_quantity desc, l_orderkey, l_linenumber) <= 3")(lambda s, sf: line(s, sf).withColumn("rn", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("l_quantity"), "l_orderkey", "l_linenumber"))).filter("rn <= 3").select("l_suppkey", "l_orderkey", "l_linenumber"))
A, B = "select l_partkey as k from lineitem where l_returnflag = 'A'", "select l_partkey as k from lineitem where l_returnflag = 'R'"


def _ab(s, sf):
    return [line(s, sf).filter(f"l_returnflag = '{x}'").select(c("l_partkey").alias("k")) for x in "AR"]


query("setop_union", f"select count(*) as n, count(distinct k) as d from ({A} union all {B})")(lambda s, sf: (lambda a, b: a.unionByName(b))(*_ab(s, sf)).agg(F.count("*").alias("n"), F.count_distinct("k").alias("d")))
query("setop_intersect", f"{A} intersect all {B}")(lambda s, sf: (lambda a, b: a.intersectAll(b))(*_ab(s, sf)))
query("setop_except", f"{A} except all {B}")(lambda s, sf: (lambda a, b: a.exceptAll(b))(*_ab(s, sf)))
query("moved_blocks", q.with_(q.curve(CurveSpec.of(64))) + "select count(*) as n, count(*) filter (where k // 64 <> y) as moved from curve")(lambda s, sf: s.range(4096).select((c("id") % 64).alias("x"), F.floor(c("id") / 64).alias("y")).agg(F.count("*").alias("n"), F.count_if(F.floor(curve_key(c("x"), c("y"), CurveSpec.of(64)) / 64) != c("y")).alias("moved")))

# ---- subqueries and SQL
SUBS = {
    "sub_scalar_max": "select l_orderkey, l_linenumber from {lineitem} where l_extendedprice >= 0.99 * (select max(l_extendedprice) from {lineitem})",
    "sub_exists": "select o_orderkey from {orders} where exists (select 1 from {lineitem} where l_orderkey = o_orderkey and l_returnflag = 'R') and o_custkey in (select c_custkey from {customer} where c_acctbal > 0)",
    "lateral_neighbours": "select n_nationkey, m.k from {nation} n, lateral (select n.n_nationkey * 2 as k) m",
    "cte_recursive_curve": "with recursive r(n, cells, top) as (select 1 as n, cast(4 as bigint) as cells, top from (select max(greatest(l_partkey, l_suppkey)) as top from {lineitem}) union all select n + 1, cells * 4, top from r where cells <= top * top) select n, cells from r",
}
for _name, _sql in SUBS.items():
    query(_name, _sql.replace("{", "").replace("}", ""))(lambda s, sf, sql=_sql: s.sql(sql, **{t: table(s, sf, t) for t in ("lineitem", "orders", "customer", "nation") if "{" + t + "}" in sql}))


@query("sql_curve_key", q.with_(q.curve(CurveSpec.of(32))) + "select x, y, k as curve_key from curve")
def sql_curve_key(spark, sf):
    """The key as a vectorised function registered for SQL."""
    from curvemesh.functions.curves import curve_key_arrow

    spark.udf.register("curve_key_32", curve_key_arrow(CurveSpec.of(32)))
    return spark.sql("select id % 32 as x, id div 32 as y, curve_key_32(id % 32, id div 32) as curve_key from range(1024)")


# ---- scalar functions
query("bin_linear_price", "select bin, count(*) as n from (select least(greatest(cast(floor((l_extendedprice - 900.0::double) * (50 / 104100.0::double)) as bigint), 0), 49) as bin from lineitem) group by 1")(lambda s, sf: line(s, sf).groupBy(binning.bin_linear(c("l_extendedprice"), 900, 105000, 50).alias("bin")).agg(F.count("*").alias("n")))
query("bin_quantile_price")(lambda s, sf: binning.bin_quantile(line(s, sf).select("l_extendedprice"), "l_extendedprice", 16, "bin").groupBy("bin").agg(F.count("*").alias("n")))
query("bin_date_ship", "select datediff('day', date '1995-01-01', cast(l_shipdate as date)) // 10 as bin, count(*) as n from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy(binning.bin_date(c("l_shipdate"), 10, "1995-01-01").alias("bin")).agg(F.count("*").alias("n")))
query("bin_dict_type", "select p_partkey, dense_rank() over (order by p_type) - 1 as bin from part")(lambda s, sf: binning.bin_dict(part(s, sf), "p_type", "bin").select("p_partkey", "bin"))
query("fn_math", "select p_partkey, p_partkey // 7 as a, p_partkey % 7 as b, cast(floor(sqrt(p_partkey)) as bigint) as c, least(p_size, 10) as d, round(ln(p_partkey + 1), 6) as e from part")(lambda s, sf: part(s, sf).select("p_partkey", F.floor(c("p_partkey") / 7).alias("a"), F.pmod(c("p_partkey"), F.lit(7)).alias("b"), F.floor(F.sqrt("p_partkey")).alias("c"), F.least(c("p_size"), F.lit(10)).alias("d"), F.round(F.log(c("p_partkey") + 1), 6).alias("e")))
query("fn_bits", "select p_partkey, p_partkey << 3 as a, p_partkey >> 2 as b, p_partkey & 21 as c, xor(p_partkey, 9) as d, cast(bit_count(p_partkey) as int) as e from part")(lambda s, sf: part(s, sf).select("p_partkey", F.shiftleft("p_partkey", 3).alias("a"), F.shiftright("p_partkey", 2).alias("b"), c("p_partkey").bitwiseAND(F.lit(21)).alias("c"), c("p_partkey").bitwiseXOR(F.lit(9)).alias("d"), F.bit_count("p_partkey").alias("e")))
query("fn_decimal_weight", "select l_suppkey, cast(sum(cast(l_extendedprice as decimal(18, 2))) as double) as w from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_suppkey").agg(F.sum(c("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("w")))
query("fn_dates", "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, datediff('day', date '1995-01-01', cast(o_orderdate as date)) as d from orders")(lambda s, sf: orders(s, sf).select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.month("o_orderdate").cast("bigint").alias("m"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("bigint").alias("d")))
query("fn_strings", "select p_partkey, upper(substr(p_name, 1, 5)) as a, length(p_type) as b, lpad(cast(p_size as varchar), 4, '0') as c, split_part(p_type, ' ', 1) as d, levenshtein(p_brand, p_name) as e from part")(lambda s, sf: part(s, sf).select("p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("a"), F.length("p_type").cast("bigint").alias("b"), F.lpad(c("p_size").cast("string"), 4, "0").alias("c"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("d"), F.levenshtein("p_brand", "p_name").cast("bigint").alias("e")))
query("fn_page_host", "select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host from pages")(lambda s, sf: pages(s, sf).select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host")))
query("fn_array_km", "select vec_id, cast(list_sum(list_transform(embedding[1:40], lambda v: cast(floor(cast(v as double) * 1000) as bigint))) as bigint) as s from embeddings")(lambda s, sf: table(s, sf, "embeddings").select("vec_id", F.aggregate(F.transform(F.slice("embedding", 1, 40), lambda v: F.floor(v.cast("double") * 1000).cast("bigint")), F.lit(0).cast("bigint"), lambda a, v: a + v).alias("s")))
query("fn_array_stencil", "select i as id, (i - 1) + 4 * i + (i + 1) as v from range(10) t(i)")(lambda s, sf: s.range(10).select("id", F.aggregate(F.zip_with(F.array(c("id") - 1, c("id"), c("id") + 1), F.array(*[F.lit(k).cast("bigint") for k in (1, 4, 1)]), lambda a, b: a * b), F.lit(0).cast("bigint"), lambda a, v: a + v).alias("v")))
query("fn_map_links", "select l_returnflag as k, count(*) as n from lineitem group by 1")(lambda s, sf: line(s, sf).groupBy("l_returnflag").agg(F.count("*").alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "n"))).alias("m")).select(F.explode("m").alias("k", "n")))
query("fn_struct_cell", "select l_orderkey, l_linenumber, l_partkey as x, l_suppkey + 1 as y from lineitem")(lambda s, sf: line(s, sf).select("l_orderkey", "l_linenumber", F.struct(c("l_partkey").alias("x"), c("l_suppkey").alias("y")).withField("y", c("l_suppkey") + 1).alias("c")).select("l_orderkey", "l_linenumber", "c.*"))
query("fn_json_props", "select event_id, cast(json_extract(props, '$.k') as bigint) as k from events")(lambda s, sf: events(s, sf).select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
query("fn_hash")(lambda s, sf: line(s, sf).select("l_orderkey", "l_linenumber", F.xxhash64("l_orderkey").alias("h"), F.md5(c("l_orderkey").cast("string")).alias("m")))
query("fn_null", "select p_partkey, coalesce(nullif(p_size, 1), -1) as a, case when p_size - 1 = 0 then null else 10.0::double / (p_size - 1) end as b from part")(lambda s, sf: part(s, sf).select("p_partkey", F.coalesce(F.nullif(c("p_size"), F.lit(1)), F.lit(-1)).alias("a"), F.try_divide(F.lit(10.0), c("p_size") - 1).alias("b")))


# ---- table functions and SQL text functions
def _udtf(sql):
    def run(spark, sf):
        from curvemesh.functions import udtfs

        udtfs.register(spark)
        return spark.sql(sql)

    return run


query("udtf_curve_ranges", q.with_(q.curve(CurveSpec.of(60))) + ", b as (select k, k - row_number() over (order by k) as g from curve where x >= 7 and x < 23 and y >= 11 and y < 40) select min(k) as lo, max(k) + 1 as hi from b group by g")(_udtf("select lo, hi from curve_ranges(7, 11, 23, 40, 60)"))
query("udtf_ring_cells", "select cast(x as int) as x, cast(y as int) as y from (select i - 2 as x, j - 2 as y from range(22) r(i), range(16) s(j)) where not (x >= 0 and x < 18 and y >= 0 and y < 12)")(_udtf("select x, y from ring_cells(18, 12, 2)"))
query("udtf_route", "select * from (values (0, 7, 0, 0), (1, 0, 0, 0), (2, 1, 0, 0), (3, 1, 7, 0), (4, 1, 7, 1)) t(step, tx, ty, tz)")(_udtf("select step, tx, ty, tz from route(7, 0, 0, 1, 7, 1, 8, 8, 4)"))
