"""Solver and time-step queries on a small mesh (60×40)."""

from __future__ import annotations

from pyspark.sql import functions as F

from curvemesh.operators import grid, partition, solver, step
from curvemesh.plans import sqlgen as q
from curvemesh.sources.tables import table
from curvemesh.spec import GridSpec

QUERIES: dict = {}
ORACLES: dict = {}
NX, NY, PHI = 60, 40, 20


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def points(spark, sf):
    """Ocean points with an integer depth from part sizes."""
    parts = table(spark, sf, "part").select("p_partkey", (F.col("p_size") % 3 + 1).alias("depth"))
    cells = grid.continents(spark, table(spark, sf, "nation"), NX, NY)
    n = parts.agg(F.count("*").alias("n"))
    keyed = cells.crossJoin(F.broadcast(n)).withColumn("k", (F.col("x") * F.col("y")) % F.col("n"))
    return keyed.join(parts, F.col("k") == F.col("p_partkey")).select("x", "y", F.col("depth").cast("bigint").alias("depth"))


PTS = q.with_(q.mask(NX, NY)) + ", pt as (select x, y, p_size % 3 + 1 as depth from mask join part on p_partkey = (x * y) % (select count(*) from part))"
OFF = PTS + f", off_ as (select a.y * {NX} + a.x as row_id, b.y * {NX} + b.x as col_id, case when a.x = b.x or a.y = b.y then 4 else 1 end * least(a.depth, b.depth) as w from pt a join pt b on abs(a.x - b.x) <= 1 and abs(a.y - b.y) <= 1 and (a.x <> b.x or a.y <> b.y))"
OP = OFF + f", op as (select row_id, col_id, cast(-w as bigint) as coef from off_ union all select y * {NX} + x, y * {NX} + x, cast(coalesce((select sum(w) from off_ where row_id = y * {NX} + x), 0) + {PHI} as bigint) from pt)"

MV = OP + "select row_id as id, cast(sum(coef * (col_id * 7 % 101)) as bigint) as value from op group by 1"


def operator(spark, sf):
    return solver.build_operator(points(spark, sf), PHI, NX)


def vector(spark, sf):
    return points(spark, sf).select((F.col("y") * NX + F.col("x")).cast("bigint").alias("id")).withColumn("value", F.col("id") * 7 % 101)


def _whole(df):
    return df.select("id", F.round("value").cast("bigint").alias("value"))


query("operator_csr", OP + "select * from op")(operator)
query("matvec_1d", MV)(lambda s, sf: _whole(solver.matvec_rows(operator(s, sf), vector(s, sf))))
query("matvec_packed", MV)(lambda s, sf: _whole(solver.matvec_packed(operator(s, sf), vector(s, sf), vector(s, sf).select("id", (F.col("id") % NX / 10).cast("int").alias("part")))))
query("matvec_2d", MV)(lambda s, sf: _whole(solver.matvec_blocks(points(s, sf), vector(s, sf), PHI, NX, 10, 8)))
query("precond_diag", OP + "select row_id as id, 1.0::double / coef as m from op where row_id = col_id")(lambda s, sf: solver.precondition(operator(s, sf), "diag"))


def constant(spark, sf, c=3):
    return vector(spark, sf).select("id", F.lit(float(PHI * c)).alias("value"))


SOLUTION = PTS + f"select y * {NX} + x as id, 3.0::double as value from pt"


def _solved(variant, precond="diag"):
    def run(s, sf):
        x, _ = solver.pcg(operator(s, sf), constant(s, sf), 1e-9, 60, variant, precond)
        return x.select("id", F.round("value", 5).alias("value"))

    return run


query("pcg_single", SOLUTION)(_solved("single"))
query("pcg_classic", SOLUTION)(_solved("classic"))


def _ramp(s, sf):
    return vector(s, sf).select("id", (F.col("id") % 13 - 6).cast("double").alias("value"))


@query("precond_compare")
def precond_compare(spark, sf):
    """Iterations, reductions and products by preconditioner for the same tolerance."""
    rows = []
    for kind in ("none", "diag", "poly"):
        _, r = solver.pcg(operator(spark, sf), _ramp(spark, sf), 1e-6, 60, "single", kind)
        rows.append((kind, r.iterations, r.reductions, r.matvecs))
    return spark.createDataFrame(rows, "precond string, iterations int, reductions int, matvecs int")


@query("pcg_cost", "select * from (values ('single', 6, 6), ('classic', 6, 13)) t(variant, iterations, reductions)")
def pcg_cost(spark, sf):
    """Reductions of six iterations without a closing check: one each, or two each and one at the start."""
    rows = []
    for variant in ("single", "classic"):
        _, r = solver.pcg(operator(spark, sf), _ramp(spark, sf), 0.0, 6, variant)
        rows.append((variant, r.iterations, r.reductions))
    return spark.createDataFrame(rows, "variant string, iterations int, reductions int")


@query("pcg_residuals")
def pcg_residuals(spark, sf):
    _, r = solver.pcg(operator(spark, sf), _ramp(spark, sf), 1e-4, 30)
    return spark.createDataFrame([(i, v) for i, v in enumerate(r.residuals)], "iteration int, residual double")


@query("solver_configs", MV.replace("select row_id as id, cast(sum(coef * (col_id * 7 % 101)) as bigint) as value from op group by 1", "select c as config, cast(sum(v * (id % 97)) as bigint) as checksum from (select row_id as id, sum(coef * (col_id * 7 % 101)) as v from op group by 1), (values ('CART+2D'), ('CART+1D'), ('SFC+1D')) t(c) group by c"))
def solver_configs(spark, sf):
    """The three configurations give one product: padded blocks, and packed rows on a cartesian and on a curve partition."""
    pts = points(spark, sf)
    ident = (F.col("y") * NX + F.col("x")).cast("bigint").alias("id")
    spec = GridSpec(NX, NY, 3, 2)
    along = partition.cut_equal(partition.curve_rank(grid.block_histogram(pts.select("x", "y"), spec), spec.curve()), 16)
    parts = {"CART+1D": partition.cartesian(pts, NX, NY, 4, 4), "SFC+1D": partition.assign(pts.select("x", "y"), along, spec)}
    got = {"CART+2D": QUERIES["matvec_2d"](spark, sf)}
    for name, p in parts.items():
        got[name] = _whole(solver.matvec_packed(operator(spark, sf), vector(spark, sf), p.select(ident, "part")))
    out = None
    for name, product in got.items():
        one = product.agg(F.sum(F.col("value") * (F.col("id") % 97)).alias("checksum")).select(F.lit(name).alias("config"), "checksum")
        out = one if out is None else out.union(one)
    return out


query("flop_estimate", OP + "select 2 * count(*) + 10 * (select count(*) from pt) as flops_per_iteration from op")(lambda s, sf: operator(s, sf).agg((F.count("*") * 2 + F.count_if(F.col("row_id") == F.col("col_id")) * 10).alias("flops_per_iteration")))
query("solver_traffic", OP + "select 'CART+2D' as config, (select count(*) from (select distinct x // 10, y // 8 from pt)) * (14 * 12) * 10 as words union all select 'SFC+1D', 2 * (select count(*) from op) + (select count(*) from pt)")(
    lambda s, sf: points(s, sf).select(grid.idiv(F.col("x"), 10).alias("bx"), grid.idiv(F.col("y"), 8).alias("by")).distinct().agg((F.count("*") * (14 * 12 * 10)).alias("words")).select(F.lit("CART+2D").alias("config"), "words").union(
        operator(s, sf).agg((F.count("*") * 2 + F.count_if(F.col("row_id") == F.col("col_id"))).alias("words")).select(F.lit("SFC+1D"), "words")))

KM = 40


def state(spark, sf):
    """Columns of 40 levels from embeddings, scaled to integers."""
    vectors = table(spark, sf, "embeddings").select("vec_id", F.transform(F.slice("embedding", 1, KM), lambda v: F.floor(v.cast("double") * 1000).cast("bigint")).alias("levels"))
    n = vectors.agg(F.count("*").alias("n"))
    cells = points(spark, sf).crossJoin(F.broadcast(n)).withColumn("k", (F.col("y") * NX + F.col("x")) % F.col("n"))
    return cells.join(vectors, F.col("k") == F.col("vec_id")).select("x", "y", "levels")


ST = PTS + f", st as (select x, y, unnest(range({KM})) as k, unnest(list_transform(embedding[1:{KM}], lambda v: cast(floor(cast(v as double) * 1000) as bigint))) as v from pt join embeddings on vec_id = (y * {NX} + x) % (select count(*) from embeddings))"


def _step_sql(i, o):
    return f", {o} as (select a.x, a.y, a.k, cast(8 * a.v + coalesce((select sum(b.v - a.v) from {i} b where b.k = a.k and abs(b.x - a.x) + abs(b.y - a.y) = 1), 0) as bigint) as v from {i} a)"


def _sums(df):
    return df.select("x", "y", F.aggregate(F.arrays_zip("levels", F.sequence(F.lit(1), F.lit(KM)).alias("k")), F.lit(0).cast("bigint"), lambda acc, z: acc + z["levels"] * z["k"]).alias("checksum"))


CHECK = "select x, y, cast(sum(v * (k + 1)) as bigint) as checksum from {} group by 1, 2"
query("baroclinic_step", ST + _step_sql("st", "s1") + CHECK.format("s1"))(lambda s, sf: _sums(step.baroclinic(state(s, sf))))
query("timestep_3", ST + _step_sql("st", "s1") + _step_sql("s1", "s2") + _step_sql("s2", "s3") + CHECK.format("s3"))(lambda s, sf: _sums(step.run_steps(state(s, sf), 3)))
query("update_3d", ST + CHECK.format("(select x, y, k, v + (y * 60 + x) * 7 % 101 as v from st)"))(lambda s, sf: _sums(step.update_3d(state(s, sf), vector(s, sf), NX)))
query("barotropic_step", SOLUTION)(lambda s, sf: step.barotropic(points(s, sf), constant(s, sf), PHI, NX, tol=1e-9)[0].select("id", F.round("value", 5).alias("value")))
