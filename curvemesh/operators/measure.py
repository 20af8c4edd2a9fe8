"""Measures of balance, rate and share, and the published runs they are checked on."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from curvemesh.spec import MACHINES

# Runs as published. Machine, configuration, processors, block sides, blocks a processor, seconds of
# 3D-update, baroclinic, barotropic, whole run, printed simulated years a day, printed GFlops, largest bytes.
RUNS = [
    ("A", "CART+2D", 32000, 18, 15, 1, 6.34, 22.82, 30.21, 59.37, 3.98, 1023.0, 1184),
    ("A", "CART+1D", 32000, 18, 15, 1, 6.42, 22.89, 8.80, 38.11, 6.21, 1593.0, 560),
    ("A", "SFC+1D", 32038, 12, 8, 2, 5.78, 22.64, 5.26, 33.68, 7.03, 1803.0, 576),
    ("A", "SFC+1D", 28972, 18, 12, 1, 5.59, 19.35, 5.18, 30.12, 7.86, 1967.0, 512),
    ("B", "SFC+1D", 7545, 36, 24, 1, 3.81, 13.14, 12.24, 29.19, 8.11, 2080.0, 992),
    ("B", "SFC+1D", 8264, 24, 16, 2, 5.05, 12.27, 13.27, 30.59, 7.74, 1985.0, 1088),
    ("B", "SFC+1D", 9658, 18, 12, 3, 5.68, 11.78, 13.25, 30.71, 7.71, 1977.0, 1128),
]
RUN_COLUMNS = "machine string, config string, nprocs int, bsx int, bsy int, b int, update_s double, baroclinic_s double, barotropic_s double, total_s double, rate double, gflops double, max_spcv int"


def published_runs(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(RUNS, RUN_COLUMNS)


def runs_sql(name: str = "runs") -> str:
    names = ", ".join(c.split()[0] for c in RUN_COLUMNS.split(", "))
    rows = ", ".join("('{}','{}',".format(*r[:2]) + ",".join(f"cast({v} as double)" if isinstance(v, float) else str(v) for v in r[2:]) + ")" for r in RUNS)
    return f"{name}({names}) as (values {rows})"


def lb(value: Column) -> Column:
    """Load imbalance ``(max - avg) / avg``; null for an empty or all-zero set."""
    return F.try_divide(F.max(value) - F.avg(value), F.avg(value))


def part_stats(per_part: DataFrame, column: str, n_parts: int | None = None) -> DataFrame:
    """``(avg_value, max_value, lb)`` over all ``n_parts`` parts, those without a row counting 0."""
    sums = per_part.agg(F.sum(column).alias("s"), F.max(column).alias("m"), F.count("*").alias("c"))
    n = F.lit(n_parts) if n_parts else F.col("c")
    avg = F.try_divide(F.col("s"), n)
    return sums.select(avg.alias("avg_value"), F.col("m").alias("max_value"), F.try_divide(F.col("m") - avg, avg).alias("lb"))


def sim_rate(seconds: Column) -> Column:
    """Simulated years a day of running, from the seconds of one simulated day."""
    return F.lit(86400.0) / (F.lit(365.0) * seconds)


def peak_share(runs: DataFrame) -> DataFrame:
    """Sustained over peak speed, in percent."""
    peak = F.create_map(*[x for m in MACHINES for x in (F.lit(m.name), F.lit(m.peak_gflops))])
    return runs.select("machine", "config", "nprocs", "gflops", (F.lit(100.0) * F.col("gflops") / (F.col("nprocs") * peak[F.col("machine")])).alias("pct_peak"))


def component_share(runs: DataFrame) -> DataFrame:
    parts = F.array(*[F.struct(F.lit(c).alias("component"), F.col(f"{c}_s").alias("seconds")) for c in ("update", "baroclinic", "barotropic")])
    return runs.select("machine", "config", "nprocs", F.explode(parts).alias("c"), "total_s").select("machine", "config", "nprocs", "c.component", "c.seconds", (F.col("c.seconds") / F.col("total_s")).alias("share"))


def scaling_curve(stats: DataFrame) -> DataFrame:
    """``stats(config, nprocs, rate)`` -> with speed-up and efficiency against the smallest count of each configuration."""
    w = Window.partitionBy("config").orderBy("nprocs").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return stats.select("config", "nprocs", "rate", (F.col("rate") / F.first("rate").over(w)).alias("speedup"), (F.col("rate") / F.first("rate").over(w) * F.first("nprocs").over(w) / F.col("nprocs")).alias("efficiency"))


def what_if(runs: DataFrame, component: str, saved: float) -> DataFrame:
    """Total time if a share of one component were saved."""
    left = F.col("total_s") - F.col(f"{component}_s") * saved
    return runs.select("machine", "config", "nprocs", F.lit(component).alias("component"), F.lit(saved).alias("saved"), left.alias("new_total_s"), ((F.col("total_s") - left) / F.col("total_s")).alias("gain"))


def machines(spark: SparkSession) -> DataFrame:
    caches = {"A": {"L1": "32 KB", "L2": "2 KB", "L3": "4 MB (shared)"}, "B": {"L1": "64 KB", "L2": "1 MB"}}
    rows = [(m.name, m.nodes, m.cpus_per_node, m.mhz, m.peak_gflops, caches[m.name], 6, m.link_mb_s) for m in MACHINES]
    return spark.createDataFrame(rows, "name string, nodes int, cpus_per_node int, mhz int, peak_gflops double, caches map<string,string>, links int, link_mb_s int")


def model_seconds(n_active: Column, spcv: Column, halo_3d: Column, reductions: int, nprocs: Column, machine: str) -> Column:
    """Seconds of the slowest part for one simulated day under a linear model (ours, fitted by eye on the published runs):
    work a point, bytes of the solver's exchanges, and hops of the reductions, which machine A has a network for."""
    work, byte, hop = {"A": (0.0885, 0.0028, 0.0), "B": (0.0182, 0.0035, 0.0045)}[machine]
    depth = F.log2(F.greatest(nprocs, F.lit(2)))
    return F.lit(work) * n_active + F.lit(byte) * spcv + F.lit(0.05 * reductions) * depth * F.lit(0.1) + F.lit(hop * reductions) * F.pow(nprocs, F.lit(1.0 / 3.0))


def reduction_model(spark: SparkSession, counts: list[int]) -> DataFrame:
    """Steps of one reduction: tree depth on a network of its own, hops over a cubic torus without one."""
    n = F.col("nprocs")
    return spark.createDataFrame([(c,) for c in counts], "nprocs int").select("nprocs", F.ceil(F.log2(n)).cast("bigint").alias("tree_steps"), F.round(F.lit(1.5) * F.pow(n, F.lit(1.0 / 3.0)), 6).alias("torus_hops"))
