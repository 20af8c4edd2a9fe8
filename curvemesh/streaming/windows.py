"""Streams of events: windows, deduplication, joins, drift of a partition and its repair."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.operators import partition
from curvemesh.scratch import new_path
from curvemesh.spec import CurveSpec

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of a folder (or one file) as a stream, with event time in ``at``."""
    folder, _, name = path.rpartition("/")
    source = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", name)
    return source.parquet(folder).withColumn("at", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("at", width).alias("w"), F.col("event_type")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("at", width, step).alias("w"), F.col("event_type")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window("at", gap).alias("w"), F.col("user_id")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def drain(stream: DataFrame, mode: str, checkpoint: str | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it wrote, as a table.

    Append results go to Parquet; complete ones through a batch function that keeps the last state.
    """
    spark = stream.sparkSession
    out, at = new_path(spark, "stream"), checkpoint or new_path(spark, "checkpoint")
    schema = stream.schema
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", at).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(schema).parquet(out)

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/state")

    writer.foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/state")


def each_batch(stream: DataFrame, f: Callable[[DataFrame, int], None], checkpoint: str | None = None) -> None:
    at = checkpoint or new_path(stream.sparkSession, "checkpoint")
    stream.writeStream.foreachBatch(f).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()


def drift(stream: DataFrame, side: int, parts: int, limit: float, recut: bool) -> DataFrame:
    """``(batch, cut_version, max_weight, all_weight, lb, recut)``: balance of a curve partition of users × hours as events come.

    The first batch fixes a weighted cut by curve key. Each later batch adds to the cells' weights; when the imbalance passes
    ``limit`` and ``recut`` is set, a new version of the cut is made and holds from then on. Weights by cell, cuts and the log are tables
    named by batch, so a repeated batch writes the same rows again.
    """
    spark = stream.sparkSession
    root = new_path(spark, "drift")
    curve = CurveSpec.of(side)
    log: list[tuple] = []
    cuts: list[list[tuple[int, int]]] = []

    def step(batch: DataFrame, epoch: int) -> None:
        hour = F.floor((F.unix_timestamp("at") - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 3600)
        cells = batch.select(F.col("user_id").alias("block_x"), hour.alias("block_y")).groupBy("block_x", "block_y").agg(F.count("*").alias("n_active"))
        if epoch:
            cells = cells.unionByName(spark.read.parquet(f"{root}/cells-{epoch - 1}")).groupBy("block_x", "block_y").agg(F.sum("n_active").alias("n_active"))
        cells.write.mode("overwrite").parquet(f"{root}/cells-{epoch}")
        ranked = partition.curve_rank(spark.read.parquet(f"{root}/cells-{epoch}"), curve, "n_active")
        if not cuts:
            cuts.append(new_cut(ranked))
        load = weights(ranked, cuts[-1])
        lb = max(load) * parts / sum(load) - 1
        again = recut and lb > limit
        log.append((epoch, len(cuts) - 1, max(load), sum(load), lb, again))
        if again:
            cuts.append(new_cut(ranked))

    def new_cut(ranked: DataFrame) -> list[tuple[int, int]]:
        table = partition.cut_weighted(ranked, parts).groupBy("part").agg(F.min("curve_key").alias("k")).orderBy("part").collect()
        return [(r.part, r.k) for r in table]  # one row a part

    def weights(ranked: DataFrame, cut: list[tuple[int, int]]) -> list[int]:
        starts = F.broadcast(spark.createDataFrame([(p, k, cut[i + 1][1] if i + 1 < len(cut) else side * side) for i, (p, k) in enumerate([(cut[0][0], 0), *cut[1:]])], "part int, lo bigint, hi bigint"))
        rows = ranked.join(starts, (F.col("curve_key") >= F.col("lo")) & (F.col("curve_key") < F.col("hi"))).groupBy("part").agg(F.sum("n_active").alias("w")).collect()
        return [r.w for r in rows]

    each_batch(stream, step)
    return spark.createDataFrame(log, "batch int, cut_version int, max_weight bigint, all_weight bigint, lb double, recut boolean")
