"""Streaming queries over events; each drained stream must equal its batch twin."""

from __future__ import annotations

from pyspark.sql import functions as F

from curvemesh.operators import partition
from curvemesh.plans import mesh_queries
from curvemesh.scratch import new_path
from curvemesh.sources.tables import table
from curvemesh.streaming import stateful, windows

QUERIES: dict = {}
ORACLES: dict = {}


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def stream(spark, sf):
    return windows.read(spark, f"{sf}/events.parquet")


def three_files(spark, sf):
    """Events split by id in three files, read one a trigger."""
    at = new_path(spark, "events")
    e = table(spark, sf, "events").withColumn("third", F.col("event_id") % 3)
    for k in range(3):
        e.filter(F.col("third") == k).drop("third").coalesce(1).write.parquet(f"{at}/{k}")
    source = spark.readStream.schema(windows.SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(at)
    return source.withColumn("at", F.col("ts").cast("timestamp"))


def day(c):
    return F.date_format(c, "yyyy-MM-dd")


query("stream_ingest", "select event_id, user_id from events")(lambda s, sf: windows.drain(stream(s, sf).select("event_id", "user_id"), "append"))
query("stream_tumbling", "select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, event_type, count(*) as n from events group by 1, 2")(
    lambda s, sf: windows.drain(windows.tumbling(stream(s, sf)), "complete").select(day("start").alias("day"), "event_type", "n"))
query("stream_sliding", "select strftime(date_trunc('day', ts) - to_days(cast(i as int)), '%Y-%m-%d') as day, event_type, count(*) as n from events, range(2) t(i) group by 1, 2")(
    lambda s, sf: windows.drain(windows.sliding(stream(s, sf)), "complete").select(day("start").alias("day"), "event_type", "n"))
query("stream_session", "with g as (select user_id, ts, case when ts < lag(ts) over w + interval 6 hours then 0 else 1 end as b from events window w as (partition by user_id order by ts, event_id)), s as (select user_id, sum(b) over (partition by user_id order by ts rows unbounded preceding) as k from g), c as (select user_id, k, count(*) as n from s group by 1, 2) select user_id, count(*) as n_sessions, max(n) as longest from c group by 1")(
    lambda s, sf: windows.drain(windows.sessions(stream(s, sf)), "complete").groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n").alias("longest")))


@query("stream_dedup", "select event_id from events")
def stream_dedup(spark, sf):
    """Every event twice; each id passes once."""
    twice = stream(spark, sf).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("at", "1 day")
    return windows.drain(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "append")


@query("stream_late")
def stream_late(spark, sf):
    """Daily counts with a watermark of one hour, over three interleaved files; what comes too late is left out."""
    late = windows.tumbling(three_files(spark, sf).withWatermark("at", "1 hour"))
    return windows.drain(late, "append").select(day("start").alias("day"), "event_type", "n")


@query("stream_static_parts", "select user_id // 10 as part, count(*) as n from events group by 1")
def stream_static_parts(spark, sf):
    """A stream joined with a static table of parts (one row a part range, broadcast)."""
    top = table(spark, sf, "events").agg(F.max("user_id").alias("top")).first().top or 0
    parts = spark.range(0, top // 10 + 1).select(F.col("id").alias("part"), (F.col("id") * 10).alias("lo"))
    joined = stream(spark, sf).withColumn("lo_", F.floor(F.col("user_id") / 10) * 10).join(parts, F.col("lo_") == F.col("lo"))
    return windows.drain(joined.groupBy("part").agg(F.count("*").alias("n")), "complete")


@query("stream_interval_join", "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and a.event_type = (select min(event_type) from events) and b.event_type = (select max(event_type) from events) and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour")
def stream_interval_join(spark, sf):
    """Events of one type followed by another of the same user within an hour, both sides streams."""
    lo, hi = table(spark, sf, "events").agg(F.min("event_type"), F.max("event_type")).first()
    a = stream(spark, sf).filter(F.col("event_type") == lo).select(F.col("event_id").alias("click"), F.col("user_id").alias("ua"), F.col("at").alias("ta")).withWatermark("ta", "1 hour")
    b = stream(spark, sf).filter(F.col("event_type") == hi).select(F.col("event_id").alias("purchase"), F.col("user_id").alias("ub"), F.col("at").alias("tb")).withWatermark("tb", "1 hour")
    near = a.join(b, F.expr("ua = ub and tb >= ta and tb <= ta + interval 1 hour"))
    return windows.drain(near.select("click", "purchase"), "append")


@query("stream_recovery", "select event_type, count(*) as n from events group by 1")
def stream_recovery(spark, sf):
    """The same query started twice on one checkpoint: the second start finds nothing new."""
    at, out = new_path(spark, "checkpoint"), new_path(spark, "recovered")
    for _ in range(2):
        three_files_once(spark, sf, at, out)
    return spark.read.parquet(out).groupBy("event_type").agg(F.count("*").alias("n"))


def three_files_once(spark, sf, at, out):
    stream(spark, sf).select("event_type", "event_id").writeStream.format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()


def drift_side(spark, sf):
    return partition.covering_side(mesh_queries.QUERIES["mesh_events"](spark, sf), 720)


@query("stream_drift")
def stream_drift(spark, sf):
    return windows.drift(three_files(spark, sf), drift_side(spark, sf), 8, 0.2, recut=False)


@query("stream_recut")
def stream_recut(spark, sf):
    return windows.drift(three_files(spark, sf), drift_side(spark, sf), 8, 0.0, recut=True)


@query("stream_load", "select user_id // 10 as part, count(*) as load, count(*) > 700 as over from events group by 1")
def stream_load(spark, sf):
    """Stateful running load of each part; the last update is the total."""
    out = new_path(spark, "load")
    state = stateful.running_load(three_files(spark, sf), 700)
    state.writeStream.outputMode("update").foreachBatch(lambda batch, epoch: batch.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")).option("checkpointLocation", new_path(spark, "checkpoint")).trigger(availableNow=True).start().awaitTermination()
    last = spark.read.parquet(out).groupBy("part").agg(F.max("load").alias("load"))
    return last.select("part", "load", (F.col("load") > 700).alias("over"))

