"""Shared helpers: scratch tables in the cluster's shared folder, size-checked broadcasts."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """Folder that every executor and the driver see.

    Read from ``spark.checkpoint.dir``; a folder of our own is made only where the
    session has none, which is the case in local tests.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="curvemesh-shared-")
    return found.rstrip("/")


_LOCAL: dict[str, str] = {}


def scratch_root(spark: SparkSession) -> str:
    """One scratch folder per Spark application below the shared folder."""
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        _LOCAL[app] = f"{shared_dir(spark)}/curvemesh-{app}"
    return _LOCAL[app]


class Scratch:
    """Durable intermediate tables: lineage is cut by a written Parquet table, so a
    lost executor costs a task and never a result."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"
        self.n = 0

    def path(self, name: str) -> str:
        self.n += 1
        return f"{self.root}/{self.n:03d}-{name}"

    def keep(self, df: DataFrame, name: str, **options: str) -> DataFrame:
        """Write ``df`` and return the reread table (with the same schema, so that
        an empty result works too)."""
        at = self.path(name)
        df.write.mode("overwrite").options(**options).parquet(at)
        out = self.spark.read.schema(df.schema).parquet(at)
        out._curvemesh_path = at
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Delete tables that nothing reads any more."""
        jvm = self.spark.sparkContext._jvm
        for df in frames:
            at = getattr(df, "_curvemesh_path", None)
            if at:
                path = jvm.org.apache.hadoop.fs.Path(at)
                path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Have the driver collect garbage now: Spark then removes the shuffle files of finished jobs that no frame refers to any more, which
    it would do only at the next collection, up to half an hour later."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def shrink_heaps(spark: SparkSession) -> None:
    """Have the executors collect garbage now, after finished work is released. Their heaps stay at the largest size reached otherwise,
    beside the Python workers that the next stage fills. Tasks are dealt by Spark, so an executor may be left out; nothing depends on it."""
    release(spark)
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.expr("reflect('java.lang.System', 'gc')").alias("done")).write.format("noop").mode("overwrite").save()


def broadcast_if(df: DataFrame, max_rows: int) -> DataFrame:
    """Hint a broadcast only if ``df`` has at most ``max_rows`` rows; beyond that the
    join stays a shuffle join."""
    return F.broadcast(df) if df.limit(max_rows + 1).count() <= max_rows else df


def empty(spark: SparkSession, ddl: str) -> DataFrame:
    return spark.createDataFrame([], ddl)
