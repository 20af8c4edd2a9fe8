"""Delta-maintained token counts by source, language and tokenizer version.

A batch of changes is a table of signed rows: +1 for an inserted document, -1 for a
deleted one, and both (old count out, new count in) for a revised one. A batch is
summed to one delta a key and written below its own id; totals are the sum of the
committed deltas. A batch id is committed at most once: the data goes to a staging
folder that is renamed in one step, and an id that is there already is skipped, so
replays after a crash change nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KEYS = ("source", "lang", "tokenizer_version")
SCHEMA = "source string, lang string, tokenizer_version string, n_docs bigint, n_tokens bigint"
#: Patterns of one token for the counters that run in the JVM.
COUNTERS = {"words-v1": r"[^\x20\x09-\x0D]+", "pieces-v2": r"[A-Za-z0-9]+|[^A-Za-z0-9\x20\x09-\x0D]"}


def token_count(text: Column, version: str) -> Column:
    """Tokens of a text under a counter of ``COUNTERS``; null counts as empty."""
    return F.coalesce(F.regexp_count(text, F.lit(COUNTERS[version])), F.lit(0)).cast("bigint")


def changes(docs: DataFrame, sign: int, version: str, text_col: str = "text") -> DataFrame:
    """Signed rows of ``docs(source, lang, text)`` under one tokenizer version."""
    return docs.select("source", "lang", F.lit(version).alias("tokenizer_version"), F.lit(sign).cast("bigint").alias("n_docs"), (token_count(F.col(text_col), version) * sign).alias("n_tokens"))


def revisions(docs: DataFrame, old: str, new: str, text_col: str = "text") -> DataFrame:
    """Both halves of a revised count, from one scan."""
    halves = F.array(*[F.struct(F.lit(v).alias("tokenizer_version"), F.lit(s).cast("bigint").alias("n_docs"), (token_count(F.col(text_col), v) * s).alias("n_tokens")) for v, s in ((old, -1), (new, 1))])
    return docs.select("source", "lang", F.inline(halves))


class RollupStore:
    """Committed deltas below one folder of a shared file system."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path(self.root))

    def committed(self, batch_id: str) -> bool:
        return self._fs.exists(self._path(f"{self.root}/batch={batch_id}"))

    def apply(self, batch_id: str, signed: DataFrame) -> bool:
        """Commit one batch; False if it was committed before, then nothing is computed."""
        if not batch_id or any(c in batch_id for c in "/= "):
            raise ValueError(f"unusable batch id {batch_id!r}")
        if self.committed(batch_id):
            return False
        staged = f"{self.root}/_staged-{batch_id}"
        delta = signed.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        delta.filter("n_docs <> 0 or n_tokens <> 0").write.mode("overwrite").parquet(staged)
        return bool(self._fs.rename(self._path(staged), self._path(f"{self.root}/batch={batch_id}")))

    def totals(self) -> DataFrame:
        """``source, lang, tokenizer_version, n_docs, n_tokens`` over all commits; keys that cancel out are absent."""
        if not any(s.getPath().getName().startswith("batch=") for s in self._fs.listStatus(self._path(self.root))):
            return self.spark.createDataFrame([], SCHEMA)
        deltas = self.spark.read.schema(SCHEMA).parquet(f"{self.root}/batch=*")
        sums = deltas.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        return sums.filter("n_docs <> 0 or n_tokens <> 0")


def maintain(docs: DataFrame, root: str) -> DataFrame:
    """The whole life of the store on one table: insert all documents, delete the
    withdrawn ones, revise the rest to a new tokenizer, and replay one batch.

    Withdrawn are documents with ``doc_id`` divisible by 10; revised are those that
    leave 1 modulo 10. Null keys form their own group; null texts count no tokens; a null
    ``doc_id`` is inserted and never changed; repeated rows count each; other columns are not read.
    """
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "source", "lang", "text")
    store = RollupStore(docs.sparkSession, root)
    store.apply("insert", changes(rows, 1, "words-v1"))
    store.apply("delete", changes(rows.filter("doc_id % 10 = 0"), -1, "words-v1"))
    store.apply("revise", revisions(rows.filter("doc_id % 10 = 1"), "words-v1", "pieces-v2"))
    store.apply("delete", changes(rows.filter("doc_id % 10 = 0"), -1, "words-v1"))
    return store.totals()
