"""Corpus preparation in five stages, each a call of one operator on all that the stage before it kept.

Every stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; between stages the result is
written as Parquet and reread. All but the last return the columns of ``documents``. Rows with
a null or repeated id are decided each by itself, behind all rows with an id of their own; empty and very long texts and extra
columns are handled as the operators say; an empty table passes through as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.llm import bpe, decontaminate, langid, line_dedup, queries, simhash
from curvemesh.llm.common import Scratch, broadcast_if, shrink_heaps

#: A text whose own profile is nearer to no language than this is no prose in any of them.
MIN_SCORE = 0.05
BROADCAST_ROWS = 1_000_000
ROW = "__row"


def own_keys(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """``docs`` with a key of its own for each row: the id where no other row has it.

    Rows without an id, or with one that is repeated, are numbered behind the largest id. Such numbers depend on how the table is
    read, so they are written before anything is decided by them.
    Every stage but the last begins here, so the heaps that the stage before has filled are given back first.
    """
    shrink_heaps(spark)
    scratch = Scratch(spark, "pipeline")
    own = docs["doc_id"].cast("bigint")
    counts = scratch.keep(docs.groupBy(own.alias("shared")).count().filter("shared is null or count > 1"), "shared")
    if counts.isEmpty():
        return docs.select("*", own.alias(ROW))
    top = docs.agg(F.max(own).alias("top")).first().top or 0
    shared = broadcast_if(counts.filter("shared is not null").select("shared"), BROADCAST_ROWS)
    fresh = F.lit(max(top, 0) + 1) + F.monotonically_increasing_id()
    key = F.when(own.isNotNull() & F.col("shared").isNull(), own).otherwise(fresh)
    return scratch.keep(docs.join(shared, own == F.col("shared"), "left").select(*[docs[c] for c in docs.columns], key.alias(ROW)), "rows")


def drop_rows(rows: DataFrame, gone: DataFrame) -> DataFrame:
    """``rows`` without those whose key is in ``gone(gone)``, and without the key."""
    return rows.join(broadcast_if(gone, BROADCAST_ROWS), rows[ROW] == gone["gone"], "left_anti").drop(ROW)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a recognised language stay; texts that are null, have no letters or fit no profile go."""
    rows = own_keys(spark, docs)
    profiles = langid.learn_profiles(rows.filter(~langid.held_out(ROW)))
    found = Scratch(spark, "pipeline").keep(langid.identify(rows, profiles, id_col=ROW), "languages")
    good = (F.col("lang_pred") != langid.UNKNOWN) & (F.col("score") >= MIN_SCORE)
    return drop_rows(rows, found.filter(~F.coalesce(good, F.lit(False))).select(F.col("doc_id").alias("gone")))


def line_deduplication(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go, and documents of which nothing but white space is left; ``n_chars`` follows the text."""
    kept = line_dedup.deduplicate(own_keys(spark, docs), id_col=ROW).drop(ROW)
    if "n_chars" in kept.columns:
        size = F.length("text").cast(kept.schema["n_chars"].dataType)
        kept = kept.select(*[size.alias(c) if c == "n_chars" else F.col(c) for c in kept.columns])
    return kept.filter(F.col("text").isNotNull() & F.col("text").rlike(r"[^\x20\x09-\x0D]"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each SimHash component stays: that with the smallest id, and one without an id of its own only where all are so."""
    rows = own_keys(spark, docs)
    found = Scratch(spark, "pipeline").keep(simhash.near_duplicates(rows, id_col=ROW), "components")
    return drop_rows(rows, found.filter("doc_id <> component_id").select(F.col("doc_id").alias("gone")))


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    rows = own_keys(spark, docs)
    hits = decontaminate.matches(rows, queries.table(spark, sf_dir, "benchmark"), id_col=ROW)
    return drop_rows(rows, Scratch(spark, "pipeline").keep(hits.select(F.col("doc_id").alias("gone")).distinct(), "leaks"))


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is kept, encoded and decoded."""
    shrink_heaps(spark)
    path, pattern = queries.vocabulary()
    return bpe.encode_documents(docs, path, pattern, keep_ids=False)


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_deduplication),
    ("simhash_near_dedup", near_duplicates),
    ("benchmark_decontamination", benchmark_decontamination),
    ("byte_bpe", byte_bpe),
]

#: Stages score profiles, fingerprints and byte pairs, which SQL can't say.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    scratch = Scratch(spark, "pipeline")
    docs = queries.table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = scratch.keep(docs, name)
    return docs
