"""Queries of the ten operators over the project tables, with SQL twins where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.llm import bpe, decontaminate, langid, line_dedup, lsh_forest, quality_lm, simhash, token_rollup, toxicity, warc
from curvemesh.llm.common import Scratch

#: Path of the public vocabulary; any file of this form serves.
VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vocabulary() -> tuple[str, str]:
    from curvemesh import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids and decoded bytes of every document, as digests."""
    path, pattern = vocabulary()
    return bpe.encode_documents(table(spark, sf_dir, "documents"), path, pattern, keep_ids=False)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document, by profiles of the documents that aren't held out."""
    docs = table(spark, sf_dir, "documents")
    profiles = langid.learn_profiles(docs.filter(~langid.held_out()))
    found = langid.identify(docs, profiles)
    return found.select("doc_id", langid.held_out().alias("held_out"), "lang_pred", "score")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines and removed lines of every document."""
    docs = table(spark, sf_dir, "documents")
    gone = line_dedup.removed_lines(docs).select(F.col("doc_id").alias("gone_id"), "removed")
    sizes = docs.select("doc_id", F.coalesce(F.size(F.split("text", "\n")), F.lit(0)).cast("bigint").alias("n_lines"))
    joined = sizes.join(gone, F.col("doc_id").eqNullSafe(F.col("gone_id")), "left")
    return joined.select("doc_id", "n_lines", F.coalesce(F.size("removed"), F.lit(0)).cast("bigint").alias("n_removed"), F.coalesce(F.array_join("removed", ","), F.lit("")).alias("removed_lines"))


#: All pairs of lines, thinned by the length filter and a parity signature of DuckDB's own hash.
OP3_SQL = r"""
with line as (
  select doc_id, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) - 1 as l from documents where text is not null
), word as (
  select doc_id, l, list_sort(list_distinct(list_filter(string_split_regex(lower(line), '[	- ]+'), lambda x: x <> ''))) as s from line
), one as (
  select s, min((doc_id, l)) as at, len(s) as n,
         list_reduce(list_transform(s, lambda x: cast(1 as ubigint) << cast(hash(x) % 63 as int)), lambda x, y: xor(x, y)) as sig
  from word where len(s) > 0 group by s
), near as (
  select distinct b.s as s from one a join one b
    on a.at < b.at and 5 * least(a.n, b.n) >= 4 * greatest(a.n, b.n)
   and bit_count(xor(a.sig, b.sig)) <= a.n + b.n - 2 * ((4 * (a.n + b.n) + 8) // 9)
  where 5 * len(list_intersect(a.s, b.s)) >= 4 * (a.n + b.n - len(list_intersect(a.s, b.s)))
), gone as (
  select w.doc_id, w.l from word w join one o on w.s = o.s left join near n on n.s = w.s
  where n.s is not null or (w.doc_id, w.l) > o.at
), by_doc as (
  select doc_id, count(*) as n, string_agg(l, ',' order by l) as ls from (select distinct doc_id, l from gone) group by doc_id
)
select d.doc_id, cast(coalesce(len(string_split(text, chr(10))), 0) as bigint) as n_lines,
       cast(coalesce(g.n, 0) as bigint) as n_removed, coalesce(g.ls, '') as removed_lines
from documents d left join by_doc g on d.doc_id = g.doc_id
"""


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document, learned from the labels that aren't held out."""
    away = langid.held_out(folds=3, fold=1)
    found = toxicity.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").filter(~away))
    return found.select("doc_id", away.alias("held_out"), "score", "predicted", "n_words", "log_ratio")


def op5_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nearest of every vector whose id is divisible by 100."""
    rows = table(spark, sf_dir, "embeddings")
    return lsh_forest.nearest(rows, rows.filter("vec_id % 100 = 0"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page through a monolithic archive, the normaliser and the reader."""
    return warc.archive_pages(table(spark, sf_dir, "pages"))


OP6_SQL = """
with p as (
  select page_id, coalesce(html, '') as html, octet_length(encode(coalesce(html, ''))) as payload_bytes, sha1(coalesce(html, '')) as payload_digest
  from pages
), last as (
  select payload_digest as d, max(page_id) as last_id from p where payload_bytes >= 1000 group by 1 having count(*) > 1
)
select page_id, cast(payload_bytes as bigint) as payload_bytes, payload_digest,
       case when page_id < last_id then 'revisit' else 'response' end as record_type,
       case when page_id < last_id then last_id end as refers_to
from p left join last on payload_digest = d
"""


def op7_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals after inserts, deletes, revisions and a replay over all documents."""
    return token_rollup.maintain(table(spark, sf_dir, "documents"), Scratch(spark, "rollup").path("store"))


OP7_SQL = r"""
with d as (
  select source, lang, case when doc_id % 10 = 1 then 'pieces-v2' else 'words-v1' end as tokenizer_version,
         len(regexp_extract_all(coalesce(text, ''), case when doc_id % 10 = 1 then '[A-Za-z0-9]+|[^A-Za-z0-9\x20\x09-\x0D]' else '[^\x20\x09-\x0D]+' end)) as n
  from documents where coalesce(doc_id % 10, -1) <> 0
)
select source, lang, tokenizer_version, count(*) as n_docs, cast(sum(n) as bigint) as n_tokens from d group by 1, 2, 3
"""


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item within its edit budget, with the item."""
    return decontaminate.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_quality_perplexity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Perplexity, threshold and verdict of every document; trusted text has quality 1."""
    trusted = table(spark, sf_dir, "labels").filter("quality = 1")
    return quality_lm.perplexities(table(spark, sf_dir, "documents"), trusted)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_language_id": op2_language_id,
    "op3_line_dedup": op3_line_dedup,
    "op4_toxicity": op4_toxicity,
    "op5_prefix_forest": op5_prefix_forest,
    "op6_warc": op6_warc,
    "op7_token_rollup": op7_token_rollup,
    "op8_simhash": op8_simhash,
    "op9_decontaminate": op9_decontaminate,
    "op10_quality_perplexity": op10_quality_perplexity,
}
ORACLES: dict[str, str] = {"op3_line_dedup": OP3_SQL, "op6_warc": OP6_SQL, "op7_token_rollup": OP7_SQL}
