"""Quality filter by perplexity under a modified Kneser-Ney model of trusted text.

Words keep their case and punctuation, which tell junk from prose. The model learns from trusted documents but for one fold; the perplexities of that fold, which
the model hasn't seen, give each language its threshold: a high quantile.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.llm import kneser_ney
from curvemesh.llm.common import Scratch, broadcast_if

QUANTILE = 0.99
LABEL_ROWS = 2_000_000
FOLDS = 5
ROUNDS = 3


def perplexities(docs: DataFrame, trusted_ids: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", quantile: float = QUANTILE,
                 label_rows: int = LABEL_ROWS, vocab_size: int = kneser_ney.VOCAB, local_bigrams: int = kneser_ney.LOCAL_BIGRAMS) -> DataFrame:
    """``(doc_id, lang, n_words, perplexity, threshold, kept)`` for every row.

    ``trusted_ids(doc_id)`` marks trusted documents; it is broadcast up to
    ``label_rows`` rows and joined by shuffle beyond. ``kept`` is true where the
    perplexity is at most the language's threshold. A text without words has a null
    perplexity and isn't kept. A language (null is one) without held-out trusted texts takes the
    quantile of all held-out texts; without any, everything with words is kept. Repeated
    rows each get a row; other columns are not read. All trained words are modelled; those
    beyond the ``vocab_size`` most frequent are held in tables.
    """
    scratch = Scratch(docs.sparkSession, "quality")
    fold = F.crc32(F.concat(F.lit("fold"), F.col("doc_id").cast("string")).cast("binary")) % FOLDS
    base = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    ids = trusted_ids.select(F.col("doc_id").cast("bigint").alias("tid")).filter("tid is not null").distinct()
    marked = base.join(broadcast_if(ids, label_rows), F.col("doc_id") == F.col("tid"), "left_semi")
    model = kneser_ney.train(marked.filter(fold != 0).select("text", F.lit(0).alias("cls")), 1, scratch, vocab_size, fold=False)
    scored = kneser_ney.score(base, model, [1.0], scratch, carry=("lang",), local_bigrams=local_bigrams, rounds=ROUNDS, last=True)
    scored = scratch.keep(scored.withColumn("perplexity", F.when(F.col("n_words") > 0, F.exp(-F.col("log_sum") / F.col("n_words")))), "scored")
    held = scored.filter((fold == 0) & F.col("perplexity").isNotNull()).join(broadcast_if(ids, label_rows), F.col("doc_id") == F.col("tid"), "left_semi")
    by_lang = held.groupBy(F.col("lang").alias("lang_")).agg(F.percentile_approx("perplexity", quantile, 10000).alias("own"))
    overall = held.agg(F.percentile_approx("perplexity", quantile, 10000).alias("common"))
    out = scored.join(by_lang, F.col("lang").eqNullSafe(F.col("lang_")), "left").crossJoin(F.broadcast(overall))
    threshold = F.coalesce("own", "common", F.lit(float("inf")))
    return out.select("doc_id", "lang", "n_words", "perplexity", threshold.alias("threshold"), (F.coalesce(F.col("perplexity") <= threshold, F.lit(False))).alias("kept"))
