"""Toxicity score from two class-conditional Kneser-Ney models.

Toxic and ordinary labelled texts each get a bigram model; both back off to the same
continuation counts, so an expression that is rare in a class weighs as in all labelled text. The
length-normalised log ratio becomes a score by a logistic curve fitted on a fold of the labelled rows
that the models haven't seen, placed so that the decision threshold is the one that
separates that fold best.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.llm import kneser_ney
from curvemesh.llm.common import Scratch, broadcast_if

THRESHOLD = 0.7
LABEL_ROWS = 2_000_000
CALIBRATION_ROWS = 100_000
FOLDS = 5
GATE = 20.0  # G statistic at which a difference between the classes is hardly chance, though millions of expressions are tested (both tests must pass)


def calibrate(x: np.ndarray, y: np.ndarray, threshold: float = THRESHOLD) -> tuple[float, float]:
    """Slope and centre of the curve ``1 / (1 + exp(-slope * (x - centre)))``.

    The value ``threshold`` lies at the cut with the best F1 on ``(x, y)``; the slope makes the two classes' mean distance
    from the cut four logits. With one class only, the cut is 0.
    """
    if not len(x) or y.min() == y.max():
        return 4.0, math.log(threshold / (1 - threshold))
    order = np.argsort(-x, kind="stable")
    xs, ys = x[order], y[order]
    hits = np.cumsum(ys)
    f1 = 2 * hits / (np.arange(1, len(ys) + 1) + ys.sum())
    f1[:-1][xs[:-1] == xs[1:]] = -1
    best = int(np.argmax(f1))
    cut = xs[best] if best + 1 == len(xs) else 0.5 * xs[best] + 0.5 * xs[best + 1]
    spread = max(1e-6, 0.5 * abs(x[y == 1].mean() - x[y == 0].mean()))
    slope = 4.0 / spread
    return slope, cut - math.log(threshold / (1 - threshold)) / slope


def scores(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_rows: int = LABEL_ROWS, calibration_rows: int = CALIBRATION_ROWS,
           vocab_size: int = kneser_ney.VOCAB, local_bigrams: int = kneser_ney.LOCAL_BIGRAMS) -> DataFrame:
    """``(doc_id, n_words, log_ratio, score, predicted)`` for every row.

    ``labels(doc_id, toxic)`` holds the rows to learn from; null or other values than 0 and 1
    are ignored, a document labelled both ways counts as toxic. Labels are broadcast up to
    ``label_rows`` rows and joined by shuffle beyond; the curve is fitted on at most
    ``calibration_rows`` held-back rows, taken by hash. A text without words has log ratio 0.
    Without labels all log ratios are 0. Other columns are not read. All words of labelled texts are
    modelled; those beyond the ``vocab_size`` most frequent are held in tables.
    """
    scratch = Scratch(docs.sparkSession, "toxicity")
    base = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))
    marks = labels.select(F.col("doc_id").cast("bigint").alias("tid"), F.col("toxic").cast("int").alias("cls")).filter("tid is not null and cls in (0, 1)").groupBy("tid").agg(F.max("cls").alias("cls"))
    marks = broadcast_if(scratch.keep(marks, "labels"), label_rows)
    fold = F.crc32(F.concat(F.lit("fold"), F.col("doc_id").cast("string")).cast("binary")) % FOLDS
    learned = base.join(marks, F.col("doc_id") == F.col("tid")).filter(fold != 0).select("text", "cls")
    model = kneser_ney.train(learned, 2, scratch, vocab_size, gate=GATE)
    scored = kneser_ney.score(base, model, [-1.0, 1.0], scratch, local_bigrams=local_bigrams)
    ratio = F.when(F.col("n_words") > 0, F.col("log_sum") / F.col("n_words")).otherwise(F.lit(0.0))
    scored = scratch.keep(scored.select("doc_id", "n_words", ratio.alias("log_ratio")), "scored")
    held = scored.join(marks, F.col("doc_id") == F.col("tid")).filter((fold == 0) & (F.col("n_words") > 0))
    sample = held.orderBy(F.xxhash64("doc_id"), "doc_id", "log_ratio").limit(calibration_rows).select("log_ratio", "cls").toArrow()
    slope, centre = calibrate(sample.column("log_ratio").to_numpy(), sample.column("cls").to_numpy())
    value = F.lit(1.0) / (F.lit(1.0) + F.exp(F.greatest(F.lit(-700.0), F.least(F.lit(700.0), F.lit(-slope) * (F.col("log_ratio") - F.lit(centre))))))
    return scored.withColumn("score", value).withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
