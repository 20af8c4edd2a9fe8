"""Language identification by rank-order profiles of character n-grams.

A profile lists the most frequent n-grams (orders 1 to 3) of a language by rank. A
document's own most frequent n-grams are compared with each profile by the
out-of-place distance: the difference of the ranks, or the profile length for an
n-gram that the profile lacks. The nearest profile wins.

Texts are lower-cased, everything but letters becomes a word border, and words are
padded with one border on each side. An n-gram of up to three code points is packed
in one 63-bit integer.
"""

from __future__ import annotations

import sys
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

PROFILE = 400
ORDERS = 3  # at most 3: an n-gram must fit in 63 bits
UNKNOWN = "und"
MAX_LANGUAGES = 1000
_SHIFT = 21
_BORDER = np.uint64(1)
_CHUNK = 1 << 20


@lru_cache(maxsize=1)
def _fold() -> np.ndarray:
    """Code point -> lower-case letter, or 0 where it is no letter (built from the
    character database, once a worker). Letters whose lower case is several
    characters stay as they are."""
    out = np.zeros(sys.maxunicode + 1, dtype=np.uint32)
    for i in range(sys.maxunicode + 1):
        c = chr(i)
        if c.isalpha():
            low = c.lower()
            out[i] = ord(low) if len(low) == 1 else i
    return out


def letters(text: str) -> np.ndarray:
    """Folded code points with single ones (no letter has that code) as word borders,
    first and last included; empty if there is no letter."""
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    folded = _fold()[raw]
    if not folded.any():
        return folded[:0]
    zero = folded == 0
    keep = np.ones(len(folded), dtype=bool)
    keep[1:] = ~(zero[1:] & zero[:-1])
    out = np.concatenate(([0], folded[keep], [0])).astype(np.uint64)
    out[out == 0] = _BORDER
    return out[(1 if out[1] == _BORDER else 0) : (len(out) - 1 if out[-2] == _BORDER else len(out))]


def count_ngrams(codes: np.ndarray, orders: int = ORDERS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct packed n-grams and their counts. Grams of borders alone don't count,
    nor do grams with a border inside (they would join two words)."""
    grams = [codes[codes > _BORDER]]
    packed = codes
    for n in range(2, orders + 1):
        packed = (packed[:-1] << np.uint64(_SHIFT)) | codes[n - 1 :]
        if n == 2:
            grams.append(packed[(codes[1:] > _BORDER) | (codes[:-1] > _BORDER)])
            continue
        inner = np.ones(len(packed), dtype=bool)
        for k in range(1, n - 1):
            inner &= codes[k : k + len(packed)] > _BORDER
        grams.append(packed[inner])
    every = np.concatenate(grams)
    every.sort()
    first = np.concatenate(([True], every[1:] != every[:-1])) if len(every) else np.zeros(0, dtype=bool)
    at = np.flatnonzero(first)
    return every[at], np.diff(np.append(at, len(every)))


def ranked(grams: np.ndarray, counts: np.ndarray, size: int) -> np.ndarray:
    """The ``size`` most frequent n-grams, most frequent first, ties to the smaller code."""
    if len(grams) > size:
        least = np.partition(counts, len(counts) - size)[len(counts) - size]
        keep = counts >= least
        grams, counts = grams[keep], counts[keep]
    return grams[np.lexsort((grams, -counts))][:size]


def learn_profiles(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", size: int = PROFILE, orders: int = ORDERS) -> dict[str, list[int]]:
    """Language -> its ranked packed n-grams, from every row with a text and a language.

    Counts are summed inside each task before the shuffle, so a task sends each
    (language, n-gram) at most once a batch group. What comes to the driver is
    ``size`` numbers for each language; more than ``MAX_LANGUAGES`` languages raise.
    """

    def run(batches):
        held: dict[str, list] = {}

        def merged(parts):
            g, c = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
            u, inv = np.unique(g, return_inverse=True)
            return u, np.bincount(inv, weights=c).astype(np.int64)

        waiting: dict[str, list[np.ndarray]] = {}

        def count(lang):
            group = waiting.pop(lang)
            held[lang] = [merged([*held.get(lang, []), count_ngrams(np.concatenate(group), orders)])]

        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                codes = letters(text.as_py())
                if len(codes):
                    waiting.setdefault(lang, []).append(codes)
                    if sum(map(len, waiting[lang])) >= _CHUNK or len(waiting[lang]) >= 2048:
                        count(lang)
        for lang in list(waiting):
            count(lang)
        for lang, parts in held.items():
            g, c = merged(parts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g)), pa.array(g.astype(np.int64)), pa.array(c)], names=["lang", "gram", "n"])

    rows = docs.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).filter("lang is not null and text is not null")
    totals = rows.mapInArrow(run, "lang string, gram bigint, n bigint").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    top = Window.partitionBy("lang").orderBy(F.desc("n"), "gram")
    kept = totals.withColumn("rank", F.row_number().over(top)).filter(F.col("rank") <= size)
    found = kept.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("rank", "gram"))).alias("grams")).limit(MAX_LANGUAGES + 1).collect()
    if len(found) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    return {r.lang: [g.gram for g in r.grams] for r in sorted(found, key=lambda r: r.lang)}


class ProfileIndex:
    """All profiles side by side: one row a distinct n-gram, one column a language."""

    def __init__(self, profiles: dict[str, list[int]], size: int, orders: int):
        self.langs, self.size, self.orders = sorted(profiles), size, orders
        self.grams = np.unique(np.array([g for p in profiles.values() for g in p], dtype=np.uint64))
        self.rank = np.full((len(self.grams) + 1, len(self.langs)), -1, dtype=np.int32)  # last row: in no profile
        for k, lang in enumerate(self.langs):
            own = np.array(profiles[lang], dtype=np.uint64)
            self.rank[np.searchsorted(self.grams, own), k] = np.arange(len(own))

    def classify(self, text: str | None) -> tuple[str, float]:
        """Language and score; the score is 1 minus the share of the largest possible
        distance, so 1 is an equal profile and 0 one without a common n-gram."""
        codes = letters(text or "")
        if not len(codes) or not self.langs:
            return UNKNOWN, 0.0
        own = ranked(*count_ngrams(codes, self.orders), self.size)
        at = np.searchsorted(self.grams, own)
        at[at == len(self.grams)] = 0
        at = np.where(self.grams[at] == own, at, len(self.grams))
        theirs = self.rank[at]
        away = np.where(theirs < 0, self.size, np.minimum(np.abs(theirs - np.arange(len(own))[:, None]), self.size)).sum(0)
        best = int(np.argmin(away))
        return self.langs[best], float(1.0 - away[best] / (self.size * len(own)))


def identify(docs: DataFrame, profiles: dict[str, list[int]], id_col: str = "doc_id", text_col: str = "text", size: int = PROFILE, orders: int = ORDERS) -> DataFrame:
    """``(doc_id, lang_pred, score)`` for every row.

    Only the text is read. A text that is null or has no letter gives ``und`` with
    score 0, and so does any text if there is no profile. Equal distances go to the
    language that sorts first.
    """
    index = ProfileIndex(profiles, size, orders)

    def run(batches):
        for batch in batches:
            got = [index.classify(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=["doc_id", "lang_pred", "score"])

    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id bigint, lang_pred string, score double")


def held_out(id_col: str = "doc_id", folds: int = 4, fold: int = 2):
    """True for rows kept out of learning, by the CRC-32 of the id as text."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % folds == fold
