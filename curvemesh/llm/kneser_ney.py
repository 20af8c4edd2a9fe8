"""Bigram models with modified Kneser-Ney smoothing, counted and applied at scale.

Words are runs between white space, or, folded, lower-cased runs between white space and
ASCII punctuation. The ``vocab_size`` most frequent words get integer ids, so a bigram
of two of them is one exact 64-bit key. Every other word that the texts hold keeps a code of its own, 63 bits of its hash,
and so does every bigram with such a word. How many of them there are is not bounded: what a model knows of them stays in tables.

An interpolated back-off model is a sum of table entries in log space: for a bigram
that the model has seen, ``log p(w|h)``; else ``log gamma(h) + log p(w)``. So a text
scores the sum of its per-word entries plus, for seen bigrams, a correction
``delta``. The per-word entries of the frequent words go to every task; a rare word is first scored as an unseen one, and what it
differs by is one more correction. Of the corrections only the at most ``local_bigrams`` most frequent do; the others stay
in a sharded table that the texts' bigrams are sent to. A bit map of fixed
size tells which bigrams may be in that table, so the rest is never sent. This also takes
the hot keys out of the join. What is sent is packed: one row for each shard and some hundred thousand words of text,
with the sorted bigrams as differences. Texts may be sent in several rounds, each of which meets the whole table, so that the disk holds
only one round's bigrams at once; the table is packed once, before the first.

Several classes are counted at once. Class models share their lowest level: the
continuation counts of all classes together. With a ``gate``, a class keeps mass of
its own only for words whose rates differ between the classes beyond chance (the G
statistic reaches the gate both for the contexts they continue, which copies of a text
can't raise, and for the documents they occur in, which one odd text can't) and for bigrams
with such a word that differ likewise; every rarer expression is smoothed through the
shared counts alone.
"""

from __future__ import annotations

import functools
import itertools
import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from curvemesh.llm.common import Scratch, release

VOCAB = 1 << 18
LOCAL_BIGRAMS = 3 << 20
BITMAP_LOG2 = 27
SHARD_BIGRAMS = 1 << 18
_TOKENS = 400_000
_COUNTED = 1_200_000
_PUNCTUATION = bytes(32 if (33 <= i <= 47 or 58 <= i <= 64 or 91 <= i <= 96 or 123 <= i <= 126) else i for i in range(256))
_MIX = np.uint64(0x9E3779B97F4A7C15)
_MIX_WORD = np.uint64(0xC2B2AE3D27D4EB4F)
_RARE = np.uint64(1 << 63)
_AMID, _LAST = 1 << 62, (1 << 62) + 1  # in place of a word's follower: any one, or the end of the text


def words(text: str | None, fold: bool = True) -> list[bytes]:
    if not fold:
        return (text or "").encode("utf-8", "surrogatepass").split()
    return (text or "").lower().encode("utf-8", "surrogatepass").translate(_PUNCTUATION).split()


def hashes(tokens: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh64_intdigest, tokens), dtype=np.uint64, count=len(tokens))


def _chunked(texts, fold: bool, tokens: int = _TOKENS):
    """Groups of (index, word hashes) with a bounded number of words, but for single longer texts."""
    group, held = [], 0
    for i, t in enumerate(texts):
        h = hashes(words(t.as_py(), fold))
        group.append((i, h))
        held += len(h)
        if held >= tokens:
            yield group
            group, held = [], 0
    if group:
        yield group


def mixed(c: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Negative keys of pairs of codes with a rare word among them."""
    x = c.astype(np.uint64) * _MIX + w.astype(np.uint64) * _MIX_WORD
    x = (x ^ (x >> np.uint64(32))) * _MIX
    return ((x ^ (x >> np.uint64(29))) | _RARE).view(np.int64)


@dataclass
class Vocabulary:
    """Sorted hashes of the frequent words; ids are positions, then one for unseen words and one for the start of a text.
    Every other word has a negative code."""

    known: np.ndarray
    fold: bool = True
    rare: int = 0  # how many other words the texts hold
    docs: np.ndarray | None = None  # documents that hold each id, one row a class

    @property
    def unknown(self) -> int:
        return len(self.known)

    @property
    def start(self) -> int:
        return len(self.known) + 1

    @property
    def size(self) -> int:
        return len(self.known) + 2

    def ids(self, h: np.ndarray) -> np.ndarray:
        other = (h | _RARE).view(np.int64)
        if not len(self.known):
            return other
        at = np.searchsorted(self.known, h)
        at[at == len(self.known)] = 0
        return np.where(self.known[at] == h, at, other)

    def keys(self, h: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Context and word codes and bigram keys of texts laid end to end; ``offsets`` are the starts of non-empty texts."""
        w = self.ids(h)
        c = np.empty_like(w)
        c[1:] = w[:-1]
        c[offsets] = self.start
        return c, w, np.where((c >= 0) & (w >= 0), (c << 32) | w, mixed(c, w))


def learn_vocabulary(texts: DataFrame, classes: int, scratch: Scratch, size: int = VOCAB, fold: bool = True) -> tuple[Vocabulary, DataFrame]:
    """The most frequent words of ``texts(text, cls)``, and a table of all words; counts of all rows, summed in each task first. Documents are counted only to compare classes."""
    names = [f"d{k}" for k in range(classes)] if classes > 1 else []

    def run(batches):
        for batch in batches:
            cls = batch.column(1).to_numpy(zero_copy_only=False)
            for group in _chunked(batch.column(0), fold, _COUNTED):
                u, n = np.unique(np.concatenate([h for _, h in group]), return_counts=True)
                held = np.zeros((len(names), len(u)), dtype=np.int64)
                for i, h in group if names else ():
                    held[int(cls[i]), np.searchsorted(u, np.unique(h))] += 1
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (u.view(np.int64), n.astype(np.int64), *held)], names=["word", "n", *names])

    ddl = ", ".join(f"{c} bigint" for c in ("word", "n", *names))
    counts = scratch.keep(texts.select("text", "cls").mapInArrow(run, ddl).groupBy("word").agg(F.sum("n").alias("n"), *[F.sum(d).alias(d) for d in names]), "words")
    top = counts.orderBy(F.desc("n"), "word").limit(size).toArrow()
    known = top.column("word").to_numpy().astype(np.int64).view(np.uint64)
    order = np.argsort(known)
    docs = np.array([np.append(top.column(d).to_numpy()[order], [0, 0]) for d in names], dtype=np.float64)
    return Vocabulary(known[order], fold, counts.count() - len(known), docs), counts


def count_bigrams(texts: DataFrame, vocabulary: Vocabulary, classes: int) -> DataFrame:
    """``(h, w, n0, n1, ...)`` over ``texts(text, cls)``: occurrences of each bigram of two word codes by class."""
    shipped = texts.sparkSession.sparkContext.broadcast(vocabulary)
    names = [f"n{k}" for k in range(classes)]

    def run(batches):
        v = shipped.value
        for batch in batches:
            cls = batch.column(1).to_numpy(zero_copy_only=False)
            for group in _chunked(batch.column(0), v.fold, _COUNTED):
                for k in range(classes):
                    own = [h for i, h in group if len(h) and cls[i] == k]
                    if own:
                        starts = np.cumsum([0] + [len(h) for h in own[:-1]])
                        h, w, key = v.keys(np.concatenate(own), starts)
                        _, at, n = np.unique(key, return_index=True, return_counts=True)
                        zero = np.zeros(len(n), dtype=np.int64)
                        yield pa.RecordBatch.from_arrays([pa.array(h[at]), pa.array(w[at])] + [pa.array(n.astype(np.int64) if j == k else zero) for j in range(classes)], names=["h", "w", *names])

    ddl = "h bigint, w bigint, " + ", ".join(f"{n} bigint" for n in names)
    return texts.select("text", "cls").mapInArrow(run, ddl).groupBy("h", "w").agg(*[F.sum(n).alias(n) for n in names])


def discounts(n1: float, n2: float, n3: float, n4: float) -> np.ndarray:
    """Three discounts from counts of counts; where those are too few to say, 0.5, 1 and 1.5."""
    if min(n1, n2, n3, n4) <= 0:
        return np.array([0.0, 0.5, 1.0, 1.5])
    y = n1 / (n1 + 2 * n2)
    d = np.array([0.0, 1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3])
    return np.clip(d, [0, 0.05, 0.05, 0.05], [0, 1, 2, 3])


def discounted(n: np.ndarray, d: np.ndarray) -> np.ndarray:
    return np.maximum(n - d[np.minimum(n, 3).astype(np.int64)], 0.0)


@dataclass
class Tables:
    """What a model needs for each word, for one class."""

    total: np.ndarray  # occurrences of each context
    gamma: np.ndarray  # weight left to the lower order, 1 for unseen contexts
    lower: np.ndarray  # lower-order probability of each word
    d: np.ndarray


@dataclass
class Model:
    vocabulary: Vocabulary
    tables: list[Tables]
    counts: DataFrame  # (key, n0, n1, ...) of bigrams of frequent words
    rare: DataFrame | None = None  # (key, x0, x1, ...): corrections by class of bigrams with rare words and of the words themselves

    def delta(self, keys: np.ndarray, n: list[np.ndarray], k: int) -> np.ndarray:
        """Correction of seen bigrams under class ``k``; 0 where the class hasn't seen them."""
        t, h, w = self.tables[k], keys >> 32, keys & 0xFFFFFFFF
        back = t.gamma[h] * t.lower[w]
        p = discounted(n[k], t.d) / np.maximum(t.total[h], 1) + back
        return np.where(n[k] > 0, np.log(p) - np.log(back), 0.0)


def g_statistic(x1: np.ndarray, n1: np.ndarray, x0: np.ndarray, n0: np.ndarray) -> np.ndarray:
    """Twice the log-likelihood ratio of two rates ``x1/n1`` and ``x0/n0`` against a common one."""
    p = (x1 + x0) / np.maximum(n1 + n0, 1)
    out = np.zeros(np.broadcast(x1, n1).shape)
    for x, n in ((x1, n1), (x0, n0)):
        for seen, share in ((x, p), (n - x, 1 - p)):
            expected = n * share
            out += np.where(seen > 0, seen * np.log(np.where(seen > 0, seen, 1) / np.where(expected > 0, expected, 1)), 0.0)
    return 2 * out


def cut(n, d: np.ndarray):
    """``discounted`` as an expression."""
    return F.when(n <= 0, 0.0).when(n == 1, 1 - float(d[1])).when(n == 2, 2 - float(d[2])).otherwise(n - float(d[3]))


def _spread(frame: DataFrame, column: str, own: str = "true"):
    """Sum and counts of counts of a column over rare words."""
    c = F.when(F.expr(own), F.col(column)).otherwise(0)
    return [F.coalesce(F.sum(c), F.lit(0)).alias(f"{column}_sum"), *[F.count_if(c == i).alias(f"{column}_{i}") for i in (1, 2, 3, 4)], F.count_if(c > 2).alias(f"{column}_more")]


@dataclass
class Level:
    """A distribution from continuation counts: discounted shares and what they leave to the level below."""

    d: np.ndarray
    total: float
    rest: float

    @staticmethod
    def of(a: np.ndarray, rare: dict, column: str, own: np.ndarray | None = None, rare_own: dict | None = None) -> Level:
        """From the counts of the frequent words and the ``_spread`` of the rare ones; words outside ``own`` have no mass of their own."""
        d = discounts(*[float((a == i).sum() + rare.get(f"{column}_{i}", 0)) for i in (1, 2, 3, 4)])
        total = float(a.sum() + rare.get(f"{column}_sum", 0))
        kept = discounted(a if own is None else np.where(own, a, 0.0), d).sum()
        r = rare if rare_own is None else rare_own
        if r:
            kept += r[f"{column}_sum"] - sum(d[i] * r[f"{column}_{i}"] for i in (1, 2)) - d[3] * r[f"{column}_more"]
        return Level(d, total, 1.0 - kept / total if total else 1.0)

    def at(self, a, below, own=None):
        """Probabilities of words with these counts, as an array or an expression."""
        if not self.total:
            return below
        if isinstance(a, np.ndarray):
            kept = discounted(a, self.d) / self.total
            return (kept if own is None else np.where(own, kept, 0.0)) + self.rest * below
        kept = cut(a, self.d) / self.total
        return (kept if own is None else F.when(own, kept).otherwise(0.0)) + below * self.rest


def train(texts: DataFrame, classes: int, scratch: Scratch, vocab_size: int = VOCAB, fold: bool = True, gate: float | None = None) -> Model:
    """Count ``texts(text, cls)`` with ``cls`` from 0 and estimate one model a class. A ``gate`` needs two classes.

    Words beyond the ``vocab_size`` most frequent are counted and estimated like the others, in tables; the number moves work, not results.
    """
    if gate is not None and classes != 2:
        raise ValueError("a gate compares two classes")
    vocabulary, found = learn_vocabulary(texts, classes, scratch, vocab_size, fold)
    counts = scratch.keep(count_bigrams(texts, vocabulary, classes), "bigrams")
    names = [f"n{k}" for k in range(classes)]
    size, some = vocabulary.size, vocabulary.rare > 0
    by_context = [x for n in names for x in (F.sum(n).alias(f"t_{n}"), *(F.count_if(F.col(n) == i).alias(f"c{i}_{n}") for i in (1, 2)), F.count_if(F.col(n) > 2).alias(f"c3_{n}"))]
    by_word = [*[F.count_if(F.col(n) > 0).alias(f"a_{n}") for n in names], F.count("*").alias("a")]
    left = counts.filter("h >= 0").groupBy("h").agg(*by_context).toPandas()
    right = counts.filter("w >= 0").groupBy("w").agg(*by_word).toPandas()
    spread = counts.agg(*[F.count_if(F.col(n) == i).alias(f"{n}_{i}") for n in names for i in (1, 2, 3, 4)]).first()
    rare, made = None, [found]
    if some:
        contexts = counts.filter("h < 0").groupBy(F.col("h").alias("code")).agg(*by_context)
        # every context but a text's start is a word too
        rare = counts.filter("w < 0").groupBy(F.col("w").alias("code")).agg(*by_word).join(contexts, "code", "left").na.fill(0)
        if gate is not None:
            held = found.select(F.col("word").bitwiseOR(F.lit(-(1 << 63))).alias("code"), *[f"d{k}" for k in range(classes)])
            rare = rare.join(held, "code")
        rare = scratch.keep(rare, "rare-words")
        made.append(rare)
    columns = ["a", *[f"a_{n}" for n in names]]
    beyond = rare.agg(*[x for c in columns for x in _spread(rare, c)]).first().asDict() if some else {}

    def dense(frame, at, column):
        out = np.zeros(size)
        out[frame[at].to_numpy(dtype=np.int64)] = frame[column].to_numpy(dtype=np.float64)
        return out

    floor = 1.0 / (size + vocabulary.rare)
    totals = [dense(left, "h", f"t_{n}") for n in names]
    ds = [discounts(*[spread[f"{n}_{i}"] for i in (1, 2, 3, 4)]) for n in names]
    own = rare_own = None
    if gate is not None:
        n_docs = {r.cls: float(r["count"]) for r in texts.groupBy("cls").count().collect()}
        sums = [dense(right, "w", f"a_{n}").sum() + beyond.get(f"a_{n}_sum", 0) for n in names]

        def special(a0, a1, d0, d1):
            passed = g_statistic(a1, np.full(len(a1), float(sums[1])), a0, np.full(len(a0), float(sums[0]))) >= gate
            return passed & (g_statistic(d1, np.full(len(d1), n_docs.get(1, 0.0)), d0, np.full(len(d0), n_docs.get(0, 0.0))) >= gate)

        own = special(*(dense(right, "w", f"a_{n}") for n in names), *vocabulary.docs)
        if some:
            fields = rare.columns

            def mark(batches):
                for batch in batches:
                    at = {c: batch.column(c).to_numpy().astype(np.float64) for c in ("a_n0", "a_n1", "d0", "d1")}
                    yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(special(at["a_n0"], at["a_n1"], at["d0"], at["d1"]).astype(np.int64))], names=[*fields, "own"])

            rare = scratch.keep(rare.mapInArrow(mark, ", ".join(f"{c} bigint" for c in (*fields, "own"))), "rare-marked")
            made.append(rare)
            rare_own = rare.agg(*[x for c in columns for x in _spread(rare, c, "own = 1")]).first().asDict()
    a = dense(right, "w", "a")
    shared = Level.of(a, beyond, "a")
    levels = [shared] if classes == 1 else [Level.of(dense(right, "w", f"a_{n}"), beyond, f"a_{n}", own, rare_own) for n in names]

    def lower(k, a, a_k, own):
        below = shared.at(a, floor)
        return below if classes == 1 else levels[k].at(a_k, below, own)

    lowers = [np.maximum(lower(k, a, dense(right, "w", f"a_{n}"), own), 1e-12) * np.ones(size) for k, n in enumerate(names)]
    if gate is not None:
        made.append(counts)
        counts, kept = _gated(counts, totals, ds, gate, own, rare, scratch)
        near = kept.filter("h >= 0").toPandas()
        gammas = [np.clip(1.0 - dense(near, "h", f"k{k}"), 1e-9, 1.0) for k in range(classes)]
    else:
        mass = [sum(d[i] * dense(left, "h", f"c{i}_{n}") for i in (1, 2, 3)) for n, d in zip(names, ds, strict=True)]
        gammas = [np.where(t > 0, np.maximum(m, 1e-9) / np.maximum(t, 1), 1.0) for m, t in zip(mass, totals, strict=True)]
    tables = [Tables(t, g, low, d) for t, g, low, d in zip(totals, gammas, lowers, ds, strict=True)]
    corrections = None
    frequent = counts.filter("h >= 0 and w >= 0").select(F.shiftleft("h", 32).bitwiseOR(F.col("w")).alias("key"), *names)
    if some:
        frequent = scratch.keep(frequent, "frequent")
        if gate is not None:
            rare = rare.join(kept.filter("h < 0").withColumnRenamed("h", "code"), "code", "left").na.fill(0.0)
            g = [F.greatest(F.lit(1e-9), F.least(F.lit(1.0), 1 - F.col(f"k{k}"))) for k in range(classes)]
        else:
            g = [F.when(F.col(f"t_{n}") > 0, F.greatest(sum((F.col(f"c{i}_{n}") * float(d[i]) for i in (1, 2, 3)), F.lit(0.0)), F.lit(1e-9)) / F.col(f"t_{n}")).otherwise(1.0) for n, d in zip(names, ds, strict=True)]
        mine = None if gate is None else F.col("own") == 1
        entries = rare.select("code", *[F.col(f"t_{n}").cast("double").alias(f"t{k}") for k, n in enumerate(names)], *[x.alias(f"g{k}") for k, x in enumerate(g)],
                              *[F.greatest(F.lit(1e-12), lower(k, F.col("a"), F.col(f"a_{n}"), mine)).alias(f"l{k}") for k, n in enumerate(names)])
        entries = scratch.keep(entries, "rare-entries")
        corrections = scratch.keep(_rare_bigrams(counts, entries, tables, classes).unionByName(_rare_words(entries, tables, vocabulary, classes)), "rare-corrections")
        made += [entries, counts]
    scratch.drop(*made)
    release(texts.sparkSession)
    return Model(vocabulary, tables, frequent, corrections)


def _beside(rows: DataFrame, entries: DataFrame, context: list[str], word: list[str]) -> DataFrame:
    """Bigrams with rare words, with columns ``h_*`` of rare contexts and ``w_*`` of rare words from a table by ``code``; null beside frequent ones.

    A frequent word is no join key: its bigrams are dealt by hashes of their own, made positive so that they meet no code.
    """
    spread = F.xxhash64("h", "w").bitwiseAND(F.lit((1 << 63) - 1))
    a = entries.select(F.col("code").alias("hc"), *[F.col(c).alias(f"h_{c}") for c in context])
    b = entries.select(F.col("code").alias("wc"), *[F.col(c).alias(f"w_{c}") for c in word])
    both = rows.filter("h < 0 or w < 0").join(a, F.when(F.col("h") < 0, F.col("h")).otherwise(spread) == F.col("hc"), "left")
    return both.join(b, F.when(F.col("w") < 0, F.col("w")).otherwise(spread) == F.col("wc"), "left").drop("hc", "wc")


def _filled(batch, column: str, code: np.ndarray, dense: np.ndarray) -> np.ndarray:
    """Values of frequent words from their array, of rare ones from the column."""
    return np.where(code < 0, batch.column(column).to_numpy(zero_copy_only=False).astype(np.float64), dense[np.maximum(code, 0)])


def _rare_bigrams(counts: DataFrame, entries: DataFrame, tables: list[Tables], classes: int) -> DataFrame:
    """``(key, x0, ...)``: corrections of seen bigrams with a rare word."""
    shipped = counts.sparkSession.sparkContext.broadcast(tables)
    names = ["key", *[f"x{k}" for k in range(classes)]]

    def run(batches):
        for batch in batches:
            h, w = (batch.column(c).to_numpy() for c in ("h", "w"))
            out = []
            for k, t in enumerate(shipped.value):
                n = batch.column(f"n{k}").to_numpy().astype(np.float64)
                back = _filled(batch, f"h_g{k}", h, t.gamma) * _filled(batch, f"w_l{k}", w, t.lower)
                p = discounted(n, t.d) / np.maximum(_filled(batch, f"h_t{k}", h, t.total), 1) + back
                out.append(np.where(n > 0, np.log(p) - np.log(back), 0.0))
            yield pa.RecordBatch.from_arrays([pa.array(mixed(h, w)), *(pa.array(x.astype(np.float32)) for x in out)], names=names)

    rows = _beside(counts, entries, [f"{c}{k}" for c in "tg" for k in range(classes)], [f"l{k}" for k in range(classes)])
    return rows.mapInArrow(run, "key bigint, " + ", ".join(f"{x} float" for x in names[1:]))


def _rare_words(entries: DataFrame, tables: list[Tables], vocabulary: Vocabulary, classes: int) -> DataFrame:
    """``(key, x0, ...)``: what a rare word's probability and the weight that it leaves differ by from an unseen word's; apart for a text's last word,
    whose weight isn't used."""
    unseen = [math.log(t.lower[vocabulary.unknown]) for t in tables]
    names = ["key", *[f"x{k}" for k in range(classes)]]

    def run(batches):
        for batch in batches:
            code = batch.column("code").to_numpy()
            last = [np.log(batch.column(f"l{k}").to_numpy()) - unseen[k] for k in range(classes)]
            amid = [x + np.log(batch.column(f"g{k}").to_numpy()) for k, x in enumerate(last)]
            for mark, xs in ((_AMID, amid), (_LAST, last)):
                yield pa.RecordBatch.from_arrays([pa.array(mixed(code, np.full(len(code), mark))), *(pa.array(x.astype(np.float32)) for x in xs)], names=names)

    return entries.mapInArrow(run, "key bigint, " + ", ".join(f"{x} float" for x in names[1:]))


def _gated(counts: DataFrame, totals: list[np.ndarray], ds: list[np.ndarray], gate: float, own: np.ndarray, rare: DataFrame | None, scratch: Scratch):
    """Bigrams that pass the gate, and for each context the mass that each class keeps for them."""
    shipped = counts.sparkSession.sparkContext.broadcast((totals, own.astype(np.float64)))
    names = ["h", "w", "n0", "n1"]

    def run(batches):
        (t0, t1), special = shipped.value
        for batch in batches:
            h, w = (batch.column(c).to_numpy() for c in ("h", "w"))
            n0, n1 = (batch.column(c).to_numpy().astype(np.float64) for c in ("n0", "n1"))
            if "h_own" in batch.schema.names:
                s0, s1 = (_filled(batch, f"h_t_n{k}", h, t) for k, t in enumerate((t0, t1)))
                keep = (_filled(batch, "h_own", h, special) > 0) | (_filled(batch, "w_own", w, special) > 0)
            else:
                s0, s1 = t0[h], t1[h]
                keep = (special[h] > 0) | (special[w] > 0)
            keep &= g_statistic(n1, s1, n0, s0) >= gate
            kept = [pa.array((discounted(n, d) / np.maximum(t, 1))[keep]) for n, d, t in zip((n0, n1), ds, (s0, s1), strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(c).filter(pa.array(keep)) for c in names), *kept], names=[*names, "k0", "k1"])

    ddl = ", ".join(f"{c} bigint" for c in names) + ", k0 double, k1 double"
    passed = counts.filter("h >= 0 and w >= 0").mapInArrow(run, ddl)
    if rare is not None:
        passed = passed.unionByName(_beside(counts, rare, ["t_n0", "t_n1", "own"], ["own"]).mapInArrow(run, ddl))
    passed = scratch.keep(passed, "gated")
    kept = scratch.keep(passed.groupBy("h").agg(F.sum("k0").alias("k0"), F.sum("k1").alias("k1")), "kept")
    return passed.select(*names), kept


def score(docs: DataFrame, model: Model, weights: list[float], scratch: Scratch, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = (),
          local_bigrams: int = LOCAL_BIGRAMS, rounds: int = 1, last: bool = False) -> DataFrame:
    """``(doc_id, *carry, n_words, log_sum)`` for every row: the weighted sum of the classes' log-likelihoods.

    ``weights=[1]`` gives the log-likelihood of a single model, ``[-1, 1]`` the log ratio of class 1 to class 0. Null and blank
    texts have no words and the sum 0. With ``rounds`` the rows are dealt to so many rounds, scored and kept one after the other; ``last`` says that
    nothing else uses the model, whose tables are then dropped once they are packed.
    """
    spark = docs.sparkSession
    classes = range(len(weights))
    sc = spark.sparkContext
    shipped_model = sc.broadcast((model.vocabulary, model.tables))

    def to_delta(batches):
        v, t = shipped_model.value
        m = Model(v, t, None)
        for batch in batches:
            keys = batch.column(0).to_numpy()
            n = [batch.column(1 + k).to_numpy().astype(np.float64) for k in classes]
            d = sum(w * m.delta(keys, n, k) for k, w in enumerate(weights))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.asarray(d, dtype=np.float64))], names=["key", "delta"])

    names = [f"n{k}" for k in classes]
    table = model.counts.select("key", *names, sum((F.col(n) for n in names), F.lit(0)).alias("n"))

    def deltas(rows):
        return rows.select("key", *names).mapInArrow(to_delta, "key bigint, delta double")

    # as many whole levels of counts as the bound allows; at most one row for each count
    levels = sorted(((r.n, r.rows) for r in table.groupBy("n").agg(F.count("*").alias("rows")).collect()), reverse=True)
    held, least = 0, math.inf
    for n, size in levels:
        if held + size > local_bigrams:
            break
        held, least = held + size, n
    rare = model.rare and model.rare.select("key", sum((F.lit(float(w)) * F.col(f"x{k}") for k, w in enumerate(weights)), F.lit(0.0)).alias("delta"))
    away = sum(size for _, size in levels) - held + (rare.count() if rare else 0)
    all_local = not away
    shards = 1 << max(4, (away // SHARD_BIGRAMS).bit_length())
    first = deltas(table if all_local else table.filter(F.col("n") >= least) if held else table.filter("false")).toArrow()
    order = np.argsort(first.column("key").to_numpy())
    local_keys, local_delta = first.column("key").to_numpy()[order], first.column("delta").to_numpy()[order]
    tail = table.filter(F.col("n") < least) if held else table
    if all_local:
        tail = table.filter("false")
    tail = deltas(tail)
    if rare:
        tail = tail.unionByName(rare)
    shift = np.uint64(64 - BITMAP_LOG2)

    def to_bits(batches):
        held = np.zeros(1 << (BITMAP_LOG2 - 6), dtype=np.uint64)
        for batch in batches:
            at = (batch.column(0).to_numpy().view(np.uint64) * _MIX) >> shift
            np.bitwise_or.at(held, (at >> np.uint64(6)).astype(np.int64), np.uint64(1) << (at & np.uint64(63)))
        at = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(held[at].view(np.int64))], names=["at", "bits"])

    bits = tail.select("key").mapInArrow(to_bits, "at bigint, bits bigint").groupBy("at").agg(F.bit_or("bits").alias("bits")).toArrow()
    bitmap = np.zeros(1 << (BITMAP_LOG2 - 6), dtype=np.uint64)
    bitmap[bits.column("at").to_numpy()] = bits.column("bits").to_numpy().view(np.uint64)
    del first, bits
    release(spark)  # the shuffle of the bit map would stay beside that of the texts
    shipped = sc.broadcast((difference(local_keys) if len(local_keys) else b"", local_delta, bitmap))

    def apply(batches):
        from pyspark import TaskContext

        v, tables = shipped_model.value
        packed_, delta_, map_ = shipped.value
        keys_ = unpack(packed_) if packed_ else np.zeros(0, dtype=np.int64)
        gamma = sum(w * np.log(t.gamma) for w, t in zip(weights, tables, strict=True))
        lower = sum(w * np.log(t.lower) for w, t in zip(weights, tables, strict=True))
        row = TaskContext.get().partitionId() << 33
        for batch in batches:
            for group in _chunked(batch.column(1), v.fold):
                size = np.array([len(h) for _, h in group], dtype=np.int64)
                base, far, whose = np.zeros(len(group)), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint32)
                if size.sum():
                    starts = np.cumsum(size) - size
                    h, w, key = v.keys(np.concatenate([x for _, x in group]), starts[size > 0])
                    part = gamma[np.where(h < 0, v.unknown, h)] + lower[np.where(w < 0, v.unknown, w)]
                    if len(keys_):
                        at = np.searchsorted(keys_, key)
                        at[at == len(keys_)] = 0
                        near = keys_[at] == key
                        part = part + np.where(near, delta_[at], 0.0)
                    else:
                        near = np.zeros(len(key), dtype=bool)
                    owner = np.repeat(np.arange(len(group)), size)
                    base = np.bincount(owner, weights=part, minlength=len(group))
                    single = np.flatnonzero(w < 0)
                    last = np.zeros(len(w), dtype=bool)
                    last[(starts + size - 1)[size > 0]] = True
                    key = np.concatenate([key, mixed(w[single], np.where(last[single], _LAST, _AMID))])
                    near, owner = np.concatenate([near, np.zeros(len(single), dtype=bool)]), np.concatenate([owner, owner[single]])
                    slot = (key.view(np.uint64) * _MIX) >> shift
                    maybe = ~near & ((map_[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1)).astype(bool)
                    far, whose = key[maybe], owner[maybe].astype(np.uint16 if len(group) <= 1 << 16 else np.uint32)
                first_row, last_row = group[0][0], group[-1][0] + 1
                kept = batch.slice(first_row, last_row - first_row)
                rid, first_rid = np.arange(row, row + len(group)), row
                row += len(group)
                yield message({"kind": np.ones(len(rid), dtype=np.int8), "shard": (rid % shards).astype(np.int32), "rid": rid, "doc_id": kept.column(0), **{c: kept.column(2 + i) for i, c in enumerate(carry)}, "n_words": size, "add": base})
                packed = packs(far, whose)
                if packed:
                    at, keys, owners = zip(*packed, strict=True)
                    yield message({"kind": np.full(len(packed), 2, dtype=np.int8), "shard": np.array(at, dtype=np.int32), "rid": np.full(len(packed), first_rid), "keys": list(keys), "values": list(owners)})

    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"), *carry)
    schema = T.StructType([T.StructField("kind", T.ByteType()), T.StructField("shard", T.IntegerType()), T.StructField("rid", T.LongType()), T.StructField("doc_id", T.LongType()), *(rows.schema[c] for c in carry),
                           T.StructField("n_words", T.LongType()), T.StructField("add", T.DoubleType()), T.StructField("keys", T.BinaryType()), T.StructField("values", T.BinaryType())])
    arrow = to_arrow_schema(schema)
    span = model.vocabulary.size  # bigrams are packed without gaps between contexts, so that their differences are small

    def packs(keys: np.ndarray, values: np.ndarray) -> list:
        near = keys >= 0
        return [*pack((keys[near] >> 32) * span + (keys[near] & 0xFFFFFFFF), values[near], shards), *pack(keys[~near], values[~near], shards)]

    def message(columns: dict) -> pa.RecordBatch:
        n = len(columns["kind"])
        return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if isinstance(columns.get(f.name), (np.ndarray, list)) else columns[f.name].cast(f.type) if f.name in columns else pa.nulls(n, f.type) for f in arrow], schema=arrow)

    def pack_table(batches):
        key, value, held = [], [], 0
        for batch in itertools.chain(batches, [None]):
            if batch is not None:
                key.append(batch.column(0).to_numpy())
                value.append(batch.column(1).to_numpy().astype(np.float32))
                held += batch.num_rows
            if held and (batch is None or held >= _COUNTED):
                at, keys, parts = zip(*packs(np.concatenate(key), np.concatenate(value)), strict=True)
                yield message({"kind": np.zeros(len(at), dtype=np.int8), "shard": np.array(at, dtype=np.int32), "keys": list(keys), "values": list(parts)})
                key, value, held = [], [], 0

    def look_up(batches):
        """Rows of a shard in order: the table's parts, documents, packed bigrams."""
        shard, parts, table_ = None, [], None
        for batch in batches:
            out = {name: [] for name in ("rid", "add")}
            plain = pc.equal(batch.column(0), pa.scalar(1, pa.int8()))
            kept = batch.filter(plain)
            for kind, at, rid, keys, values in zip(*(batch.filter(pc.invert(plain)).column(c).to_pylist() for c in ("kind", "shard", "rid", "keys", "values")), strict=True):
                if at != shard:
                    shard, parts, table_ = at, [], None
                if kind == 0:
                    parts.append((unpack(keys), np.frombuffer(values, dtype=np.float32).astype(np.float64)))
                    continue
                if table_ is None:
                    k = np.concatenate([p[0] for p in parts]) if parts else np.zeros(0, dtype=np.int64)
                    o = np.argsort(k)
                    table_ = k[o], np.concatenate([p[1] for p in parts])[o] if parts else np.zeros(0)
                    parts = []
                if not len(table_[0]):
                    continue
                asked = unpack(keys)
                owner = np.frombuffer(values, dtype=np.uint16 if len(values) == 2 * len(asked) else np.uint32)
                where = np.searchsorted(table_[0], asked)
                where[where == len(table_[0])] = 0
                sums = np.bincount(owner, weights=np.where(table_[0][where] == asked, table_[1][where], 0.0))
                some = np.flatnonzero(sums)
                out["rid"].append(rid + some)
                out["add"].append(sums[some])
            if kept.num_rows:
                yield kept.select(["rid", "doc_id", *carry, "n_words", "add"])
            if out["rid"]:
                rid = np.concatenate(out["rid"])
                more = message({"kind": np.ones(len(rid), dtype=np.int8), "rid": rid, "add": np.concatenate(out["add"])})
                yield more.select(["rid", "doc_id", *carry, "n_words", "add"])

    if all_local:
        return rows.mapInArrow(apply, schema).select("doc_id", *carry, "n_words", F.col("add").alias("log_sum"))
    table = tail.mapInArrow(pack_table, schema)
    fields = T.StructType([f for f in schema if f.name not in ("kind", "shard", "keys", "values")])

    def scored(texts):
        dealt = texts.mapInArrow(apply, schema).unionByName(table).repartition("shard").sortWithinPartitions("shard", "kind")
        met = dealt.mapInArrow(look_up, fields)
        sums = met.groupBy("rid").agg(F.max("doc_id").alias("doc_id"), *[F.max(c).alias(c) for c in carry], F.max("n_words").alias("n_words"), F.sum("add").alias("log_sum"))
        return sums.drop("rid")

    if rounds == 1:
        return scored(rows)
    table = scratch.keep(table, "packed")
    if last:
        scratch.drop(model.counts, *([model.rare] if model.rare else []))
    turn = F.pmod(F.xxhash64("doc_id", "text"), F.lit(rounds))
    out = []
    for k in range(rounds):
        out.append(scratch.keep(scored(rows.filter(turn == k)), f"round-{k}"))
        release(spark)
    scratch.drop(table)
    return functools.reduce(DataFrame.unionByName, out)


def pack(keys: np.ndarray, values: np.ndarray, shards: int):
    """``(shard, keys, values)`` for each shard that has some: keys in order, as differences. Negative keys are hashes, dealt by their own first bits."""
    if not len(keys):
        return
    mix = keys.view(np.uint64) * _MIX if keys[0] >= 0 else keys.view(np.uint64) << np.uint64(1)
    shard = mix >> np.uint64(65 - shards.bit_length())
    order = np.lexsort((keys, shard))
    keys, values, shard = keys[order], values[order], shard[order]
    at = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]]))
    for a, b in zip(at, [*at[1:], len(keys)], strict=True):
        yield int(shard[a]), difference(keys[a:b]), values[a:b].tobytes()


def difference(keys: np.ndarray) -> bytes:
    """Keys in order as the first one and differences, of as many bytes as the largest needs."""
    steps = np.diff(keys).astype("<u8")
    wide = max(1, (int(steps.max(initial=0)).bit_length() + 7) // 8)
    return int(keys[0]).to_bytes(8, "little", signed=True) + bytes([wide]) + steps.view(np.uint8).reshape(-1, 8)[:, :wide].tobytes()


def unpack(packed: bytes) -> np.ndarray:
    raw = np.frombuffer(packed, dtype=np.uint8, offset=9).reshape(-1, packed[8])
    steps = np.zeros((len(raw), 8), dtype=np.uint8)
    steps[:, : packed[8]] = raw
    return int.from_bytes(packed[:8], "little", signed=True) + np.concatenate([[0], np.cumsum(steps.view("<i8").ravel())])
