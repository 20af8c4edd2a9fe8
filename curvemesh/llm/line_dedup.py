"""Line deduplication by an exact set-similarity join, in DataFrame operations only.

A line is the set of its words. Equal lines are collapsed first: only the earliest takes part in the join, the others go. Words are
put in one global order, rarest first. Two sets of Jaccard similarity ``t`` or more share a word among the first
``n - ceil(t n) + 1`` of each, so only these prefixes are posted and joined. A pair that meets must also pass the
length filter, the positional filter (enough words left behind the meeting place) and a parity
signature (each differing word flips one of 64 bits, so more differing bits than differing words
allowed rule a pair out). What passes is verified on the whole sets.

A line goes if any earlier line, by document id and line number, is similar: exact or near.

Frequencies of all words of all different lines are counted in a fixed number of hash buckets, which is enough for an order
and has a fixed size whatever the vocabulary; any order gives the same result. A word that no other line has isn't posted.

Posting lists that hold a large group of similar lines are not expanded in pairs. Lines of a long list
that also agree in a min-hash form a group; beyond a group's first lines, a line is first compared with the
group's earliest line alone, and with all others of the list, whatever their min-hash, only if that one turns out not to be similar.
Groups are dealt by word and min-hash; the joins by word hold no window, so a list that is hot can be split.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from curvemesh.llm.common import Scratch, broadcast_if, release

SIMILARITY = (4, 5)
BUCKETS_LOG2 = 20
LARGE_GROUP = 32
BROADCAST_ROWS = 1_000_000
_LOWEST = -(1 << 63)
_OTHER_SPACE = "\t\r\x0b\x0c"
_HASH_BITS = 56
_KEY = ("d", "l")
# hashes hardly repeat within a file, so dictionaries of them are built in vain
_PLAIN = {"parquet.enable.dictionary": "false"}


def split_lines(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(d, l, line)``; a null id sorts before all others."""
    rows = docs.filter(F.col(text_col).isNotNull()).select(F.coalesce(F.col(id_col).cast("bigint"), F.lit(_LOWEST)).alias("d"), F.split(F.col(text_col), "\n").alias("lines"))
    # an outer explode, as the filter that Spark infers for an inner one would split every text once more
    return rows.select("d", F.posexplode_outer("lines").alias("l", "line"))


def words(text: Column, more: str = "") -> Column:
    """Lower-cased words between ASCII white space (empty strings may be among them).

    Texts without rarer white space skip its translation, which costs more than the search.
    """
    spaces = _OTHER_SPACE + more
    odd = F.lit(False)
    for c in spaces:
        odd = odd | F.contains(text, F.lit(c))
    return F.split(F.lower(F.when(odd, F.translate(text, spaces, " " * len(spaces))).otherwise(text)), " ")


def word_set(line: Column) -> Column:
    """Distinct 64-bit hashes of a line's words."""
    return F.array_remove(F.array_distinct(F.transform(words(line), lambda w: F.xxhash64(w))), F.xxhash64(F.lit("")))


def line_digest(line: Column) -> list[Column]:
    """Two hashes and the size, by which equal lines are known."""
    return [F.xxhash64(line).alias("h1"), F.hash(line).alias("h2"), F.length(line).alias("size")]


def digests(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(d, l, h1, h2, size, worded)``: what equal lines are known by, and whether a line holds a word."""
    worded = F.ltrim(F.col("line"), F.lit(" " + _OTHER_SPACE)) != ""  # trimming the end as well would walk over every character
    return split_lines(docs, id_col, text_col).select("d", "l", *line_digest(F.col("line")), worded.alias("worded"))


def repeats(keys: DataFrame) -> DataFrame:
    """``(d, l, h1, worded)`` of the lines that an earlier line equals, letter by letter, and whether they hold a word.

    Minima by partial aggregation, then an anti join on each line's own place: no group of equal lines is gathered anywhere.
    """
    digest = ("h1", "h2", "size")
    first = keys.groupBy(*digest).agg(F.min(F.struct("d", "l")).alias("at")).select(*[F.col(c).alias(f"f{c}") for c in digest], F.col("at.d").alias("fd"), F.col("at.l").alias("fl"))
    same = [F.col(c) == F.col(f"f{c}") for c in ("d", "l", *digest)]
    return keys.join(first, same, "left_anti").select("d", "l", "h1", "worded")


def first_sets(docs: DataFrame, gone: DataFrame, id_col: str, text_col: str, broadcast_rows: int) -> DataFrame:
    """``(d, l, h)``: word sets of the lines that no earlier line equals; that of a line without words is empty."""
    away = broadcast_if(gone.select(*[F.col(c).alias(f"g{c}") for c in ("d", "l", "h1")]), broadcast_rows)
    lines = split_lines(docs, id_col, text_col).withColumn("h1", F.xxhash64("line"))
    left = lines.join(away, [F.col(c) == F.col(f"g{c}") for c in ("d", "l", "h1")], "left_anti")
    return left.select("d", "l", word_set(F.col("line")).alias("h"))


def rarity_table(sets: DataFrame) -> DataFrame:
    """One row ``t`` with an array: for each hash bucket of words the logarithm (in quarters) of how many lines hold one of its words,
    already in the place that it takes in a word's rank; 0 means one line only."""
    bucket = F.shiftrightunsigned("x", 64 - BUCKETS_LOG2)
    counts = sets.select(F.explode("h").alias("x")).groupBy(bucket.alias("b")).agg(F.count("*").alias("n"))
    every = counts.union(sets.sparkSession.range(1 << BUCKETS_LOG2).select("id", F.lit(0).cast("bigint"))).groupBy("b").agg(F.sum("n").alias("n"))
    level = F.when(F.col("n") > 1, F.least(F.floor(F.log2("n") * 4), F.lit(127))).otherwise(F.lit(0)).cast("bigint")
    leaf = every.select("b", F.shiftleft(level, _HASH_BITS).alias("c")).groupBy(F.shiftright("b", 10).alias("hi")).agg(F.transform(F.array_sort(F.collect_list(F.struct("b", "c"))), lambda x: x.c).alias("cs"))
    return leaf.agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("hi", "cs"))), lambda x: x.cs)).alias("t"))


def required(na: Column, nb: Column, t: tuple[int, int]) -> Column:
    """Words that two sets of these sizes must share at least."""
    p, q = t
    return F.floor(((na + nb) * p + (p + q - 1)) / (p + q)).cast("int")


def passes(a: dict[str, Column], b: dict[str, Column], t: tuple[int, int]) -> Column:
    """Length, positional and signature filter of two postings that met.

    Whole numbers only, as this runs for every two postings of a word: the words left behind the meeting place, and half of those that
    the signatures don't prove different, must be as many as ``required``.
    """
    p, q = t
    both = a["n"] + b["n"]
    most = F.least(a["n"] - a["pos"], b["n"] - b["pos"], F.shiftright(both - F.bit_count(a["sig"].bitwiseXOR(b["sig"])), 1))
    return (a["n"] * q >= b["n"] * p) & (b["n"] * q >= a["n"] * p) & (most * (p + q) >= both * p)


def prefixes(sets: DataFrame, table: DataFrame, t: tuple[int, int]) -> DataFrame:
    """``(d, ln, mh, sig, off, rare)``: of each set the ranked words of its prefix that other sets may hold, behind ``off`` words that none
    does; ``ln`` packs the line number and the size of the set, ``mh`` is 16 bits of its min-hash. A set without such words has no signature."""
    p, q = t
    one = F.lit(1).cast("bigint")
    # ranks that can't be null are sorted as plain longs
    level = lambda h: F.get(F.col("t"), F.shiftrightunsigned(h, 64 - BUCKETS_LOG2).cast("int"))
    rank = lambda h: F.coalesce(level(h).bitwiseOR(h.bitwiseAND(F.lit((1 << _HASH_BITS) - 1))), F.lit(0).cast("bigint"))
    # the table reaches the lambda as the value of a scalar subquery, not as a column that each row would carry
    # words in ascending rank: those of one line alone, a mark that no word can have (words of more lines begin at level 4), the others
    mark = F.lit(1 << _HASH_BITS)
    ranked = F.sort_array(F.concat(F.transform("h", rank), F.array(mark)))
    ordered = sets.select("d", "l", "h", table.scalar().alias("t")).select("d", "l", F.array_min("h").alias("mh"), ranked.alias("s"))
    n = F.size("s") - 1
    prefix = n - F.floor((n * p + (q - 1)) / q).cast("int") + 1
    single = F.array_position("s", mark).cast("int") - 1
    # the mark flips the same bit in every signature
    sig = F.aggregate("s", F.lit(0).cast("bigint"), lambda acc, x: acc.bitwiseXOR(F.call_function("shiftleft", one, x.bitwiseAND(F.lit(63)).cast("int"))))
    some = (n > 0) & (single < prefix)
    rare = F.when(some, F.slice("s", single + 2, prefix - single))
    packed = F.shiftleft(F.col("l").cast("bigint"), 32).bitwiseOR(n.cast("bigint"))
    return ordered.select("d", packed.alias("ln"), F.col("mh").bitwiseAND(F.lit(0xFFFF)).alias("mh"), F.when(some, sig).alias("sig"), single.alias("off"), rare.alias("rare"))


def postings(rare: DataFrame) -> DataFrame:
    """``(tok, d, ln, pm, sig)``: each prefix word that other sets hold as well; ``pm`` packs its place and the min-hash."""
    rows = rare.select("d", "ln", "mh", "sig", "off", F.posexplode("rare").alias("nth", "tok"))
    # no column may be null, or each reader of the shuffle would filter it otherwise and shuffle again
    solid = lambda c: F.coalesce(F.col(c), F.lit(0).cast("bigint")).alias(c)
    pm = F.shiftleft((F.col("off") + F.col("nth")).cast("bigint"), 16).bitwiseOR(F.coalesce("mh", F.lit(0).cast("bigint")))
    return rows.select(solid("tok"), solid("d"), solid("ln"), F.coalesce(pm, F.lit(0).cast("bigint")).alias("pm"), solid("sig"))


_POSTING = ("tok", "d", "ln", "pm", "sig")


def parts(prefix: str = "") -> dict[str, Column]:
    """Fields of a posting, unpacked."""
    ln, pm = F.col(f"{prefix}ln"), F.col(f"{prefix}pm")
    return {"l": F.shiftright(ln, 32).cast("int"), "n": ln.bitwiseAND(F.lit(0x7FFFFFFF).cast("bigint")), "pos": F.shiftright(pm, 16), "sig": F.col(f"{prefix}sig")}


def gap(a: str, b: str) -> Column:
    """Bits in which two signatures differ: a lower bound of the words in which two sets do."""
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b)))


def crowded(large_group: int) -> Column:
    """Whether a word may have more than sixteen large groups' worth of postings, by its rarity class; the others' lists are short for sure."""
    return F.shiftrightunsigned("tok", _HASH_BITS) >= F.lit(int(4 * math.log2(16 * large_group)))


def followers(posted: DataFrame, t: tuple[int, int], large_group: int) -> DataFrame:
    """Postings behind the first ``large_group`` of those that share their word and min-hash, if they pass the filters against the earliest, with that one."""
    in_order = Window.partitionBy("tok", F.col("pm").bitwiseAND(F.lit(0xFFFF))).orderBy("d", "ln").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = posted.select(*_POSTING, F.first(F.struct("d", "ln", "pm", "sig")).over(in_order).alias("x"), F.row_number().over(in_order).alias("nth"))
    led = seen.filter((F.col("nth") > large_group) & ((F.col("x.d") != F.col("d")) | (F.col("x.ln") != F.col("ln"))) & passes(parts(), parts("x."), t))
    return led.select(*_POSTING, parts()["l"].alias("l"), F.col("x.d").alias("xd"), parts("x.")["l"].alias("xl"), gap("sig", "x.sig").alias("gap"))


def candidates(posted: DataFrame, led: DataFrame, t: tuple[int, int], large_group: int, broadcast_rows: int) -> DataFrame:
    """Pairs ``(d, l, xd, xl, gap)`` of a line and an earlier one that pass the filters; postings that follow a leader meet that one only."""
    away = broadcast_if(led.select(F.col("tok").alias("gt"), F.col("d").alias("gd"), F.col("ln").alias("gl")), broadcast_rows)
    # one shuffle for both sides, in the session's full number of partitions: merged ones would need large sorts in memory
    long, short = (posted.filter(of).repartition(int(posted.sparkSession.conf.get("spark.sql.shuffle.partitions")), "tok") for of in (crowded(large_group), ~crowded(large_group)))
    # an anti join would be pushed below the shuffle, which would then be made twice
    probe = long.join(away, (F.col("tok") == F.col("gt")) & (F.col("d") == F.col("gd")) & (F.col("ln") == F.col("gl")), "left").filter("gt is null").select(*_POSTING)
    return meet(probe, long, t).unionByName(led.select("d", "l", "xd", "xl", "gap")).unionByName(meet_smaller(short, t))


def meet_smaller(posted: DataFrame, t: tuple[int, int]) -> DataFrame:
    """Pairs ``(d, l, xd, xl, gap)`` as of ``meet`` among all postings, found from the larger set of each pair (from the later line, if they are equal).

    Two similar sets share at least ``required`` words of the smaller one's size, taken twice, so that one is found under about half of its prefix.
    """
    p, q = t
    a, b = parts(), parts("x")
    # always 0, but as no constant, or the filter would be moved below the shuffle, which would then be made twice
    zero = F.least(F.spark_partition_id(), F.lit(0))
    base = posted.filter((a["n"] - a["pos"]) * (p + q) >= a["n"] * (2 * p) + zero).select(*[F.col(c).alias(f"x{c}") for c in _POSTING])
    elsewhere = (F.col("d") != F.col("xd")) | (a["l"] != b["l"])
    earlier = (F.col("xd") < F.col("d")) | ((F.col("xd") == F.col("d")) & (b["l"] < a["l"]))
    met = posted.join(base, (F.col("tok") == F.col("xtok")) & (b["n"] <= a["n"]) & ((b["n"] < a["n"]) | earlier) & passes(a, b, t) & elsewhere)
    found = met.select("d", a["l"].alias("l"), "xd", b["l"].alias("xl"), gap("sig", "xsig").alias("gap"), earlier.alias("e"))
    first = lambda x, y: F.when(F.col("e"), F.col(x)).otherwise(F.col(y)).alias(x)
    return found.select(first("d", "xd"), first("l", "xl"), first("xd", "d"), first("xl", "l"), "gap")


def meet(probe: DataFrame, base: DataFrame, t: tuple[int, int]) -> DataFrame:
    """Pairs ``(d, l, xd, xl, gap)`` of a probing posting and an earlier line's posting of the same word that pass the filters."""
    other = base.select(*[F.col(c).alias(f"x{c}") for c in _POSTING])
    a, b = parts(), parts("x")
    earlier = (F.col("xd") < F.col("d")) | ((F.col("xd") == F.col("d")) & (b["l"] < a["l"]))
    return probe.join(other, (F.col("tok") == F.col("xtok")) & earlier & passes(a, b, t)).select("d", a["l"].alias("l"), "xd", b["l"].alias("xl"), gap("sig", "xsig").alias("gap"))


def verified(pairs: DataFrame, sets: DataFrame, t: tuple[int, int]) -> DataFrame:
    """``(d, l)`` of the later lines of pairs whose whole sets are similar."""
    p, q = t
    a = sets.select(F.col("d").alias("ad"), F.col("l").alias("al"), F.col("h").alias("ah"))
    b = sets.select(F.col("d").alias("bd"), F.col("l").alias("bl"), F.col("h").alias("bh"))
    both = pairs.join(a, (F.col("d") == F.col("ad")) & (F.col("l") == F.col("al"))).join(b, (F.col("xd") == F.col("bd")) & (F.col("xl") == F.col("bl")))
    common = F.size(F.array_intersect("ah", "bh"))
    return both.filter(common * q >= (F.size("ah") + F.size("bh") - common) * p).select("d", "l").distinct()


def refined(pairs: DataFrame, marks: DataFrame, t: tuple[int, int]) -> DataFrame:
    """Pairs that also pass a parity signature of 128 bits: few bytes a line travel here, whole sets only for what is left."""
    cols = ("n", "q0", "q1")
    a = marks.select(F.col("d").alias("ad"), F.col("l").alias("al"), *[F.col(c).alias(f"a{c}") for c in cols])
    b = marks.select(F.col("d").alias("bd"), F.col("l").alias("bl"), *[F.col(c).alias(f"b{c}") for c in cols])
    both = pairs.select("d", "l", "xd", "xl").join(a, (F.col("d") == F.col("ad")) & (F.col("l") == F.col("al"))).join(b, (F.col("xd") == F.col("bd")) & (F.col("xl") == F.col("bl")))
    differ = sum((F.bit_count(F.col(f"aq{i}").bitwiseXOR(F.col(f"bq{i}"))) for i in range(2)), F.lit(0))
    return both.filter(differ <= F.col("an") + F.col("bn") - required(F.col("an"), F.col("bn"), t) * 2).select("d", "l", "xd", "xl")


def signatures(h: Column) -> list[Column]:
    """Two longs: each word flips one of 128 bits."""
    def flip(i: int):
        bit = lambda x: F.call_function("shiftleft", F.lit(1).cast("bigint"), x.bitwiseAND(F.lit(63)).cast("int"))
        return lambda acc, x: F.when(F.shiftrightunsigned(x, 6).bitwiseAND(F.lit(1)) == i, acc.bitwiseXOR(bit(x))).otherwise(acc)

    return [F.aggregate(h, F.lit(0).cast("bigint"), flip(i)).alias(f"q{i}") for i in range(2)]


def without(rows: DataFrame, lines: DataFrame) -> DataFrame:
    """``rows`` of lines that aren't in ``lines``."""
    gone = lines.select(F.col("d").alias("gd"), F.col("l").alias("gl"))
    return rows.join(gone, (F.col("d") == F.col("gd")) & (F.col("l") == F.col("gl")), "left_anti")


def ends(pairs: DataFrame) -> DataFrame:
    """``(d, l)`` of the lines of pairs, each once."""
    return pairs.select("d", "l").union(pairs.select("xd", "xl")).distinct()


def among(rows: DataFrame, wanted: DataFrame, broadcast_rows: int) -> DataFrame:
    """``rows`` of the wanted lines."""
    at = broadcast_if(wanted.select(F.col("d").alias("wd"), F.col("l").alias("wl")), broadcast_rows)
    return rows.join(at, (F.col("d") == F.col("wd")) & (F.col("l") == F.col("wl")), "left_semi")


def sets_of(docs: DataFrame, wanted: DataFrame, broadcast_rows: int) -> DataFrame:
    """``(d, l, h)``: word sets of the wanted lines; only texts that hold some are split."""
    ids = broadcast_if(wanted.select(F.col("d").alias("wd")).distinct(), broadcast_rows)
    held = docs.join(ids, F.coalesce(F.col("doc_id").cast("bigint"), F.lit(_LOWEST)) == F.col("wd"), "left_semi")
    return among(split_lines(held, "doc_id", "text"), wanted, broadcast_rows).select("d", "l", word_set(F.col("line")).alias("h"))


def removed_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: tuple[int, int] = SIMILARITY, large_group: int = LARGE_GROUP, broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """``(doc_id, removed)``: for each document that loses lines, their sorted numbers from 0.

    ``similarity`` is a fraction, at least 1/2. Defined cases: lines without words are never removed and remove
    nothing; null texts have no lines; a null ``doc_id`` counts as the first of all and several rows of one id as
    one document, whose decisions they share by line number; an empty table gives no rows; other
    columns are not read. Very long texts are split like any other.
    """
    p, q = similarity
    if not (q > 0 and p <= q <= 2 * p):
        raise ValueError("similarity must lie between 1/2 and 1")
    scratch = Scratch(docs.sparkSession, "lines")
    base = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    keys = scratch.keep(digests(base, "doc_id", "text"), "digests", **_PLAIN)
    again = scratch.keep(repeats(keys), "repeats")
    scratch.drop(keys)
    release(scratch.spark)
    sets = scratch.keep(first_sets(base, again, "doc_id", "text", broadcast_rows), "sets", **_PLAIN)
    table = scratch.keep(rarity_table(sets), "rarity")
    rare = scratch.keep(prefixes(sets, table, similarity), "prefixes", **_PLAIN)
    scratch.drop(sets, table)
    release(scratch.spark)
    posted = postings(rare)
    led = scratch.keep(followers(posted.filter(crowded(large_group)), similarity, large_group), "followers")
    found = candidates(posted, led, similarity, large_group, broadcast_rows)
    pairs = scratch.keep(found.groupBy("d", "l", "xd", "xl").agg(F.min("gap").alias("gap")), "pairs")
    release(scratch.spark)
    wanted = scratch.keep(ends(pairs), "wanted")
    some = scratch.keep(sets_of(base, wanted, broadcast_rows), "wanted-sets")
    # one similar earlier line is enough, so the likeliest is verified first and the others only where it fails
    best = pairs.groupBy("d", "l").agg(F.min(F.struct("gap", "xd", "xl")).alias("m")).select("d", "l", "m.xd", "m.xl")
    likely = scratch.keep(verified(best, some, similarity), "likely")
    doubtful = scratch.keep(without(pairs, likely).select("d", "l", "xd", "xl"), "doubtful")
    marked = scratch.keep(among(some, ends(doubtful), broadcast_rows).select("d", "l", F.size("h").alias("n"), *signatures(F.col("h"))), "marked")
    close = scratch.keep(refined(doubtful, marked, similarity), "refined")
    near = scratch.keep(likely.union(verified(close, among(some, ends(close), broadcast_rows), similarity)), "near")
    scratch.drop(pairs, wanted, some, likely, doubtful, marked, close)
    gone = again.filter(F.col("worded")).select("d", "l").union(near)
    # lines that aren't like their leader meet the whole lists of their words
    left = scratch.keep(without(led, near).select(*_POSTING), "left")
    if not left.isEmpty():
        lists = posted.join(broadcast_if(left.select(F.col("tok").alias("gt")).distinct(), broadcast_rows), F.col("tok") == F.col("gt"), "left_semi")
        more = scratch.keep(meet(left, lists, similarity).select("d", "l", "xd", "xl").distinct(), "more")
        if not more.isEmpty():
            gone = gone.union(scratch.keep(verified(more, scratch.keep(sets_of(base, ends(more), broadcast_rows), "more-sets"), similarity), "rest"))
        scratch.drop(more)
    scratch.drop(rare, led, left)
    by_doc = gone.groupBy("d").agg(F.sort_array(F.collect_set("l")).alias("removed"))
    return by_doc.select(F.when(F.col("d") != _LOWEST, F.col("d")).alias("doc_id"), "removed")


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = BROADCAST_ROWS, **rules) -> DataFrame:
    """``docs`` with removed lines taken out of the text; all rows and columns stay."""
    scratch = Scratch(docs.sparkSession, "lines")
    gone = scratch.keep(removed_lines(docs, id_col, text_col, broadcast_rows=broadcast_rows, **rules), "removed")
    gone = broadcast_if(gone.select(F.col("doc_id").alias("__gone_id"), F.col("removed").alias("__gone")), broadcast_rows)
    joined = docs.join(gone, F.col(id_col).cast("bigint").eqNullSafe(F.col("__gone_id")), "left")
    kept = F.filter(F.split(F.col(text_col), "\n"), lambda line, i: ~F.array_contains(F.col("__gone"), i))
    text = F.when(F.col("__gone").isNull(), F.col(text_col)).otherwise(F.array_join(kept, "\n"))
    return joined.select(*[text.alias(c) if c == text_col else F.col(c) for c in docs.columns])
