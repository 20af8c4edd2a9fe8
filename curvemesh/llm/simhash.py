"""SimHash near-duplicate detection with deletion-variant signatures.

A 64-bit fingerprint is cut in two 32-bit halves. Two fingerprints at three or
fewer differing bits have a half that differs in at most one bit, so both share a
signature made of one half with one bit position deleted (wildcard). Signatures
meet in an equality join and each pair is verified on the whole fingerprint.
Equal fingerprints are collapsed first, so exact copies never form pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.llm.common import Scratch
from curvemesh.llm.components import connected_components

SHINGLE = 3
SEED = 42
MAX_BITS = 3
_CHUNK = 1 << 16


def fingerprint(text: str | None, width: int = SHINGLE, seed: int = SEED) -> int:
    """Unsigned 64-bit SimHash of one text; null, empty and blank texts give 0.

    ``bytes.lower`` changes A-Z only and ``bytes.split`` cuts at the six ASCII white
    space bytes, which are the case and word rules wanted here.
    """
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_intdigest
    n = len(words) - width + 1
    totals = np.zeros(64, dtype=np.int64)
    for at in range(0, n, _CHUNK):
        to = min(n, at + _CHUNK)
        spans = zip(starts[at:to].tolist(), ends[at + width - 1 : to + width - 1].tolist(), strict=True)
        h = np.fromiter((digest(line[i:j], seed) for i, j in spans), dtype="<u8", count=to - at)
        totals += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(totals * 2 > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fp)`` for every row; ``fp`` is the fingerprint as a signed long."""

    def run(batches):
        for batch in batches:
            fps = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    cols = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))
    return cols.mapInArrow(run, "doc_id bigint, fp bigint")


def signature_rows(fps: DataFrame) -> DataFrame:
    """``(fp)`` distinct -> 64 rows ``(fp, slot, sig)``: half and deleted bit in ``slot``,
    the 31 bits that remain in ``sig``."""
    halves = (F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF)), F.shiftrightunsigned("fp", 32))
    variants = [
        F.struct(F.lit(32 * side + bit).alias("slot"), half.bitwiseAND(F.lit(0xFFFFFFFF ^ (1 << bit))).alias("sig"))
        for side, half in enumerate(halves)
        for bit in range(32)
    ]
    return fps.select("fp", F.explode(F.array(*variants)).alias("v")).select("fp", "v.slot", "v.sig")


def links(fps: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """Every pair ``a < b`` of distinct fingerprints at ``max_bits`` (at most 3) or
    fewer differing bits, once each.

    A pair may share many signatures; it is kept only at one of them: the first half
    that differs in at most one bit, with that bit (or bit 0) deleted.
    """
    if not 0 <= max_bits <= 3:
        raise ValueError("two halves with one wildcard find up to 3 differing bits")
    rows = signature_rows(fps)
    left = rows.select(F.col("fp").alias("a"), F.col("slot").alias("slot"), "sig")
    right = rows.select(F.col("fp").alias("b"), F.col("slot").alias("slot_b"), F.col("sig").alias("sig_b"))
    x = F.col("a").bitwiseXOR(F.col("b"))
    low = x.bitwiseAND(F.lit(0xFFFFFFFF))
    high = F.shiftrightunsigned(x, 32)
    position = F.when(low.bitwiseAND(low - 1) == 0, F.greatest(F.bit_count(low - 1), F.lit(0)) * (low != 0).cast("int")).otherwise(
        32 + F.greatest(F.bit_count(high - 1), F.lit(0)) * (high != 0).cast("int")
    )
    met = (F.col("slot") == F.col("slot_b")) & (F.col("sig") == F.col("sig_b"))
    # The planner sizes both sides as if the 64 variants of a row were one, and would broadcast them; the hint keeps them shuffled.
    right = right.hint("merge")
    return left.join(right, met & (F.col("a") < F.col("b")) & (F.bit_count(x) <= max_bits) & (F.col("slot") == position)).select("a", "b")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = MAX_BITS) -> DataFrame:
    """``(doc_id, fp, component_id)`` with one row for each row of ``docs``.

    ``component_id`` is the smallest ``doc_id`` reachable over links, itself
    included. Defined cases: null, empty and blank texts have fingerprint 0 and link
    like any other; rows of one ``doc_id`` are separate rows; a null ``doc_id`` is
    never the smallest unless its whole component has none; an empty table gives an
    empty table; other columns are not read.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    marked = scratch.keep(fingerprints(docs, id_col, text_col), "fingerprints")
    classes = scratch.keep(marked.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "classes")
    found = connected_components(links(classes.select("fp"), max_bits), scratch)
    rooted = classes.join(found, F.col("fp") == F.col("node"), "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    smallest = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    by_fp = rooted.select("fp", "root").join(smallest, "root").select(F.col("fp").alias("fp_"), "component_id")
    return marked.join(by_fp, F.col("fp") == F.col("fp_")).select("doc_id", "fp", "component_id")
