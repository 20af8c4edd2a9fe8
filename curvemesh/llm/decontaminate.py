"""Benchmark decontamination by pigeonhole edit matching.

An item may occur with up to ``k`` edits, ``k`` a share of its length. It is split in
``k + 1`` pieces, of which at least one then occurs unchanged. All pieces of all
items are found in one pass over a text with an Aho-Corasick automaton; each hit
gives a window in which the item may lie, and the window is verified with the
bit-parallel edit distance of Myers.
"""

from __future__ import annotations

from dataclasses import dataclass

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ERROR_SHARE = 0.05
SHORT_CHARS = 40
BLOCK_CHARS = 8_000_000


def normalise(text: str | None) -> str:
    """Lower case, runs of white space as one space."""
    return " ".join((text or "").lower().split())


@dataclass(frozen=True)
class Item:
    item_id: int
    text: str
    budget: int
    short: bool = False  # found only unchanged and between word borders


def cut(text: str, pieces: int) -> list[tuple[int, str]]:
    """``pieces`` nearly equal parts with their offsets."""
    edges = [i * len(text) // pieces for i in range(pieces + 1)]
    return [(a, text[a:b]) for a, b in zip(edges, edges[1:], strict=False)]


def best_occurrence(pattern: str, text: str, budget: int) -> tuple[int, int] | None:
    """Smallest edit distance of ``pattern`` to a substring of ``text`` and the first
    end position that has it, or None above ``budget``.

    Myers' recurrence on vertical delta words, one arbitrary-precision integer each.
    """
    m = len(pattern)
    masks: dict[str, int] = {}
    for i, c in enumerate(pattern):
        masks[c] = masks.get(c, 0) | 1 << i
    full, last = (1 << m) - 1, 1 << (m - 1)
    up, down, score = full, 0, m
    best, end = budget + 1, -1
    for j, c in enumerate(text):
        eq = masks.get(c, 0)
        diagonal = ((((eq & up) + up) ^ up) | eq) | down
        rise = down | (~(diagonal | up) & full)
        fall = up & diagonal
        if rise & last:
            score += 1
        elif fall & last:
            score -= 1
        rise, fall = (rise << 1) & full, (fall << 1) & full
        up = fall | (~(diagonal | rise) & full)
        down = rise & diagonal
        if score < best:
            best, end = score, j + 1
            if not best:
                break
    return (best, end) if end >= 0 else None


class Matcher:
    """Pieces of a block of items in one automaton."""

    def __init__(self, items: list[Item]):
        self.items = items
        table: dict[str, list[tuple[int, int]]] = {}
        for k, item in enumerate(items):
            for offset, piece in cut(item.text, item.budget + 1):
                table.setdefault(piece, []).append((k, offset))
        self.automaton = ahocorasick.Automaton()
        for piece, where in table.items():
            self.automaton.add_word(piece, (len(piece), where))
        if table:
            self.automaton.make_automaton()

    def find(self, raw: str | None) -> list[tuple[int, int, int]]:
        """``(item_id, distance, end)`` of the best occurrence of each item that occurs."""
        if not self.items:
            return []
        text = normalise(raw)
        windows: dict[int, list[list[int]]] = {}
        whole: dict[int, int] = {}
        for end, (size, where) in self.automaton.iter(text):
            for k, offset in where:
                item = self.items[k]
                start = end + 1 - size - offset
                if item.short:
                    if not (start and text[start - 1].isalnum()) and not text[end + 1 : end + 2].isalnum():
                        whole.setdefault(k, end + 1)
                    continue
                lo, hi = max(0, start - item.budget), min(len(text), start + len(item.text) + item.budget)
                spans = windows.setdefault(k, [])
                if spans and lo <= spans[-1][1] and lo >= spans[-1][0] - item.budget:
                    spans[-1] = [min(lo, spans[-1][0]), max(hi, spans[-1][1])]
                else:
                    spans.append([lo, hi])
        out = [(self.items[k].item_id, 0, end) for k, end in whole.items()]
        for k, spans in windows.items():
            item, best = self.items[k], None
            for lo, hi in spans:
                at = text.find(item.text, lo, hi)
                got = (0, at + len(item.text)) if at >= 0 else None
                if got is None and (found := best_occurrence(item.text, text[lo:hi], item.budget)):
                    got = (found[0], lo + found[1])
                if got and (best is None or got < best):
                    best = got
                if best and not best[0]:
                    break
            if best:
                out.append((item.item_id, *best))
        return out


def load_items(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", error_share: float = ERROR_SHARE, short_chars: int = SHORT_CHARS, block_chars: int = BLOCK_CHARS):
    """Blocks of items, each of at most ``block_chars`` characters (or one longer item), read one at a time.

    Items shorter than ``short_chars`` after normalisation must occur unchanged and between word borders. Null and blank
    texts are no items; a null id is one like any other; items repeated under several ids all count.
    """
    block, held = [], 0
    rows = benchmark.select(F.col(id_col).cast("bigint").alias("item_id"), F.col(text_col).alias("text"))
    for row in rows.filter("text is not null").orderBy("item_id", "text").toLocalIterator():
        text = normalise(row.text)
        if not text:
            continue
        if block and held + len(text) > block_chars:
            yield block
            block, held = [], 0
        short = len(text) < short_chars
        block.append(Item(row.item_id, text, 0 if short else int(len(text) * error_share), short))
        held += len(text)
    if block:
        yield block


def matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **rules) -> DataFrame:
    """``(doc_id, item_id, distance, end_char)``: one row for each document row and item that occurs in it.

    ``end_char`` is the end of the best occurrence in the normalised text. Items go
    to the executors in blocks of bounded size, one pass over the documents a block, so any number of items is
    covered. Null and empty texts match nothing; texts are searched whole; an empty table on either side gives no
    rows; nothing is shuffled; other columns are not read.
    """
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).filter("text is not null")
    schema = "doc_id bigint, item_id bigint, distance int, end_char bigint"
    spark, out = docs.sparkSession, None
    for block in load_items(benchmark, **rules):
        shipped = spark.sparkContext.broadcast(block)

        def run(batches, shipped=shipped):
            matcher = Matcher(shipped.value)
            for batch in batches:
                got = [(d.as_py(), *m) for d, t in zip(batch.column(0), batch.column(1), strict=True) for m in matcher.find(t.as_py())]
                columns = list(zip(*got, strict=True)) or [[]] * 4
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "item_id", "distance", "end_char"])

        part = rows.mapInArrow(run, schema)
        out = part if out is None else out.union(part)
    return out if out is not None else spark.createDataFrame([], schema)
