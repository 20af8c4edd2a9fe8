"""Byte-level BPE encoding and decoding as a monoid tree reduction.

A text is halved until a piece is short, pieces are encoded on their own, and
neighbours are joined up the tree. A join re-encodes only a window round the seam.
The window starts and ends at *anchors*: positions where a character that is surely
no white space is followed by an ASCII white-space character. The pre-tokenising
pattern never matches across such a position, whatever stands on either side, so
tokens outside the window cannot change. If a window holds no anchor it grows, at
most to the whole piece. Decoding concatenates byte strings up the same tree.
"""

from __future__ import annotations

import base64
import hashlib
from functools import lru_cache

import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEAF_CHARS = 4096
WINDOW_CHARS = 48
_SPACE = frozenset(" \t\n\r")


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes -> id, from a file with one base64 token and its rank a line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}


class TreeCodec:
    """Encoder and decoder of one vocabulary; ``encode`` equals a single pass."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, leaf_chars: int = LEAF_CHARS, window_chars: int = WINDOW_CHARS):
        if leaf_chars < 1 or window_chars < 1:
            raise ValueError("leaf_chars and window_chars must be positive")
        self._base = tiktoken.Encoding("tree", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self._bytes = {i: token for token, i in ranks.items()}
        self.leaf_chars, self.window_chars = leaf_chars, window_chars
        self.names = {i: str(i) for i in self._bytes}

    def encode(self, text: str) -> list[int]:
        return self._encode(text, 0, len(text))

    def _encode(self, text: str, lo: int, hi: int) -> list[int]:
        if hi - lo <= self.leaf_chars:
            return self._base.encode_ordinary(text[lo:hi])
        mid = (lo + hi) // 2
        return self.join(text, lo, mid, hi, self._encode(text, lo, mid), self._encode(text, mid, hi))

    def join(self, text: str, lo: int, mid: int, hi: int, left: list[int], right: list[int]) -> list[int]:
        """Tokens of ``text[lo:hi]`` from those of its two parts."""
        start = self._anchor_before(text, lo, mid)
        end = self._anchor_after(text, mid, hi)
        seam = self._base.encode_ordinary(text[start:end])
        self._drop(left, len(text[start:mid].encode()), -1)
        skip = self._drop(right, len(text[mid:end].encode()), 1)
        left.extend(seam)
        left.extend(right[skip:] if skip else right)
        return left

    def _drop(self, ids: list[int], size: int, direction: int) -> int:
        """Count (direction 1) or remove (-1) the tokens that cover ``size`` bytes."""
        count, token = 0, self._bytes
        while size > 0:
            if direction < 0:
                size -= len(token[ids.pop()])
            else:
                size -= len(token[ids[count]])
                count += 1
        if size:
            raise AssertionError("an anchor lies inside a token")
        return count

    def _anchor_before(self, text: str, lo: int, mid: int) -> int:
        width, upper = self.window_chars, mid
        while upper > lo:
            lower = max(lo, mid - width)
            for at in range(upper - 1, max(lower, lo + 1) - 1, -1):
                if text[at] in _SPACE and not text[at - 1].isspace():
                    return at
            upper, width = lower, width * 2
        return lo

    def _anchor_after(self, text: str, mid: int, hi: int) -> int:
        width, lower = self.window_chars, mid + 1
        while lower < hi:
            upper = min(hi, mid + width)
            for at in range(lower, upper):
                if text[at] in _SPACE and not text[at - 1].isspace():
                    return at
            lower, width = max(lower, upper), width * 2
        return hi

    def decode(self, ids: list[int]) -> bytes:
        """Bytes of a token sequence; halves are decoded and concatenated."""
        return self._decode(ids, 0, len(ids))

    def _decode(self, ids: list[int], lo: int, hi: int) -> bytes:
        if hi - lo <= self.leaf_chars:
            return self._base.decode_bytes(ids[lo:hi])
        mid = (lo + hi) // 2
        return self._decode(ids, lo, mid) + self._decode(ids, mid, hi)


@lru_cache(maxsize=4)
def codec(path: str, pattern: str, leaf_chars: int = LEAF_CHARS, window_chars: int = WINDOW_CHARS) -> TreeCodec:
    """One codec for each Python worker and vocabulary."""
    return TreeCodec(read_ranks(path), pattern, leaf_chars, window_chars)


def encode_documents(docs: DataFrame, vocabulary: str, pattern: str, id_col: str = "doc_id", text_col: str = "text",
                     leaf_chars: int = LEAF_CHARS, keep_ids: bool = True, digests: bool = True) -> DataFrame:
    """``(doc_id, n_tokens[, ids][, ids_sha256, decoded_sha256])``, one row for each input row.

    ``vocabulary`` is a path readable on every executor. ``ids`` is an array of int.
    Digests are those of the decimal ids joined by commas and of the decoded bytes.
    Null and empty texts give no tokens; very long texts cost memory in proportion
    to their own length; nothing is shuffled; other columns are not read.
    """
    fields = [("doc_id", pa.int64()), ("n_tokens", pa.int64())]
    fields += [("ids", pa.list_(pa.int32()))] if keep_ids else []
    fields += [("ids_sha256", pa.string()), ("decoded_sha256", pa.string())] if digests else []
    schema = pa.schema(fields)
    ddl = "doc_id bigint, n_tokens bigint" + ", ids array<int>" * keep_ids + ", ids_sha256 string, decoded_sha256 string" * digests

    def run(batches):
        c = codec(vocabulary, pattern, leaf_chars)
        name = c.names.__getitem__
        for batch in batches:
            counts, ids_out, sha_ids, sha_text = [], [], [], []
            for text in batch.column(1):
                ids = c.encode(text.as_py() or "")
                counts.append(len(ids))
                if keep_ids:
                    ids_out.append(ids)
                if digests:
                    sha_ids.append(hashlib.sha256(",".join(map(name, ids)).encode()).hexdigest())
                    sha_text.append(hashlib.sha256(c.decode(ids)).hexdigest())
            columns = [batch.column(0), counts, *([ids_out] if keep_ids else []), *([sha_ids, sha_text] if digests else [])]
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) if isinstance(x, list) else x for x, f in zip(columns, schema, strict=True)], schema=schema)

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, ddl)


def decode_documents(encoded: DataFrame, vocabulary: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """``(doc_id, text)`` from arrays of ids; bytes that are no UTF-8 become U+FFFD. Null ids give an empty text."""
    schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])

    def run(batches):
        c = codec(vocabulary, pattern)
        for batch in batches:
            texts = [c.decode(ids.as_py() or []).decode("utf-8", "replace") for ids in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], schema=schema)

    return encoded.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id bigint, text string")
