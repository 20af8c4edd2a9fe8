"""Approximate nearest neighbours with a hash-prefix forest.

Vectors get one long bit string a tree, each bit the side of a random hyperplane, and a tree is
the sorted array of these strings. A query descends every tree to its longest
matching prefix and then ascends in all trees together, one bit at a time, until the trees hold
enough candidates; all candidates of that level are ranked by exact distance.

The rows are dealt in shards of bounded size, each with a forest of its own, and the
queries in blocks. Every pair of shard and block is one task with bounded memory,
and the best of all shards are merged. All shards use the same hyperplanes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from curvemesh.llm.common import Scratch

TREES = 48
BITS = 32
SHARD_ROWS = 8192
QUERY_ROWS = 2048
CANDIDATE_SHARE = 0.4
MIN_CANDIDATES = 256


class PrefixForest:
    """Sorted arrays of hash strings over one shard."""

    def __init__(self, vectors: np.ndarray, trees: int = TREES, bits: int = BITS, seed: int = 7):
        if not 1 <= bits <= 63:
            raise ValueError("bits must be 1 to 63")
        self.vectors, self.trees, self.bits = vectors, trees, bits
        self.planes = np.random.default_rng(seed).standard_normal((trees, vectors.shape[1], bits))
        self.weights = (np.uint64(1) << np.arange(bits - 1, -1, -1, dtype=np.uint64)).astype(np.uint64)
        hashed = self._hash(vectors)
        self.order = np.argsort(hashed, axis=1, kind="stable")
        self.sorted = np.take_along_axis(hashed, self.order, axis=1)

    def _hash(self, x: np.ndarray) -> np.ndarray:
        out = np.empty((self.trees, len(x)), dtype=np.uint64)
        for t in range(self.trees):
            out[t] = ((x @ self.planes[t]) > 0).astype(np.uint64) @ self.weights
        return out

    def _ranges(self, hashed: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
        """Start and end of the rows that share ``depth`` leading bits, for each tree and query."""
        drop = np.uint64(self.bits - depth)
        low = (hashed >> drop) << drop
        high = low + (np.uint64(1) << drop)
        lo, hi = np.empty(hashed.shape, dtype=np.int64), np.empty(hashed.shape, dtype=np.int64)
        for t in range(self.trees):
            lo[t], hi[t] = np.searchsorted(self.sorted[t], low[t]), np.searchsorted(self.sorted[t], high[t])
        return lo, hi

    def search(self, queries: np.ndarray, wanted: int):
        """Yield, for each query, positions of all candidates at the deepest level at which the
        trees together hold ``wanted`` different rows (all rows if none does)."""
        n = len(self.vectors)
        hashed = self._hash(queries)
        left = np.arange(len(queries))
        found: list[np.ndarray | None] = [None] * len(queries)
        for depth in range(self.bits, -1, -1):
            if not len(left):
                break
            lo, hi = self._ranges(hashed[:, left], depth)
            maybe = (hi - lo).sum(0) >= wanted if depth else np.ones(len(left), dtype=bool)
            stay = []
            for k, q in enumerate(left):
                if maybe[k]:
                    seen = np.zeros(n, dtype=bool)
                    for t in range(self.trees):
                        seen[self.order[t, lo[t, k] : hi[t, k]]] = True
                    if not depth or np.count_nonzero(seen) >= wanted:
                        found[q] = np.flatnonzero(seen)
                        continue
                stay.append(q)
            left = np.array(stay, dtype=np.int64)
        return found


def usable(vector: str = "embedding"):
    """Vectors that take part: not null, not empty, all components finite and not all zero."""
    v = F.col(vector)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return v.isNotNull() & (F.size(v) > 0) & F.coalesce(fine, F.lit(False)) & F.exists(v, lambda x: x != 0)


def nearest(rows: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, bits: int = BITS,
            shard_rows: int = SHARD_ROWS, query_rows: int = QUERY_ROWS, candidate_share: float = CANDIDATE_SHARE, min_candidates: int = MIN_CANDIDATES) -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``k`` nearest found for each query, by Euclidean distance in double precision.

    A row is no candidate of the query with its own id. Fewer rows than ``k`` give
    all of them. Ties go to the smaller id. Rows and queries that are null, empty, zero or not
    finite take no part; vectors of different lengths are never compared. Repeated ids are
    searched once each and equal (id, distance) rows both count. An empty table gives no rows;
    other columns are not read. In each shard a search ascends until it holds
    ``candidate_share`` of the shard and ``min_candidates`` rows.
    """
    def shaped(df):
        out = df.select(F.col(id_col).cast("bigint").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("embedding"))
        return out.filter(F.col("vec_id").isNotNull() & usable()).withColumn("dim", F.size("embedding"))

    scratch = Scratch(rows.sparkSession, "forest")
    base = shaped(rows)
    asked = shaped(queries)
    shards = max(1, -(-base.count() // shard_rows))
    blocks = max(1, -(-asked.count() // query_rows))
    dealt = base.withColumn("shard", F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    sent = asked.withColumn("block", F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(blocks)).cast("int")).withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def matrix(table):
        column = table.column("embedding").combine_chunks()
        return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)

    def run(left, right):
        out_q, out_v, out_s = [], [], []
        if left.num_rows and right.num_rows:
            ids, x = left.column("vec_id").to_numpy(), matrix(left)
            qids, q = right.column("vec_id").to_numpy(), matrix(right)
            forest = PrefixForest(x, trees, bits)
            wanted = max(min_candidates, int(candidate_share * len(ids)))
            for i, near in enumerate(forest.search(q, wanted)):
                near = near[ids[near] != qids[i]]
                d = np.sqrt(((x[near] - q[i]) ** 2).sum(1))
                best = np.lexsort((ids[near], d))[:k]
                out_q += [qids[i]] * len(best)
                out_v += ids[near][best].tolist()
                out_s += d[best].tolist()
        return pa.table([pa.array(out_q, pa.int64()), pa.array(out_v, pa.int64()), pa.array(out_s, pa.float64())], schema=schema)

    keys = ("shard", "block", "dim")
    found = dealt.groupBy(*keys).cogroup(sent.groupBy(*keys)).applyInArrow(run, "query_id bigint, vec_id bigint, score double")
    found = scratch.keep(found, "found")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return found.withColumn("rank", place).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
