"""Curve keys as column expressions.

A key is built level by level from look-ups in small constant arrays, which stay
inside whole-stage code generation. Deep curves go through one projection a level.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from curvemesh.functions import motifs
from curvemesh.spec import CurveSpec


def _table(values: list[int]) -> Column:
    return F.expr(f"array({','.join(map(str, values))})")


def _int(c: Column) -> Column:
    return c.cast("int")


def _div(a: Column, n: int) -> Column:
    """Integer quotient of non-negative integers."""
    return F.floor(a / F.lit(n)).cast("bigint") if n != 1 else a.cast("bigint")


def curve_key(x: Column, y: Column, spec: CurveSpec) -> Column:
    """Position of cell ``(x, y)`` on the curve, from 0. Null for a null coordinate or a cell outside the square."""
    x, y = x.cast("bigint"), y.cast("bigint")
    key, state, size = F.lit(0).cast("bigint"), F.lit(0), spec.side
    for k in spec.factors:
        size //= k
        at = state * (k * k) + _int(_div(x, size) % k) * k + _int(_div(y, size) % k)
        step = F.get(_table(motifs.encode_table(k)), at)
        key = key * (k * k) + F.shiftright(step, 3)
        state = step.bitwiseAND(F.lit(7))
    inside = (x >= 0) & (x < spec.side) & (y >= 0) & (y < spec.side)
    return F.when(inside, key)


def with_curve_key(df: DataFrame, spec: CurveSpec, x: str = "x", y: str = "y", name: str = "curve_key") -> DataFrame:
    """As ``curve_key``, one projection a level: the plan grows linearly with the depth."""
    if len(spec.factors) <= 4:
        return df.withColumn(name, curve_key(F.col(x), F.col(y), spec))
    out = df.withColumn("__key", F.lit(0).cast("bigint")).withColumn("__state", F.lit(0))
    size = spec.side
    for k in spec.factors:
        size //= k
        at = F.col("__state") * (k * k) + _int(_div(F.col(x), size) % k) * k + _int(_div(F.col(y), size) % k)
        out = out.withColumn("__step", F.get(_table(motifs.encode_table(k)), at))
        out = out.withColumn("__key", F.col("__key") * (k * k) + F.shiftright("__step", 3)).withColumn("__state", F.col("__step").bitwiseAND(F.lit(7)))
    inside = (F.col(x) >= 0) & (F.col(x) < spec.side) & (F.col(y) >= 0) & (F.col(y) < spec.side)
    return out.withColumn(name, F.when(inside, F.col("__key"))).drop("__key", "__state", "__step")


def curve_cell(pos: Column, spec: CurveSpec) -> Column:
    """``STRUCT<x, y>`` of a position; null outside the curve."""
    pos = pos.cast("bigint")
    x, y, state, left = F.lit(0).cast("bigint"), F.lit(0).cast("bigint"), F.lit(0), spec.side * spec.side
    for k in spec.factors:
        left //= k * k
        step = F.get(_table(motifs.decode_table(k)), state * (k * k) + _int(_div(pos, left) % (k * k)))
        cell = F.shiftright(step, 3)
        x, y = x * k + _div(cell, k), y * k + cell % k
        state = step.bitwiseAND(F.lit(7))
    return F.when((pos >= 0) & (pos < spec.side * spec.side), F.struct(x.alias("x"), y.alias("y")))


def hilbert_key(x: Column, y: Column, n: int) -> Column:
    return curve_key(x, y, CurveSpec(2**n, (2,) * n))


def mpeano_key(x: Column, y: Column, m: int) -> Column:
    return curve_key(x, y, CurveSpec(3**m, (3,) * m))


def quintic_key(x: Column, y: Column, p: int) -> Column:
    return curve_key(x, y, CurveSpec(5**p, (5,) * p))


def rowmajor_key(x: Column, y: Column, nx: int) -> Column:
    return y.cast("bigint") * nx + x


def colmajor_key(x: Column, y: Column, ny: int) -> Column:
    return x.cast("bigint") * ny + y


def snake_key(x: Column, y: Column, nx: int) -> Column:
    """Row-major with every other row reversed."""
    return y.cast("bigint") * nx + F.when(y % 2 == 0, x).otherwise(F.lit(nx - 1) - x)


def morton_key(x: Column, y: Column, bits: int) -> Column:
    """Bits of both coordinates interleaved, x lowest."""
    key = F.lit(0).cast("bigint")
    for b in range(bits):
        for c, shift in ((x, 2 * b), (y, 2 * b + 1)):
            bit = F.shiftright(c.cast("bigint"), b).bitwiseAND(F.lit(1).cast("bigint"))
            key = key.bitwiseOR(F.shiftleft(bit, shift))
    return key


def curve_key_arrow(spec: CurveSpec):
    """Vectorised key for a curve too deep for an expression: an Arrow-batched function of two columns."""
    side, factors = spec.side, spec.factors
    tables = [np.array(motifs.encode_table(k)) for k in factors]

    @F.pandas_udf("bigint")
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        bad = x.isna() | y.isna() | (x < 0) | (y < 0) | (x >= side) | (y >= side)
        a, b = x.where(~bad, 0).to_numpy(dtype=np.int64), y.where(~bad, 0).to_numpy(dtype=np.int64)
        key, state, size = np.zeros(len(a), dtype=np.int64), np.zeros(len(a), dtype=np.int64), side
        for k, table in zip(factors, tables, strict=True):
            size //= k
            step = table[state * k * k + (a // size % k) * k + b // size % k]
            key, state = key * k * k + (step >> 3), step & 7
        return pd.Series(key, dtype="Int64").mask(pd.Series(bad.to_numpy()))

    return run


def motif_table(spark: SparkSession, radix: int) -> DataFrame:
    """Level-1 motif: ``(radix, rank, x, y, entry, exit)``."""
    rows = [(radix, r, *cell, "%d%d" % a, "%d%d" % b) for r, (cell, a, b) in enumerate(motifs.visits(radix))]
    return spark.createDataFrame(rows, "radix int, rank int, x int, y int, entry string, exit string")


def _dividing(value: Column, prime: int):
    """Fold to the largest exponent so far whose power divides ``value``."""
    return lambda acc, i: F.when(value % F.pow(F.lit(prime), i).cast("bigint") == 0, i).otherwise(acc)


def factor_side(side: Column) -> Column:
    """``STRUCT<n, m, p, rest>``: exponents of 2, 3, 5 and what is left of a positive integer."""
    left, parts = side.cast("bigint"), []
    for prime, most in ((2, 50), (3, 32), (5, 22)):
        # the largest power of the prime that divides the side
        n = F.aggregate(F.sequence(F.lit(1), F.lit(most)), F.lit(0), _dividing(left, prime))
        parts.append(n)
        left = F.floor(left / F.pow(F.lit(prime), n).cast("bigint")).cast("bigint")
    return F.struct(parts[0].alias("n"), parts[1].alias("m"), parts[2].alias("p"), left.alias("rest"))


def side_coverage(spark: SparkSession, max_side: int) -> DataFrame:
    """``(factor_set, n_sides)``: sides up to ``max_side`` made of {2}, {2,3} and {2,3,5}."""
    f = factor_side(F.col("id"))
    sides = spark.range(1, max_side + 1).select(f.alias("f")).filter("f.rest = 1")
    sets = F.array(*[F.when(c, F.lit(s)) for s, c in (("2", (F.col("f.m") == 0) & (F.col("f.p") == 0)), ("2,3", F.col("f.p") == 0), ("2,3,5", F.lit(True)))])
    return sides.select(F.explode(F.array_compact(sets)).alias("factor_set")).groupBy("factor_set").agg(F.count("*").alias("n_sides"))


def curve_audit(spark: SparkSession, spec: CurveSpec, cells: DataFrame | None = None) -> DataFrame:
    """Violations of the four properties of the curve: ``(check_name, violations)``, on all cells or on distinct ``cells(x, y)`` of its square.

    Steps are compared by a join of neighbouring positions, so no window spans the whole curve.
    """
    n = spec.side
    if cells is None:
        cells = spark.range(n * n).select((F.col("id") % n).alias("x"), F.floor(F.col("id") / n).alias("y"))
    keyed = with_curve_key(cells, spec)
    after = keyed.select((F.col("curve_key") - 1).alias("k"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    steps = keyed.join(after, F.col("curve_key") == F.col("k")).agg(F.count_if(F.abs(F.col("x") - F.col("x1")) + F.abs(F.col("y") - F.col("y1")) != 1).alias("v"))
    back = keyed.select("x", "y", curve_cell(F.col("curve_key"), spec).alias("c"))
    return (
        keyed.agg((F.count("*") - F.count_distinct("curve_key")).alias("v")).select(F.lit("bijection").alias("check_name"), F.col("v").alias("violations"))
        .union(steps.select(F.lit("unit_step"), "v"))
        .union(keyed.agg((F.count_if((F.col("curve_key") == 0) & (F.col("x") + F.col("y") != 0)) + F.count_if((F.col("curve_key") == n * n - 1) & ((F.col("x") != n - 1) | (F.col("y") != 0)))).alias("v")).select(F.lit("ends_on_axis"), "v"))
        .union(back.agg(F.count_if((F.col("c.x") != F.col("x")) | (F.col("c.y") != F.col("y"))).alias("v")).select(F.lit("round_trip"), "v"))
    )


def curve_ranges(spec: CurveSpec, x0: int, y0: int, x1: int, y1: int, max_ranges: int = 64) -> list[tuple[int, int]]:
    """Key intervals ``[lo, hi)`` that cover the box ``[x0, x1) × [y0, y1)``.

    Squares inside the box give one interval each, squares across its border are opened, and the nearest
    intervals are merged until at most ``max_ranges`` are left: a superset of the box, exact with enough ranges.
    """
    def walk(level: int, x: int, y: int, size: int, state: int, lo: int) -> Iterator[tuple[int, int]]:
        if x >= x1 or y >= y1 or x + size <= x0 or y + size <= y0:
            return
        if x0 <= x and y0 <= y and x + size <= x1 and y + size <= y1:
            yield lo, lo + size * size
            return
        k = spec.factors[level]
        small, table = size // k, motifs.decode_table(k)
        for rank in range(k * k):
            cell, nxt = divmod(table[state * k * k + rank], 8)
            yield from walk(level + 1, x + cell // k * small, y + cell % k * small, small, nxt, lo + rank * small * small)

    out: list[tuple[int, int]] = []
    for lo, hi in walk(0, 0, 0, spec.side, 0, 0):
        if out and out[-1][1] == lo:
            out[-1] = (out[-1][0], hi)
        else:
            out.append((lo, hi))
    while len(out) > max_ranges:
        gaps = [b[0] - a[1] for a, b in zip(out, out[1:], strict=False)]
        i = gaps.index(min(gaps))
        out[i : i + 2] = [(out[i][0], out[i + 1][1])]
    return out
