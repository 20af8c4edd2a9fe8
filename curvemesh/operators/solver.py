"""Nine-point operator and conjugate gradients on active points, in three layouts.

Coefficients are ours: weights ``4·min(d, d')`` to edge neighbours and ``min(d, d')`` to corner neighbours
from an integer depth ``d``, none towards land, and the sum of the weights plus ``phi`` on the
diagonal. The matrix is symmetric positive definite and its rows add up to ``phi``.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.operators.partition import neighbours
from curvemesh.scratch import cut


def build_operator(points: DataFrame, phi: int, nx: int) -> DataFrame:
    """``points(x, y, depth)`` -> sparse rows ``(row_id, col_id, coef)``; a point's id is ``y·nx + x``."""
    steps = F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy"), F.lit(1 if dx and dy else 4).alias("w")) for dx, dy in neighbours(True)])
    ident = (F.col("y") * nx + F.col("x")).cast("bigint")
    asks = points.select(ident.alias("row_id"), F.col("depth").alias("d0"), F.col("x").alias("x0"), F.col("y").alias("y0"), F.explode(steps).alias("s"))
    asks = asks.select("row_id", "d0", (F.col("x0") + F.col("s.dx")).alias("x"), (F.col("y0") + F.col("s.dy")).alias("y"), F.col("s.w").alias("w"))
    off = asks.join(points, ["x", "y"]).select("row_id", ident.alias("col_id"), (F.col("w") * F.least("d0", "depth")).cast("bigint").alias("w"))
    flux = off.groupBy("row_id").agg(F.sum("w").alias("w"))
    diag = points.select(ident.alias("id")).join(flux, F.col("id") == F.col("row_id"), "left").select(F.col("id").alias("row_id"), F.col("id").alias("col_id"), (F.coalesce("w", F.lit(0)) + phi).cast("bigint").alias("coef"))
    return off.select("row_id", "col_id", (-F.col("w")).alias("coef")).union(diag)


def matvec_rows(a: DataFrame, x: DataFrame) -> DataFrame:
    """Relational form: ``x(id, value)`` joined on the column, summed by row (partially before the shuffle)."""
    return a.join(x, F.col("col_id") == F.col("id")).groupBy("row_id").agg(F.sum(F.col("coef") * F.col("value")).alias("value")).select(F.col("row_id").alias("id"), "value")


def matvec_packed(a: DataFrame, x: DataFrame, parts: DataFrame) -> DataFrame:
    """Land-free form: each part multiplies its compressed rows with its own points and halo, by indirect addressing.

    ``parts(id, part)``. Only halo values move to other parts; a part's rows and vector fit in a task.
    """
    rows = a.join(parts.select(F.col("id").alias("row_id"), "part"), "row_id")
    need = rows.select(F.col("part").alias("for_part"), F.col("col_id").alias("id")).distinct().join(x, "id")
    schema = pa.schema([("id", pa.int64()), ("value", pa.float64())])

    def run(left, right):
        ids, v = right.column("id").to_numpy(), right.column("value").to_numpy().astype(np.float64)
        order = np.argsort(ids)
        r, c, k = (left.column(n).to_numpy() for n in ("row_id", "col_id", "coef"))
        rows_, at = np.unique(r, return_inverse=True)
        out = np.bincount(at, weights=k * v[order][np.searchsorted(ids[order], c)], minlength=len(rows_))
        return pa.table([pa.array(rows_), pa.array(out)], schema=schema)

    return rows.groupBy("part").cogroup(need.groupBy("for_part")).applyInArrow(run, "id bigint, value double")


def matvec_blocks(points: DataFrame, x: DataFrame, phi: int, nx: int, bsx: int, bsy: int) -> DataFrame:
    """Padded form: each block, land included, with a ring of neighbours; regular strides and zero depth on land."""
    ident = (F.col("y") * nx + F.col("x")).cast("bigint")
    vals = points.withColumn("id", ident).join(x, "id")
    lx, ly = F.col("x") % bsx, F.col("y") % bsy
    side = lambda c, n: F.array_compact(F.array(F.lit(0), F.when(c == 0, F.lit(-1)), F.when(c == n - 1, F.lit(1))))
    spread = vals.withColumn("i", F.explode(side(lx, bsx))).withColumn("j", F.explode(side(ly, bsy)))
    spread = spread.select((F.floor(F.col("x") / bsx) + F.col("i")).alias("bx"), (F.floor(F.col("y") / bsy) + F.col("j")).alias("by"), "x", "y", "depth", "value")

    def run(key, t):
        bx, by = (k.as_py() for k in key)
        d, v = np.zeros((bsy + 2, bsx + 2)), np.zeros((bsy + 2, bsx + 2))
        j, i = t.column("y").to_numpy() - by * bsy + 1, t.column("x").to_numpy() - bx * bsx + 1
        d[j, i], v[j, i] = t.column("depth").to_numpy(), t.column("value").to_numpy()
        c, out = (slice(1, -1), slice(1, -1)), np.zeros((bsy, bsx))
        for dx, dy in neighbours(True):
            n = (slice(1 + dy, bsy + 1 + dy), slice(1 + dx, bsx + 1 + dx))
            out += (1 if dx and dy else 4) * np.minimum(d[c], d[n]) * (v[c] - v[n])
        out += phi * v[c]
        yy, xx = np.nonzero(d[c])
        ids = (yy + by * bsy) * nx + xx + bx * bsx
        return pa.table([pa.array(ids.astype(np.int64)), pa.array(out[yy, xx])], names=["id", "value"])

    return spread.groupBy("bx", "by").applyInArrow(run, "id bigint, value double")


@dataclass
class SolveReport:
    """What a solve took."""

    variant: str
    iterations: int = 0
    reductions: int = 0
    matvecs: int = 0
    residuals: list[float] = field(default_factory=list)


def precondition(a: DataFrame, kind: str) -> DataFrame:
    """``(id, m)``: what a residual is multiplied with. 'none' or 'diag'; 'poly' adds one reduction-free step to 'diag'."""
    diag = a.filter("row_id = col_id").select(F.col("row_id").alias("id"), F.col("coef").alias("d"))
    return diag.select("id", (F.lit(1.0) if kind == "none" else F.lit(1.0) / F.col("d")).alias("m"))


def _apply(a: DataFrame, state: DataFrame, kind: str, source: str, name: str, report: SolveReport) -> DataFrame:
    """Adds ``name`` = M⁻¹ ``source``. The polynomial is (2 − D⁻¹A) D⁻¹, one more product and no reduction."""
    base = state.withColumn(name, F.col("m") * F.col(source))
    if kind != "poly":
        return base
    base = cut(base)
    report.matvecs += 1
    more = matvec_rows(a, base.select("id", F.col(name).alias("value"))).select(F.col("id").alias("qid"), F.col("value").alias("q"))
    return base.join(more, F.col("id") == F.col("qid")).withColumn(name, F.col(name) * 2 - F.col("m") * F.col("q")).drop("q", "qid")


def pcg(a: DataFrame, b: DataFrame, tol: float = 1e-8, max_iter: int = 200, variant: str = "single", precond: str = "diag") -> tuple[DataFrame, SolveReport]:
    """Solve ``A x = b``; ``b(id, value)``. Returns ``(id, value)`` and a report.

    'single' merges both inner products of an iteration in one reduction; 'classic' needs two. Every
    iteration writes its vectors as a table, so lost executors cost tasks only; scalars come to the driver.
    Stops when the residual norm falls below ``tol`` times that of ``b``.
    """
    if variant not in ("single", "classic"):
        raise ValueError(f"unknown variant {variant!r}")
    a = cut(a, "operator")
    report = SolveReport(variant)
    m = precondition(a, precond)
    zero = F.lit(0.0)
    state = b.join(m, "id").select("id", "m", zero.alias("x"), F.col("value").cast("double").alias("r"), zero.alias("p"), zero.alias("s"))
    start = None

    def with_product(df: DataFrame, source: str, name: str) -> DataFrame:
        report.matvecs += 1
        w = matvec_rows(a, df.select("id", F.col(source).alias("value"))).select(F.col("id").alias("wid"), F.col("value").alias(name))
        return df.join(w, F.col("id") == F.col("wid")).drop("wid")

    def reduce(df: DataFrame, **pairs) -> dict[str, float]:
        report.reductions += 1
        row = df.agg(*[F.sum(e).alias(n) for n, e in pairs.items()]).first()
        return {n: row[n] or 0.0 for n in pairs}

    r, u, w, p, q, z = (F.col(c) for c in ("r", "u", "w", "p", "q", "z"))
    if variant == "single":
        gamma_old = alpha = None
        while report.iterations < max_iter:
            state = cut(with_product(cut(_apply(a, state, precond, "r", "u", report)), "u", "w"))
            dots = reduce(state, g=r * u, d=w * u, rr=r * r)
            start = dots["rr"] if start is None else start
            report.residuals.append(dots["rr"] ** 0.5)
            if dots["rr"] <= tol * tol * start or not dots["rr"]:
                break
            beta = dots["g"] / gamma_old if gamma_old else 0.0
            alpha = dots["g"] / (dots["d"] - beta * dots["g"] / alpha) if gamma_old else dots["g"] / dots["d"]
            gamma_old = dots["g"]
            state = state.select("id", "m", "x", "r", (u + beta * p).alias("p"), (w + beta * F.col("s")).alias("s"))
            state = state.select("id", "m", (F.col("x") + alpha * p).alias("x"), (r - alpha * F.col("s")).alias("r"), "p", "s")
            report.iterations += 1
    else:
        state = cut(_apply(a, state, precond, "r", "z", report))
        dots = reduce(state, g=r * z, rr=r * r)
        start, gamma = dots["rr"], dots["g"]
        state = state.withColumn("p", z)
        report.residuals.append(start**0.5)
        while report.iterations < max_iter and start and dots["rr"] > tol * tol * start:
            state = cut(with_product(cut(state), "p", "q"))
            alpha = gamma / reduce(state, pq=p * q)["pq"]
            state = state.select("id", "m", (F.col("x") + alpha * p).alias("x"), (r - alpha * q).alias("r"), "p", "s")
            state = cut(_apply(a, state, precond, "r", "z", report))
            dots = reduce(state, g=r * z, rr=r * r)
            beta, gamma = dots["g"] / gamma, dots["g"]
            state = state.withColumn("p", z + beta * p)
            report.iterations += 1
            report.residuals.append(dots["rr"] ** 0.5)
    return state.select("id", F.col("x").alias("value")), report
