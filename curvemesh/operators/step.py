"""A small time step: explicit 3D part, implicit surface part, update of the 3D state."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.operators import solver
from curvemesh.operators.partition import neighbours
from curvemesh.scratch import cut


def baroclinic(state: DataFrame) -> DataFrame:
    """One explicit step on whole columns: ``8·v + Σ (neighbour − v)`` over active edge neighbours, level by level.

    Integer levels stay exact; without flux to land the sum of the field grows by 8 exactly.
    """
    steps = F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx, dy in neighbours(False)])
    sent = state.select((F.explode(steps)).alias("s"), "x", "y", "levels").select((F.col("x") + F.col("s.dx")).alias("x"), (F.col("y") + F.col("s.dy")).alias("y"), F.col("levels").alias("theirs"))
    # at most four neighbours a point, so the lists are bounded
    near = sent.groupBy("x", "y").agg(F.collect_list("theirs").alias("near"))
    add = lambda acc, n: F.zip_with(acc, n, lambda a, b: a + b)
    total = F.aggregate("near", F.transform("levels", lambda v: v * 0), add)
    new = F.zip_with("levels", total, lambda v, t: v * (F.lit(8) - F.size("near")) + t)
    return state.join(near, ["x", "y"], "left").select("x", "y", F.when(F.col("near").isNull(), F.transform("levels", lambda v: v * 8)).otherwise(new).alias("levels"))


def barotropic(points: DataFrame, surface: DataFrame, phi: int, nx: int, **solve) -> tuple[DataFrame, solver.SolveReport]:
    """Surface pressure from ``A p = surface``; ``surface(id, value)``."""
    return solver.pcg(solver.build_operator(points, phi, nx), surface, **solve)


def update_3d(state: DataFrame, surface: DataFrame, nx: int) -> DataFrame:
    """Add the surface value to every level of its column."""
    keyed = state.withColumn("id", (F.col("y") * nx + F.col("x")).cast("bigint")).join(surface, "id")
    return keyed.select("x", "y", F.transform("levels", lambda v: v + F.col("value")).alias("levels"))


def run_steps(state: DataFrame, n: int) -> DataFrame:
    """``n`` explicit steps; each is a written table, so lineage never grows."""
    for _ in range(n):
        state = cut(baroclinic(state), "step")
    return state
