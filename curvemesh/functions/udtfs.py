"""Table functions for SQL users: key intervals of a box, cells of a ring, nodes on a route."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from curvemesh.functions.curves import curve_ranges
from curvemesh.spec import CurveSpec


@udtf(returnType="lo bigint, hi bigint")
class CurveRanges:
    """``curve_ranges(x0, y0, x1, y1, side)``: intervals that cover ``[x0, x1) × [y0, y1)``."""

    def eval(self, x0: int, y0: int, x1: int, y1: int, side: int):
        yield from curve_ranges(CurveSpec.of(side), x0, y0, x1, y1, 1_000_000)


@udtf(returnType="x int, y int")
class RingCells:
    """``ring_cells(w, l, g)``: cells of the ring of width ``g`` round a rectangle at the origin."""

    def eval(self, w: int, l: int, g: int):  # noqa: E741
        for y in range(-g, l + g):
            for x in range(-g, w + g):
                if not (0 <= x < w and 0 <= y < l):
                    yield x, y


@udtf(returnType="step int, tx int, ty int, tz int")
class Route:
    """``route(ax, ay, az, bx, by, bz, nx, ny, nz)``: nodes passed on the shorter way, x then y then z."""

    def eval(self, ax: int, ay: int, az: int, bx: int, by: int, bz: int, nx: int, ny: int, nz: int):
        at, step = [ax, ay, az], 0
        yield (step, *at)
        for axis, (to, n) in enumerate(((bx, nx), (by, ny), (bz, nz))):
            d = (to - at[axis]) % n
            d = d if 2 * d <= n else d - n
            for _ in range(abs(d)):
                at[axis], step = (at[axis] + (1 if d > 0 else -1)) % n, step + 1
                yield (step, *at)


def register(spark: SparkSession) -> None:
    for name, f in (("curve_ranges", CurveRanges), ("ring_cells", RingCells), ("route", Route)):
        spark.udtf.register(name, f)
