"""Files laid out along a curve, and box queries that skip most of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.functions.curves import curve_ranges, with_curve_key
from curvemesh.spec import CurveSpec


def write(df: DataFrame, x: str, y: str, spec: CurveSpec, files: int, path: str) -> str:
    """Range-partition by curve key, sort inside, keep the key as a column so that footers carry its bounds."""
    keyed = with_curve_key(df, spec, x, y)
    keyed.repartitionByRange(files, "curve_key").sortWithinPartitions("curve_key").write.parquet(path)
    return path


def curve_prune(df: DataFrame, x: str, y: str, spec: CurveSpec, box: tuple[int, int, int, int], max_ranges: int = 16) -> DataFrame:
    """The exact box predicate beside a redundant one on key intervals, which reaches the scan as a pushed filter."""
    x0, y0, x1, y1 = box
    near = F.lit(False)
    for lo, hi in curve_ranges(spec, x0, y0, x1, y1, max_ranges):
        near = near | ((F.col("curve_key") >= lo) & (F.col("curve_key") < hi))
    return df.filter(near & (F.col(x) >= x0) & (F.col(x) < x1) & (F.col(y) >= y0) & (F.col(y) < y1))
