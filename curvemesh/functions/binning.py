"""Binning of columns to mesh coordinates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def bin_linear(c: Column, lo: float, hi: float, n: int) -> Column:
    """One of ``n`` equal bins of ``[lo, hi]``; values outside go to the border bins."""
    at = F.floor((c.cast("double") - F.lit(float(lo))) * F.lit(n / (hi - lo)))
    return F.least(F.greatest(at, F.lit(0).cast("bigint")), F.lit(n - 1).cast("bigint"))


def bin_date(c: Column, days: int, origin: str) -> Column:
    return F.floor(F.datediff(c, F.lit(origin).cast("date")) / F.lit(days)).cast("bigint")


def bin_hash(c: Column, n: int) -> Column:
    return F.pmod(F.xxhash64(c), F.lit(n))


def bin_dict(df: DataFrame, column: str, name: str, max_values: int = 1_000_000) -> DataFrame:
    """Adds the dense rank of a text column's value among its distinct values (at most ``max_values``)."""
    values = df.select(F.col(column).alias("__v")).distinct().limit(max_values + 1)
    ranks = values.select("__v", (F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("__v")) - 1).alias(name))
    return df.join(ranks, F.col(column) == F.col("__v")).drop("__v")


def bin_quantile(df: DataFrame, column: str, n: int, name: str, accuracy: int = 10_000) -> DataFrame:
    """Adds one of ``n`` bins with about equally many rows, from approximate quantiles of all rows (``n - 1`` numbers)."""
    edges = df.select(F.percentile_approx(column, [i / n for i in range(1, n)], accuracy).alias("__q"))
    return df.crossJoin(F.broadcast(edges)).withColumn(name, F.size(F.filter("__q", lambda q: q < F.col(column))).cast("bigint")).drop("__q")
