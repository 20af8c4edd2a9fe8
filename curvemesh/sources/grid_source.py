"""A batch source of mesh cells: ``spark.read.format('curvegrid').option('side', n)``."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from curvemesh.functions import motifs
from curvemesh.spec import CurveSpec


class CurveGrid(DataSource):
    """Cells ``(x, y, curve_key)`` of a square in curve order; each input partition is one segment of the curve."""

    @classmethod
    def name(cls):
        return "curvegrid"

    def schema(self):
        return "x bigint, y bigint, curve_key bigint"

    def reader(self, schema):
        return CurveGridReader(int(self.options.get("side", 16)), int(self.options.get("segments", 4)))


class CurveGridReader(DataSourceReader):
    def __init__(self, side: int, segments: int):
        self.spec, self.segments = CurveSpec.of(side), max(1, segments)

    def partitions(self):
        n = self.spec.side**2
        return [InputPartition((i * n // self.segments, (i + 1) * n // self.segments)) for i in range(self.segments)]

    def read(self, partition):
        lo, hi = partition.value
        tables = {k: motifs.decode_table(k) for k in set(self.spec.factors)}
        for pos in range(lo, hi):
            x = y = state = 0
            left = self.spec.side**2
            for k in self.spec.factors:
                left //= k * k
                cell, state = divmod(tables[k][state * k * k + pos // left % (k * k)], 8)
                x, y = x * k + cell // k, y * k + cell % k
            yield x, y, pos


def register(spark) -> None:
    spark.dataSource.register(CurveGrid)
