"""``format("cube_lattice")``: vertices of a lattice as a Python data source, split over partitions.

Options: ``radices`` (comma-separated levels a dimension, "aggregated away" included) and
``partitions``.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, radices: list[int], partitions: int):
        self.radices, self.parts, self.n = radices, partitions, 1
        for x in radices:
            self.n *= x

    def partitions(self) -> list[_Range]:
        cut = [self.n * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cut, cut[1:], strict=False) if a < b]

    def read(self, partition: _Range) -> Iterator[tuple]:
        for v in range(partition.first, partition.last):
            levels, rest = [], v
            for x in self.radices:
                levels.append(x - 1 - rest % x)
                rest //= x
            yield v, levels, sum(k < x - 1 for k, x in zip(levels, self.radices, strict=True))


class LatticeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "cube_lattice"

    def schema(self) -> str:
        return "view_id long, levels array<int>, level_no int"

    def reader(self, schema) -> _Reader:
        return _Reader([int(x) for x in self.options["radices"].split(",")], int(self.options.get("partitions", "4")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LatticeSource)
