"""A data source that makes lattices: one partition for each band of rows."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Band(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class LatticeReader(DataSourceReader):
    def __init__(self, options):
        self.cols, self.rows, self.band = (int(options.get(k, v)) for k, v in (("cols", 0), ("rows", 0), ("band", 64)))

    def partitions(self):
        return [Band(y, min(y + self.band, self.rows + 1)) for y in range(0, self.rows + 1, self.band)]

    def read(self, partition):
        for y in range(partition.first, partition.last):
            for x in range(self.cols + 1):
                yield x, y


class Lattice(DataSource):
    @classmethod
    def name(cls):
        return "lattice"

    def schema(self):
        return "gx int, gy int"

    def reader(self, schema):
        return LatticeReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(Lattice)
