"""A striped block source: blocks of consecutive keys dealt over disks in turn, one partition for each disk."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Disk(InputPartition):
    def __init__(self, disk: int):
        self.disk = disk


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.b, self.d = (int(options.get(k, v)) for k, v in (("rows", 0), ("block", 16), ("disks", 4)))

    def partitions(self):
        return [_Disk(i) for i in range(self.d)]

    def read(self, partition):
        for block in range(partition.disk, -(-self.n // self.b), self.d):
            for pos in range(block * self.b, min(self.n, (block + 1) * self.b)):
                yield pos, block, partition.disk


class BlockStripeSource(DataSource):
    """spark.read.format('block_stripes').option('rows', n).option('block', B).option('disks', D): (pos, block, disk)."""

    @classmethod
    def name(cls) -> str:
        return "block_stripes"

    def schema(self) -> str:
        return "pos long, block long, disk int"

    def reader(self, schema):
        return _Reader(self.options)


def register(spark) -> None:
    spark.dataSource.register(BlockStripeSource)
