"""``coalitions``: a Python data source of pair descriptors, one input partition a shard of a field size; option ``n``
lists the sizes."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Shard(InputPartition):
    def __init__(self, n: int, shard: int, first: int, last: int):
        self.n, self.shard, self.first, self.last = n, shard, first, last


class CoalitionReader(DataSourceReader):
    def __init__(self, sizes: list[int], k: int, shards: int):
        self.sizes, self.k, self.shards = sizes, k, shards

    def partitions(self) -> list[InputPartition]:
        pairs = (self.k + 1) // 2
        return [Shard(n, p, p * pairs // self.shards, (p + 1) * pairs // self.shards) for n in self.sizes for p in range(self.shards)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        from edge_credit.functions.kernel import pair_sizes

        n = partition.n
        sizes = pair_sizes(n, self.k, "proportional", 0, 0)
        for pair in range(partition.first, partition.last):
            for side in (0, 1):
                yield n, partition.shard, pair, side, int(sizes[pair] if side == 0 else n - sizes[pair])


class CoalitionSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "coalitions"

    def schema(self) -> str:
        return "n int, shard int, pair_id bigint, side int, size int"

    def reader(self, schema) -> DataSourceReader:
        return CoalitionReader([int(n) for n in str(self.options["n"]).split(",")], *(int(self.options[o]) for o in ("k", "shards")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CoalitionSource)
