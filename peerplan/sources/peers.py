"""A data source of generated peers, one partition per group."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PeersReader(DataSourceReader):
    def __init__(self, groups: int, size: int) -> None:
        self.groups, self.size = groups, size

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(g) for g in range(self.groups)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(self.size):
            yield (partition.value, partition.value * self.size + i)


class Peers(DataSource):
    """Options: groups, size."""

    @classmethod
    def name(cls) -> str:
        return "peers"

    def schema(self) -> str:
        return "peer_group bigint, peer_id bigint"

    def reader(self, schema) -> DataSourceReader:
        return PeersReader(int(self.options.get("groups", 1)), int(self.options.get("size", 1)))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(Peers)
