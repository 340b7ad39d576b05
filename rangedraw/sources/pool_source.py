"""A data source for SQL users: format("rangedraw_pool") gives the samples of a pool, made by rule in its partitions."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from rangedraw.session import ship


class PoolSource(DataSource):
    """Options: pool_id, lo, size, count, seed, generation (1), partitions (8)."""

    @classmethod
    def name(cls) -> str:
        return "rangedraw_pool"

    def schema(self) -> str:
        return "pool_id string, generation int, pos long, rank long"

    def reader(self, schema) -> DataSourceReader:
        return PoolReader(dict(self.options))


class PoolReader(DataSourceReader):
    def __init__(self, options: dict):
        self.o = options

    def partitions(self) -> list[InputPartition]:
        count, parts = int(self.o["count"]), int(self.o.get("partitions", 8))
        edges = [count * i // parts for i in range(parts + 1)]
        return [InputPartition((a + 1, b)) for a, b in zip(edges, edges[1:]) if a < b]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        first, last = partition.value
        pool, lo, size, seed, g = self.o["pool_id"], int(self.o["lo"]), int(self.o["size"]), self.o["seed"], int(self.o.get("generation", 1))
        edge = (1 << 60) - (1 << 60) % size
        for pos in range(first, last + 1):
            for attempt in range(4):
                u = int(hashlib.md5(f"{seed}|{pool}|pool{g}|{pos}|{attempt}".encode()).hexdigest()[:15], 16)
                if u < edge:
                    yield pool, g, pos, lo + u % size
                    break
            else:
                raise ValueError("four hashes were passed over")


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.dataSource.register(PoolSource)
