"""Simulated logins as a data source: spark.read.format("ringsim").option("strategy", "random").option("bots", 50).load()."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RingSim(DataSource):
    """Accounts dealt to bots at random or in a queue's order; one partition a day."""

    @classmethod
    def name(cls) -> str:
        return "ringsim"

    def schema(self) -> str:
        return "user long, ip long, day long, asn long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.accounts, self.bots, self.days, self.k, self.seed = (int(options.get(k, d)) for k, d in (("accounts", 1000), ("bots", 50), ("days", 10), ("k", 20), ("seed", 1)))
        self.strategy = options.get("strategy", "random")
        if self.strategy not in ("random", "queue"):
            raise ValueError("strategy is random or queue")

    def partitions(self):
        return [InputPartition(d) for d in range(1, self.days + 1)]

    def read(self, partition):
        import random

        pick = random.Random(f"{self.seed}|{partition.value}")
        if self.strategy == "random":
            for a in range(self.accounts):
                b = pick.randrange(self.bots)
                yield a, b, partition.value, b
        else:
            order = list(range(self.bots))
            pick.shuffle(order)
            for a in range(min(self.accounts, self.k * self.bots)):
                yield a, order[a // self.k], partition.value, order[a // self.k]


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RingSim)
