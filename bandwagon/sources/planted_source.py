"""The planted generator as a table: spark.read.format("planted").option("n", ...)."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


#: Ids of a block.
BLOCK = 10_000


class Slice(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class PlantedSource(DataSource):
    """Options: n items, m attributes, k clusters, domain, partitions, seed.

    blocks: numbers with commas, of which each stands for BLOCK ids from BLOCK times itself on; they take the place of 0 .. n - 1.
    """

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "item_id bigint, tokens array<bigint>, truth string"

    def reader(self, schema):
        return PlantedReader({k: int(self.options.get(k, v)) for k, v in {"n": 1000, "m": 20, "k": 50, "domain": 2000, "partitions": 4, "seed": 1}.items()}, [int(x) for x in self.options.get("blocks", "").split(",") if x])


class PlantedReader(DataSourceReader):
    def __init__(self, o: dict[str, int], blocks: list[int]):
        self.o, self.blocks = o, blocks

    def partitions(self):
        if self.blocks:
            return [Slice(BLOCK * x, BLOCK * (x + 1)) for x in self.blocks]
        n, p = self.o["n"], self.o["partitions"]
        return [Slice(n * i // p, n * (i + 1) // p) for i in range(p)]

    def read(self, partition):
        import numpy as np

        o = self.o
        for i in range(partition.start, partition.end):
            own = np.random.Generator(np.random.PCG64([o["seed"], 1, i]))
            c = int(own.integers(o["k"]))
            rule = np.random.Generator(np.random.PCG64([o["seed"], 2, c]))
            covered = rule.random(o["m"]) < rule.uniform(0.4, 0.8)
            values = np.where(covered, rule.integers(o["domain"], size=o["m"]), own.integers(o["domain"], size=o["m"]))
            yield i, (values + np.arange(o["m"]) * o["domain"]).tolist(), str(c)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PlantedSource)
