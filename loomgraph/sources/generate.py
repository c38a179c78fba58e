"""Synthetic graphs of any size from row numbers alone, and a data source for them."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from loomgraph.sources.graphs import symmetric


def make_path(spark: SparkSession, n: int) -> DataFrame:
    return symmetric(spark.range(n - 1).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b")))


def make_grid(spark: SparkSession, side: int) -> DataFrame:
    k = F.col("id")
    right, down = F.when(k % side < side - 1, k + 1), F.when(k + side < side * side, k + side)
    return symmetric(spark.range(side * side).select(k.alias("a"), F.explode(F.array(right, down)).alias("b")).where("b is not null"))


def make_rmat(spark: SparkSession, scale: int, edge_factor: int = 8, seed: int = 1) -> DataFrame:
    """Quadrants of 57, 19, 19 and 5 in 100 by a hash of row, level and seed."""
    a, b = F.lit(0).cast("long"), F.lit(0).cast("long")
    for k in range(scale):
        x = F.pmod(F.xxhash64("id", F.lit(k), F.lit(seed)), F.lit(100))
        a = a + F.when(x >= 76, F.lit(1 << k)).otherwise(F.lit(0))
        b = b + F.when((x >= 95) | ((x >= 57) & (x < 76)), F.lit(1 << k)).otherwise(F.lit(0))
    return symmetric(spark.range(edge_factor << scale).select(a.alias("a"), b.alias("b")))


class _Span(InputPartition):
    def __init__(self, begin: int, end: int):
        self.begin, self.end = begin, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.kind, self.n, self.parts = options.get("kind", "path"), int(options.get("n", 100)), int(options.get("parts", 4))

    def partitions(self) -> list[InputPartition]:
        total = self.n * self.n if self.kind == "grid" else self.n
        step = max(1, -(-total // self.parts))
        return [_Span(b, min(total, b + step)) for b in range(0, total, step)]

    def read(self, partition: _Span) -> Iterator[tuple]:
        n = self.n
        for k in range(partition.begin, partition.end):
            if self.kind == "grid":
                if k % n < n - 1:
                    yield k, k + 1
                if k + n < n * n:
                    yield k, k + n
            elif k + 1 < n:
                yield k, k + 1


class GraphGen(DataSource):
    """``spark.read.format("graphgen")``: pairs of a path or grid; options kind, n, parts."""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "a long, b long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
