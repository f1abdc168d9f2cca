"""Graphs of known shape, for tests and sweeps; also as a data source named graphgen."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from kgraph.sources.graphs import canonical


def _weighted(df: DataFrame, seed: int) -> DataFrame:
    return canonical(df.withColumn("w", F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(1_000_003))))


def path(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    return _weighted(spark.range(max(0, n - 1)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")), seed)


def cycle(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    return _weighted(spark.range(n).select(F.col("id").alias("src"), F.pmod(F.col("id") + 1, F.lit(n)).alias("dst")), seed)


def star(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    return _weighted(spark.range(1, max(1, n)).select(F.lit(0).cast("bigint").alias("src"), F.col("id").alias("dst")), seed)


def clique(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    return _weighted(spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(n - 1).cast("bigint"))).alias("dst")).where("src < dst"), seed)


def grid(spark: SparkSession, rows: int, columns: int, seed: int = 1) -> DataFrame:
    cells = spark.range(rows * columns)
    right = cells.where(F.pmod(F.col("id"), F.lit(columns)) < columns - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    down = cells.where(F.col("id") < (rows - 1) * columns).select(F.col("id").alias("src"), (F.col("id") + columns).alias("dst"))
    return _weighted(right.unionByName(down), seed)


def gnm(spark: SparkSession, n: int, m: int, seed: int = 1) -> DataFrame:
    """About m random pairs (loops and repeats fall away)."""
    ends = spark.range(m).select(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(n)).alias("src"), F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(n)).alias("dst"))
    return _weighted(ends, seed)


def forest_of_cliques(spark: SparkSession, cliques: int, size: int, seed: int = 1) -> DataFrame:
    one = spark.range(cliques * size).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1).cast("bigint"), F.lit(size - 1).cast("bigint"))).alias("step"))
    pairs = one.select("src", (F.col("src") + F.col("step")).alias("dst")).where(F.floor(F.col("src") / size) == F.floor(F.col("dst") / size))
    return _weighted(pairs, seed)


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts = int(options.get("n", 10)), int(options.get("parts", 4))
        self.shape = options.get("shape", "path")

    def partitions(self) -> list[InputPartition]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Part(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, part: _Part) -> Iterator[tuple]:
        for i in range(part.first, part.last):
            if self.shape == "path" and i + 1 < self.n:
                yield i, i + 1, 1
            elif self.shape == "cycle":
                a, b = sorted((i, (i + 1) % self.n))
                yield a, b, 1
            elif self.shape == "star" and i:
                yield 0, i, 1


class GraphGen(DataSource):
    """spark.dataSource.register(GraphGen); spark.read.format('graphgen').option('shape', 'cycle').option('n', 100).load()"""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "src bigint, dst bigint, w bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
