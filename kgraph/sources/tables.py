"""Readers and writers: the given tables, and edge lists in the usual formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src bigint, dst bigint, w bigint"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Edges (src, dst, w) of a file. text: `src dst [w]` lines separated by blanks, `#` starts a comment; without w it is 1."""
    if fmt == "text":
        lines = spark.read.text(path).where(~F.ltrim("value").startswith("#") & (F.trim("value") != ""))
        part = F.split(F.trim("value"), r"\s+")
        return lines.select(F.get(part, 0).cast("bigint").alias("src"), F.get(part, 1).cast("bigint").alias("dst"), F.coalesce(F.get(part, 2).cast("bigint"), F.lit(1).cast("bigint")).alias("w"))
    reader = spark.read.schema(EDGE_SCHEMA)
    if fmt == "csv":
        return reader.option("header", True).csv(path)
    if fmt in ("parquet", "json", "orc"):
        return getattr(reader, fmt)(path)
    raise ValueError(f"unknown format {fmt}")


def write_result(df: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = None, mode: str = "errorifexists") -> None:
    """A result as files, each machine's part in a folder of its own with partition_by='home'."""
    writer = df.write.mode(mode)
    if partition_by:
        writer = writer.partitionBy(partition_by)
    if fmt not in ("parquet", "orc", "csv", "json"):
        raise ValueError(f"unknown format {fmt}")
    writer.format(fmt).save(path)
