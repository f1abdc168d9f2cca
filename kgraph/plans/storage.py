"""Cutting lineage: tables written to the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder; where it names none, one in the warehouse, which executors share as well."""
    context = spark.sparkContext
    folder = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        context.setCheckpointDir(f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/kgraph-scratch")
        folder = context.getCheckpointDir()
    return folder


def cut(df: DataFrame, *by: str) -> DataFrame:
    """df as written out and read again. A lost executor then costs the tasks it ran, not the rounds before."""
    path = f"{shared_folder(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    (df.repartition(*by) if by else df).write.parquet(path)
    again = df.sparkSession.read.schema(df.schema).parquet(path)
    again._cut_path = path
    return again


def drop(df: DataFrame) -> None:
    """Deletes what cut() wrote, once nothing reads it any more."""
    path = getattr(df, "_cut_path", None)
    if path:
        jvm = df.sparkSession.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def bucketed(df: DataFrame, key: str, buckets: int) -> DataFrame:
    """df as a table in `buckets` buckets of key, sorted by it: later joins and groupings on key don't move it again.

    For what every round of a loop reads, such as the neighbour lists of flooding. The table lies in the warehouse,
    which executors share; drop_table() removes it.
    """
    name = f"kgraph_{uuid.uuid4().hex}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    again = df.sparkSession.table(name)
    again._table_name = name
    return again


def drop_table(df: DataFrame) -> None:
    name = getattr(df, "_table_name", None)
    if name:
        df.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")
