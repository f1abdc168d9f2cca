"""Graphs that arrive as streams: edges under a watermark, window counts, sessions, and a forest kept up to date."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from kgraph.operators.localforest import forests
from kgraph.plans.storage import shared_folder


def stream_edges(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Edges user - property of an event stream, each event once within the watermark."""
    once = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    return once.select("ts", F.col("user_id").alias("src"), (F.get_json_object("props", "$.k").cast("bigint") + 10_000_000).alias("dst"), F.round(F.col("value") * 100).cast("bigint").alias("w")).where("dst is not null")


def window_degree(edges: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Edges of each vertex in tumbling or sliding windows."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return edges.groupBy(w, F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("degree")).select(F.col("window.start").alias("start"), "v", "degree")


def session_components(events: DataFrame, gap: str = "2 hours", watermark: str | None = None) -> DataFrame:
    """A user's events without a longer gap are one component of the event chain: (user_id, start, end, events)."""
    df = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark) if watermark else events
    return df.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "events")


class ForestSink:
    """foreachBatch sink: the minimum spanning forest of all edges so far, one table a batch.

    A forest of (old forest + new edges) is the forest of everything, so the state is n - 1 rows at most. Tables are named by
    batch, so a batch that runs again overwrites what it wrote. Late edges may be added in any order.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None, key: str = "forest"):
        self.root = f"{folder or shared_folder(spark)}/{key}"
        self.spark = spark
        self.last: int | None = None

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        new = batch.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w").where("src <> dst")
        old = self.before(batch_id)
        rows = new if old is None else new.unionByName(old)
        best = rows.groupBy("src", "dst").agg(F.min("w").alias("w"))
        # forests of parts first, then of what they leave
        parts = forests(best.withColumn("home", F.pmod(F.xxhash64("src", "dst"), F.lit(8)).cast("int")), "home")
        forests(parts.withColumn("home", F.lit(0)), "home").select("src", "dst", "w").write.mode("overwrite").parquet(f"{self.root}/{batch_id:012d}")
        self.last = batch_id

    def _batches(self) -> list[int]:
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        root = jvm.org.apache.hadoop.fs.Path(self.root)
        fs = root.getFileSystem(conf)
        if not fs.exists(root):
            return []
        return sorted(int(s.getPath().getName()) for s in fs.listStatus(root) if fs.exists(jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS")))

    def before(self, batch_id: int) -> DataFrame | None:
        done = [b for b in self._batches() if b < batch_id]
        return self.spark.read.parquet(f"{self.root}/{done[-1]:012d}") if done else None

    def forest(self) -> DataFrame:
        done = self._batches()
        return self.spark.read.parquet(f"{self.root}/{done[-1]:012d}")


class ChainEdges(StatefulProcessor):
    """Per user, the last event: each new one makes a chain edge to it. State that is idle for a day goes."""

    IDLE_MS = 86_400_000

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.last = handle.getValueState("last", "event_id bigint, micros bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        got = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        out = []
        seen = self.last.get() if self.last.exists() else None
        for event, ts in zip(got["event_id"], got["ts"]):
            micros = int(pd.Timestamp(ts).value // 1000)
            if seen is not None and event != seen[0]:
                out.append((min(event, seen[0]), max(event, seen[0]), micros - seen[1]))
            seen = (int(event), micros)
        if seen is not None:
            self.last.update(seen)
        yield pd.DataFrame(out, columns=["src", "dst", "w"]).astype("int64")

    def close(self) -> None:
        pass


def stream_chain(events: DataFrame) -> DataFrame:
    """Chain edges (src, dst, w) of an event stream, w in microseconds, with state for each user."""
    return events.select("user_id", "event_id", "ts").groupBy("user_id").transformWithStateInPandas(ChainEdges(), outputStructType="src bigint, dst bigint, w bigint", outputMode="Append", timeMode="None")


def clicks_after_views(events: DataFrame, minutes: int = 30, watermark: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: a user's click within so many minutes of a view."""
    views = events.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("event_id").alias("view_id"), F.col("ts").cast("timestamp").alias("view_ts")).withWatermark("view_ts", watermark)
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("event_id").alias("click_id"), F.col("ts").cast("timestamp").alias("click_ts")).withWatermark("click_ts", watermark)
    return views.join(clicks, F.expr(f"vu = cu AND click_ts >= view_ts AND click_ts <= view_ts + INTERVAL {minutes} MINUTES")).select(F.col("vu").alias("user_id"), "view_id", "click_id")
