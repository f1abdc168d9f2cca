"""Toxicity: logistic regression over hashed words, word pairs and skip-grams, learned by FTRL-proximal.

Each coordinate has its own learning rate, and the L1 term leaves only the weights that matter, so the model is a
short list that every task can hold. A text's features are the distinct hashes of its words, of neighbours and of
words two apart, with A to Z in lower case and without the punctuation around them; a score is the logistic of their weights'
sum. Learning takes at most SAMPLE labelled documents, those of least hash of their id; one task reads them in
an order that hashes give, EPOCHS times over, and keeps nothing but the coordinates.

Edge cases: a null or empty text has no features and gets the bias alone; labels of null ids or null marks are not
used; a document with several labels takes the largest; repeated rows are scored alike; without labels every
score is that of the bias at the start, below 0.5; a row without a doc_id is not held out and teaches nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import Ids, by_batches, mixed, offsets, table, texts, windows

DIMS = 1 << 20
#: The documented bound of the sample that learning may take.
SAMPLE = 12_000
EPOCHS = 4
RATE, SOFT, L1, L2 = 1.0, 1.0, 5.0, 0.01
START_BIAS = -1.0
EDGES = rb"""!"#$%&'()*+,-./:;<=>?@[\]^_`{|}~"""
PAIR, SKIP = np.uint64(0xA24BAED4963EE407), np.uint64(0x9FB21C651E98DF25)


def word_ids(cache: Ids, text: bytes) -> np.ndarray:
    return cache.array(text.lower().split())


def new_cache() -> Ids:
    import xxhash

    return Ids(lambda w: xxhash.xxh64_intdigest(w.strip(EDGES)))


def features(ids: np.ndarray) -> np.ndarray:
    """The distinct coordinates of a text."""
    parts = [mixed(ids), windows(ids, 2) ^ PAIR]
    if len(ids) > 2:
        parts.append(mixed(ids[:-2] * SKIP + ids[2:]))
    return np.unique((np.concatenate(parts) & np.uint64(DIMS - 1)).astype(np.int32))


class Ftrl:
    """Per-coordinate FTRL-proximal with L1 and L2; the bias is a coordinate without L1."""

    def __init__(self, dims: int = DIMS):
        self.z, self.n = np.zeros(dims), np.zeros(dims)
        self.zb, self.nb = 0.0, 0.0

    def weights(self, at: np.ndarray | slice) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= L1, 0.0, -(z - np.sign(z) * L1) / ((SOFT + np.sqrt(n)) / RATE + L2))

    @property
    def bias(self) -> float:
        return START_BIAS - self.zb / ((SOFT + self.nb**0.5) / RATE)

    def learn(self, at: np.ndarray, label: float) -> None:
        w = self.weights(at)
        g = logistic(self.bias + w.sum()) - label
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / RATE * w
        self.n[at] = n + g * g
        b = self.bias - START_BIAS
        self.zb += g - ((self.nb + g * g) ** 0.5 - self.nb**0.5) / RATE * b
        self.nb += g * g


def logistic(x: float) -> float:
    return float(1 / (1 + np.exp(-min(60.0, max(-60.0, x)))))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def sample(labels: DataFrame) -> DataFrame:
    """(doc_id, toxic) of at most SAMPLE documents, none held out."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1) & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    return known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE)


def learned(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray, float]:
    """Coordinates and weights other than 0, and the bias."""
    chosen = F.broadcast(sample(labels).withColumnRenamed("doc_id", "__id"))  # at most SAMPLE rows
    rows = docs.select("doc_id", "text").join(chosen, F.col("doc_id") == F.col("__id")).groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.min("text").alias("text"))

    def make():
        cache = new_cache()

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [features(word_ids(cache, t)) for t in texts(batch)]
            lists = pa.ListArray.from_arrays(pa.array(offsets([len(f) for f in found])), pa.array(np.concatenate(found)))
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic").cast(pa.int32()), lists], ["doc_id", "toxic", "at"])

        return kernel

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Ftrl()
        for batch in batches:
            ends, values = batch.column("at").offsets.to_numpy(), batch.column("at").values.to_numpy()
            for label, a, b in zip(batch.column("toxic").to_pylist(), ends, ends[1:]):
                model.learn(values[a:b], float(label))
        w = model.weights(slice(None))
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array([-1, *at.tolist()], pa.int32()), pa.array([model.bias, *w[at].tolist()])], ["at", "w"])

    kind = dict(rows.dtypes)["doc_id"]
    feats = by_batches(rows, f"doc_id {kind}, toxic int, at array<int>", make, "text")
    turns = feats.withColumn("epoch", F.explode(F.array(*map(F.lit, range(EPOCHS))))).withColumn("h", F.xxhash64("doc_id", "epoch"))
    got = turns.repartition(1).sortWithinPartitions("epoch", "h", "doc_id").select("toxic", "at").mapInArrow(learn, "at int, w double").collect()
    bias = [r["w"] for r in got if r["at"] < 0]
    pairs = sorted((r["at"], r["w"]) for r in got if r["at"] >= 0)
    return np.array([a for a, _ in pairs], np.int32), np.array([w for _, w in pairs], np.float64), bias[0] if bias else START_BIAS


def scored(docs: DataFrame, model: tuple[np.ndarray, np.ndarray, float], key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score) of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # at most DIMS weights
    rows = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind = dict(rows.dtypes)["key"]

    def make():
        at, w, bias = sent.value
        cache, dense = new_cache(), np.zeros(DIMS)
        dense[at] = w

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            scores = [logistic(bias + dense[features(word_ids(cache, t))].sum()) for t in texts(batch)]
            return pa.RecordBatch.from_arrays([batch.column("key"), pa.array(scores, pa.float64())], ["key", "score"])

        return kernel

    return by_batches(rows, f"key {kind}, score double", make, "text").withColumnRenamed("key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    got = scored(docs, learned(docs, table(spark, sf_dir, "labels")))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
