"""Kernels that one machine runs by itself: minimum spanning forests and components of the edges it holds.

Edges arrive in batches, sorted by machine; a kernel keeps the forest so far and one chunk, never a machine's whole
edge set, since the forest of (forest + chunk) is the forest of all.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHUNK = 1_000_000


def roots_of(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least position of each position's component under links a-b: hooking and pointer jumping on arrays."""
    up = np.arange(n)
    while True:
        ra, rb = up[a], up[b]
        open_ = ra != rb
        if not open_.any():
            return up
        a, b, ra, rb = a[open_], b[open_], ra[open_], rb[open_]
        np.minimum.at(up, np.maximum(ra, rb), np.minimum(ra, rb))
        while True:
            far = up[up]
            if np.array_equal(far, up):
                break
            up = far


def forest_of(w: np.ndarray, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Positions of the minimum spanning forest's edges; ties by (w, src, dst)."""
    if not len(w):
        return np.empty(0, np.intp)
    order = np.lexsort((dst, src, w))
    ids, ends = np.unique(np.concatenate([src[order], dst[order]]), return_inverse=True)
    a, b = ends[: len(order)], ends[len(order) :]
    label, left, taken = np.arange(len(ids)), np.arange(len(order)), []
    while len(left):
        la, lb = label[a[left]], label[b[left]]
        open_ = la != lb
        left, la, lb = left[open_], la[open_], lb[open_]
        if not len(left):
            break
        best = np.full(len(ids), len(order))
        np.minimum.at(best, la, left)
        np.minimum.at(best, lb, left)
        chosen = np.unique(best[best < len(order)])
        taken.append(chosen)
        label = roots_of(len(ids), label[a[chosen]], label[b[chosen]])[label]
    return order[np.concatenate(taken)] if taken else np.empty(0, np.intp)


class Forest:
    """The forest of all edges added so far."""

    def __init__(self):
        self.parts: list[tuple[np.ndarray, ...]] = []
        self.size = 0

    def add(self, w: np.ndarray, src: np.ndarray, dst: np.ndarray) -> None:
        self.parts.append((w, src, dst))
        self.size += len(w)
        if self.size > CHUNK:
            self.settle()

    def settle(self) -> tuple[np.ndarray, ...]:
        w, src, dst = (np.concatenate(x) for x in zip(*self.parts)) if self.parts else (np.empty(0, np.int64),) * 3
        if len(self.parts) > 1 or self.size:
            keep = forest_of(w, src, dst)
            w, src, dst = w[keep], src[keep], dst[keep]
        self.parts, self.size = [(w, src, dst)], 0
        return w, src, dst


def _columns(batch: pa.RecordBatch, *names: str) -> list[np.ndarray]:
    return [batch.column(n).to_numpy(zero_copy_only=False) for n in names]


def forests(edges: DataFrame, key: str) -> DataFrame:
    """(key, src, dst, w): the minimum spanning forest of each key's edges. Keys are placed by one shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, forest = None, Forest()

        def done():
            w, src, dst = forest.settle()
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(w), now, np.int32)), pa.array(src), pa.array(dst), pa.array(w)], [key, "src", "dst", "w"])

        for batch in batches:
            keys, w, src, dst = _columns(batch, key, "w", "src", "dst")
            cuts = [0, *(np.flatnonzero(np.diff(keys)) + 1).tolist(), len(keys)]
            for a, b in zip(cuts, cuts[1:]):
                if b > a:
                    if now is not None and keys[a] != now:
                        yield done()
                        forest = Forest()
                    now = int(keys[a])
                    forest.add(w[a:b], src[a:b], dst[a:b])
        if now is not None:
            yield done()

    rows = edges.select(F.col(key).cast("int").alias(key), "src", "dst", "w").repartition(key).sortWithinPartitions(key)
    return rows.mapInArrow(run, f"{key} int, src bigint, dst bigint, w bigint")


def local_components(inner: DataFrame) -> DataFrame:
    """(v, piece) for the vertices of edges (home, src, dst) inside machines; piece is the least vertex connected so."""
    flat = forests(inner.withColumn("w", F.lit(0).cast("bigint")), "home")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def done():
            src, dst = (np.concatenate(x) for x in zip(*held))
            ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
            root = roots_of(len(ids), ends[: len(src)], ends[len(src) :])
            return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[root])], ["v", "piece"])

        for batch in batches:
            keys, src, dst = _columns(batch, "home", "src", "dst")
            cuts = [0, *(np.flatnonzero(np.diff(keys)) + 1).tolist(), len(keys)]
            for a, b in zip(cuts, cuts[1:]):
                if b > a:
                    if held and keys[a] != now:
                        yield done()
                        held = []
                    now = keys[a]
                    held.append((src[a:b], dst[a:b]))
        if held:
            yield done()

    return flat.repartition("home").sortWithinPartitions("home").mapInArrow(run, "v bigint, piece bigint")  # one machine's forest at a time


#: Edges that the one-machine baselines take: what one task reads of them in some minutes.
ONE_MACHINE = 200_000_000


def _fits(edges: DataFrame, most: int) -> None:
    n = edges.count()
    if n > most:
        raise ValueError(f"{n} edges are more than one machine takes ({most}); use filtering or contraction")


def sequential_forest(edges: DataFrame, most: int = ONE_MACHINE) -> DataFrame:
    """The one-machine baseline: the whole graph's forest in one task, which holds the forest and a chunk of edges. Refuses more than `most` edges."""
    _fits(edges, most)
    return forests(edges.withColumn("home", F.lit(0)), "home").select("src", "dst", "w")


def sequential_components(edges: DataFrame, vertices: DataFrame, most: int = ONE_MACHINE) -> DataFrame:
    """Components by one machine: (v, label). Refuses more than `most` edges."""
    _fits(edges, most)
    found = local_components(edges.withColumn("home", F.lit(0)))
    return vertices.select("v").join(found, "v", "left").select("v", F.coalesce("piece", "v").alias("label"))
