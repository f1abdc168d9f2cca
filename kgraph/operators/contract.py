"""What the contraction methods share: collapsing trees of links, renaming labels, dropping inner edges."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.plans.storage import cut, drop


#: Links that one task may follow by itself: 32 MB of them.
FEW = 2_000_000


def small(df: DataFrame, few: int = FEW) -> DataFrame:
    """df, to go to all tasks if it has at most `few` rows, so that the longer side of a join need not move. df should be written already."""
    return F.broadcast(df) if df.limit(few + 1).count() <= few else df


def collapse(links: DataFrame, few: int = FEW, most: int = 42) -> tuple[DataFrame, int]:
    """(child, root) of a forest of links (child, parent), and the depth of its deepest tree. A cycle is an error.

    Up to `few` links are followed by one task on arrays. More of them by pointer doubling: each turn follows the roots so far
    twice over, to three times the depth; a parent that has no link is a root.
    """
    if links.limit(few + 1).count() <= few:
        got = cut(_followed(links.select("child", "parent")))
        return got, got.agg(F.max("hops")).first()[0] or 0  # what one task wrote, so a glance at its statistics
    now = cut(links.select("child", F.col("parent").alias("root"), F.lit(1).alias("hops")))
    for _ in range(most):
        step = now.withColumn("moved", F.lit(False))
        for _ in range(2):
            far = now.select(F.col("child").alias("__c"), F.col("root").alias("__r"), F.col("hops").alias("__h"))
            step = step.join(far, F.col("root") == F.col("__c"), "left").select("child", F.coalesce("__r", "root").alias("root"), (F.col("hops") + F.coalesce("__h", F.lit(0))).alias("hops"), F.col("__r").isNotNull().alias("moved"))
        step = cut(step)
        moved, depth = step.agg(F.count(F.when(F.col("moved"), 1)), F.max("hops")).first()
        drop(now)
        now = step.select("child", "root", "hops")
        now._cut_path = step._cut_path
        if not moved:
            return now, depth or 0
    raise RuntimeError("links hold a cycle")


def _followed(links: DataFrame) -> DataFrame:
    """(child, root, hops) by one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(b.column("child").to_numpy(), b.column("parent").to_numpy()) for b in batches if b.num_rows]
        if not parts:
            return
        child, parent = (np.concatenate(x) for x in zip(*parts))
        order = np.argsort(child)
        child, parent = child[order], parent[order]
        at = np.minimum(np.searchsorted(child, parent), len(child) - 1)
        linked = child[at] == parent
        up, hops = np.where(linked, at, np.arange(len(child))), np.where(linked, 1, 0)
        for _ in range(len(child).bit_length() + 1):
            far = up[up]
            if np.array_equal(far, up):
                break
            hops, up = hops + hops[up], far
        if linked[up].any():
            raise RuntimeError("links hold a cycle")
        yield pa.RecordBatch.from_arrays([pa.array(child), pa.array(parent[up]), pa.array((hops + 1).astype(np.int32))], ["child", "root", "hops"])

    return links.repartition(1).mapInArrow(run, "child bigint, root bigint, hops int")


def composed(maps: list[DataFrame]) -> DataFrame | None:
    """(child, root) over all phases: where each phase's children stand at last. maps: every phase's (child, root).

    A fragment is a child once, so all maps together have fewer rows than there are vertices, and later ones are ever smaller.
    From the last phase backward each map is joined with what the later ones come to; the table of vertices takes no part. Few
    rows are followed as one forest of links.
    """
    if not maps:
        return None
    rows = [step.select("child", F.col("root").alias("parent")) for step in maps]
    if sum(step.count() for step in rows) <= FEW:
        return collapse(reduce(DataFrame.unionByName, rows))[0].select("child", "root")
    done = None
    for step in reversed(maps):
        step = step.select("child", "root")
        if done is None:
            done = step
            continue
        later = done.select(F.col("child").alias("__c"), F.col("root").alias("__r"))
        done = cut(step.join(later, F.col("root") == F.col("__c"), "left").select("child", F.coalesce("__r", "root").alias("root")).unionByName(done))
    return done


def named(vertices: DataFrame, maps: list[DataFrame]) -> DataFrame:
    """Labels (v, label) of vertices (v), label the least vertex of the component: one join with all phases' maps."""
    done = composed(maps)
    if done is None:
        return vertices.select("v", F.col("v").alias("label"))
    least = done.groupBy("root").agg(F.least(F.min("child"), F.col("root")).alias("least"))
    known = done.join(least, "root").select("child", "least").unionByName(least.select(F.col("root").alias("child"), "least"))
    return vertices.select("v").join(known, F.col("v") == F.col("child"), "left").select("v", F.coalesce("least", "v").alias("label"))


def merge_moe(moe: DataFrame) -> DataFrame:
    """Rooted links (child, parent) from each fragment's lightest outgoing edge (label, other, ...): of a pair that chose each other the smaller label is the root."""
    back = moe.select(F.col("label").alias("__l"), F.col("other").alias("__o"))
    both = moe.join(back, F.col("other") == F.col("__l"), "left")
    mutual = (F.col("__o") == F.col("label")) & (F.col("label") < F.col("other"))
    return both.where(~F.coalesce(mutual, F.lit(False))).select(F.col("label").alias("child"), F.col("other").alias("parent"), *[c for c in moe.columns if c not in ("label", "other")])


def labelled(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """edges with the labels of both ends (a of src, b of dst)."""
    a = labels.select(F.col("v").alias("__a"), F.col("label").alias("a"))
    b = labels.select(F.col("v").alias("__b"), F.col("label").alias("b"))
    return edges.join(a, F.col("src") == F.col("__a")).join(b, F.col("dst") == F.col("__b")).drop("__a", "__b")


def contracted(active: DataFrame, roots: DataFrame) -> DataFrame:
    """Edges between fragments (a, b, ...) renamed to their roots, without those that became inner ones.

    Labels travel on the edges, so a phase joins the shrinking map of roots only, never the table of all vertices; edges stay where they are
    unless the map has more than FEW rows.
    """
    roots = small(roots)
    ra = roots.select(F.col("child").alias("__a"), F.col("root").alias("__ra"))
    rb = roots.select(F.col("child").alias("__b"), F.col("root").alias("__rb"))
    both = active.join(ra, F.col("a") == F.col("__a"), "left").join(rb, F.col("b") == F.col("__b"), "left")
    both = both.withColumn("a", F.coalesce("__ra", "a")).withColumn("b", F.coalesce("__rb", "b")).drop("__a", "__b", "__ra", "__rb")
    return both.where("a <> b")


def both_ways(active: DataFrame) -> DataFrame:
    """(label, other, ...): each edge between fragments as seen from either."""
    rest = [c for c in active.columns if c not in ("a", "b")]
    sides = F.explode(F.array(F.struct(F.col("a").alias("label"), F.col("b").alias("other")), F.struct(F.col("b").alias("label"), F.col("a").alias("other"))))
    return active.select(sides.alias("e"), *rest).select("e.label", "e.other", *rest)


def lightest(seen: DataFrame) -> DataFrame:
    """(label, other, w, src, dst): each fragment's lightest outgoing edge. A partial minimum runs before anything moves."""
    best = seen.groupBy("label").agg(F.min(F.struct("w", "src", "dst", "other")).alias("e"))
    return best.select("label", "e.other", "e.w", "e.src", "e.dst")
