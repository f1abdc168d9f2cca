"""Components without a ledger, for the other operators: random ranks, collapsing and a shrinking edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.operators.contract import collapse, contracted, named
from kgraph.operators.localforest import local_components
from kgraph.plans.storage import cut, drop

#: Edges between fragments that one task may finish: 32 MB of them.
FEW = 2_000_000


def contracted_components(edges: DataFrame, vertices: DataFrame, seed: int = 42, few: int = FEW, most: int = 64) -> DataFrame:
    """Labels (v, label), label the least vertex of the component.

    Each round every fragment links to its neighbour of greatest random rank if that is above its own, trees of
    links collapse, and edges inside fragments go. Rounds are about the logarithm of the number of vertices, whatever
    the diameter; what is kept between rounds is the edges between fragments and one row for each fragment that moved, never
    a row for every vertex. Once at most `few` edges are left, one task ends it; 0: never.
    """
    active = cut(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).where("a <> b").distinct())
    maps: list[DataFrame] = []
    for turn in range(most):
        left = active.limit(few + 1).count()
        if not left:
            break
        if left <= few:
            rest = active.select(F.lit(0).alias("home"), F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))
            maps.append(cut(local_components(rest).where("v <> piece").select(F.col("v").alias("child"), F.col("piece").alias("root"))))
            break
        both = active.unionByName(active.select(F.col("b").alias("a"), F.col("a").alias("b")))
        rank = lambda c: F.struct(F.xxhash64(c, F.lit(seed + turn)).alias("r"), F.col(c).alias("v"))  # noqa: B023, E731
        best = both.groupBy("a").agg(F.max(rank("b")).alias("top"))
        links = cut(best.where(F.col("top") > rank("a")).select(F.col("a").alias("child"), F.col("top.v").alias("parent")))
        roots, _ = collapse(links)
        maps.append(roots)
        now = cut(contracted(active, roots).distinct())
        drop(active)
        active = now
    else:
        raise RuntimeError(f"edges are left after {most} rounds")
    return cut(named(vertices, maps))
