"""Which method to run, from the size and shape of a graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions import bounds

#: Vertices whose forest one executor holds with ease (32 bytes a vertex).
ONE_MACHINE = 50_000_000


def choose_method(n: int, m: int, degree: int, k: int, diameter: int, want: str = "components") -> str:
    """components: flooding while the diameter is small beside the rounds that sketches need; forest: filtering while a forest fits one machine."""
    if want == "forest":
        return "filtering" if n <= ONE_MACHINE else "improved"
    if want != "components":
        raise ValueError("want must be components or forest")
    phases = 3 * bounds.log2n(n)
    return "flooding" if diameter <= phases else "sketch"


def eccentricity(edges: DataFrame, vertices: DataFrame, start: int, most: int = 10_000) -> int:
    """Hops to the farthest vertex that start reaches: one half of a double sweep."""
    from kgraph.plans.storage import cut, drop

    both = cut(edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    seen = cut(vertices.where(F.col("v") == start).select("v"))
    edge, hops = seen, 0
    while hops < most:
        new = both.join(edge, F.col("src") == F.col("v"), "left_semi").select(F.col("dst").alias("v")).distinct().join(seen, "v", "left_anti")
        new = cut(new)
        if not new.limit(1).count():
            return hops
        hops, edge = hops + 1, new
        now = cut(seen.unionByName(new))
        drop(seen)
        seen = now
    return hops


def exchanges(df: DataFrame) -> int:
    """Shuffles in the plan that would run, counted before it runs."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.count("Exchange hashpartitioning") + text.count("Exchange rangepartitioning") + text.count("Exchange SinglePartition")


def has(df: DataFrame, what: str) -> bool:
    return what in df._jdf.queryExecution().executedPlan().toString()
