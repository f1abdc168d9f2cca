"""Checks of answers, and the verification problems: forests, cycles, cuts, connected subgraphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def crossing(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Edges whose ends have different labels."""
    a = labels.select(F.col("v").alias("src"), F.col("label").alias("a"))
    b = labels.select(F.col("v").alias("dst"), F.col("label").alias("b"))
    return edges.join(a, "src").join(b, "dst").where(~F.col("a").eqNullSafe(F.col("b"))).select(*edges.columns)


def labels_hold(edges: DataFrame, labels: DataFrame) -> bool:
    """No edge joins two labels. As each label is a vertex of its component, that certifies the partition."""
    from kgraph.operators.contract import small

    return crossing(edges, small(labels)).limit(1).count() == 0


def is_acyclic(edges: DataFrame, vertices: DataFrame, components) -> DataFrame:
    """(acyclic): edges = vertices - components. components: a function from edges and vertices to labels."""
    labels = components(edges, vertices)
    n = vertices.select("v").distinct().agg(F.count(F.lit(1)).alias("n"))
    c = labels.agg(F.count_distinct("label").alias("c"))
    m = edges.agg(F.count(F.lit(1)).alias("m"))
    return n.join(c).join(m).select((F.col("m") == F.col("n") - F.col("c")).alias("acyclic"))


def verify_forest(graph: DataFrame, forest: DataFrame, vertices: DataFrame, components) -> DataFrame:
    """(subset, acyclic, spanning): whether forest is a spanning forest of graph."""
    part = components(forest, vertices)
    outside = forest.select("src", "dst").join(graph.select("src", "dst"), ["src", "dst"], "left_anti").agg((F.count(F.lit(1)) == 0).alias("subset"))
    acyclic = is_acyclic(forest, vertices, components)
    spanning = crossing(graph.select("src", "dst"), part).agg((F.count(F.lit(1)) == 0).alias("spanning"))
    return outside.join(acyclic).join(spanning)


def is_cut(graph: DataFrame, removed: DataFrame, vertices: DataFrame, components) -> DataFrame:
    """(cut): whether taking the edges `removed` away makes more components."""
    left = graph.join(removed.select("src", "dst"), ["src", "dst"], "left_anti")
    before = components(graph, vertices).agg(F.count_distinct("label").alias("x"))
    after = components(left, vertices).agg(F.count_distinct("label").alias("y"))
    return before.join(after).select((F.col("y") > F.col("x")).alias("cut"))


def spans(graph: DataFrame, subgraph: DataFrame, vertices: DataFrame, components) -> DataFrame:
    """(spans): whether the subgraph connects whatever the graph connects."""
    return crossing(graph.select("src", "dst"), components(subgraph, vertices)).agg((F.count(F.lit(1)) == 0).alias("spans"))
