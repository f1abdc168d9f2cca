"""Profiles of a placement, held against the bounds on vertices, edges and links a machine gets."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions import bounds
from kgraph.operators.model import MachineGraph


def vertices_per_machine(g: MachineGraph) -> DataFrame:
    return g.vertices.groupBy("home").agg(F.count(F.lit(1)).alias("vertices"))


def edges_per_machine(g: MachineGraph) -> DataFrame:
    """Incidences, so an edge inside a machine counts twice."""
    return g.incidences.groupBy("home").agg(F.count(F.lit(1)).alias("incidences"))


def link_edges(g: MachineGraph) -> DataFrame:
    """Edges between each two machines, and inside each."""
    pair = g.edges.select(F.least(g.home("src"), g.home("dst")).alias("a_home"), F.greatest(g.home("src"), g.home("dst")).alias("b_home"))
    return pair.groupBy("a_home", "b_home").agg(F.count(F.lit(1)).alias("edges"))


def mapping_check(g: MachineGraph) -> DataFrame:
    """(measure, largest, mean, bound): vertices, edges and link edges against theirs, and the link bound that these correct."""
    n, m, d, k = g.n, g.m, g.degree, g.k
    one = lambda df, c, name, bound: df.agg(F.max(c).alias("largest"), F.avg(c).alias("mean")).select(F.lit(name).alias("measure"), F.col("largest").cast("double").alias("largest"), "mean", F.lit(float(bound)).alias("bound"))
    across = link_edges(g).where("a_home <> b_home")
    parts = [
        one(vertices_per_machine(g), "vertices", "vertices", bounds.vertices_bound(n, k)),
        one(edges_per_machine(g), "incidences", "edges", bounds.edges_bound(n, m, d, k)),
        one(across, "edges", "link", bounds.link_bound(n, m, k)),
        one(across, "edges", "link_old", bounds.old_link_bound(m, d, k)),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def weight_check(weights: DataFrame, k: int, seed: int = 42, placement: str = "xx64", c: float = 1.0) -> DataFrame:
    """(home, weight, bound) for any weights (v, weight) of vertices."""
    from kgraph.functions.placement import home_of

    placed = weights.withColumn("home", home_of(F.col("v"), k, seed, placement))
    all_ = weights.agg(F.sum("weight").cast("double").alias("t"), F.count(F.lit(1)).alias("n"), F.max("weight").cast("double").alias("w")).first()
    bound = bounds.weight_bound(all_["t"] or 0.0, k, all_["n"], all_["w"] or 0.0, c)
    return placed.groupBy("home").agg(F.sum("weight").alias("weight")).withColumn("bound", F.lit(bound))


def weight_buckets(weights: DataFrame, k: int, seed: int = 42, placement: str = "xx64", c: float = 1.0) -> DataFrame:
    """(home, bucket, n, weight, bound): the weights by powers of two, each bucket of each machine with its part of the bound."""
    from kgraph.functions.placement import home_of

    b = F.when(F.col("weight") < 1, 0).otherwise(F.floor(F.log2(F.col("weight").cast("double"))) + 1).cast("int")
    placed = weights.select(home_of(F.col("v"), k, seed, placement).alias("home"), b.alias("bucket"), "weight")
    total = placed.groupBy("bucket").agg(F.count(F.lit(1)).alias("all"))
    n = weights.count()
    got = placed.groupBy("home", "bucket").agg(F.count(F.lit(1)).alias("n"), F.sum("weight").alias("weight")).join(total, "bucket")
    return got.select("home", "bucket", "n", "weight", ((F.col("all") * 6 / k + c * math.log2(max(2, n))) * F.pow(F.lit(2.0), "bucket")).alias("bound"))


def induced_edges(edges: DataFrame, chosen: DataFrame) -> DataFrame:
    """(t, edges): edges inside a set of vertices (v)."""
    a = chosen.select(F.col("v").alias("src")).distinct()
    inner = edges.join(a, "src", "left_semi").join(a.withColumnRenamed("src", "dst"), "dst", "left_semi")
    return a.agg(F.count(F.lit(1)).alias("t")).join(inner.agg(F.count(F.lit(1)).alias("edges")))


def balance(machines: DataFrame, value: str = "local_ops") -> DataFrame:
    """(method, largest, mean, ratio) over the machines of a ledger."""
    return machines.groupBy("method").agg(F.max(value).alias("largest"), F.avg(value).alias("mean")).withColumn("ratio", F.col("largest") / F.col("mean"))


def induced_check(edges: DataFrame, chosen: DataFrame, n: int, m: int, k: int) -> DataFrame:
    """(t, edges, bound, within): edges inside a machine's vertices against the bound for random sets, with m / n ** 2 + k / n as density."""
    eta = m / n**2 + k / n
    bound = F.lit(3 * eta) * F.col("t") * F.col("t")
    return induced_edges(edges, chosen).select("t", "edges", bound.alias("bound"), (F.col("edges") <= bound).alias("within"))
