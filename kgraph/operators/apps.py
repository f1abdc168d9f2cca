"""What components and forests are for: connectivity of pairs, bipartiteness, approximate cuts, clustering, bottlenecks."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions.placement import affine
from kgraph.operators.components import contracted_components
from kgraph.operators.contract import both_ways, collapse, contracted, lightest, merge_moe
from kgraph.plans.storage import cut

Components = Callable[[DataFrame, DataFrame], DataFrame]


def same_component(labels: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs (s, t) with whether a path joins them; an unknown vertex is joined to nothing but itself."""
    a = labels.select(F.col("v").alias("s"), F.col("label").alias("a"))
    b = labels.select(F.col("v").alias("t"), F.col("label").alias("b"))
    return pairs.join(a, "s", "left").join(b, "t", "left").select("s", "t", F.coalesce(F.col("a") == F.col("b"), F.col("s") == F.col("t")).alias("connected"))


def is_bipartite(edges: DataFrame, vertices: DataFrame, components: Components = contracted_components) -> DataFrame:
    """(label, bipartite) of each component: in the double cover no vertex meets its own shadow."""
    cover = edges.select((F.col("src") * 2).alias("src"), (F.col("dst") * 2 + 1).alias("dst")).unionByName(edges.select((F.col("src") * 2 + 1).alias("src"), (F.col("dst") * 2).alias("dst")))
    twice = vertices.select(F.explode(F.array(F.col("v") * 2, F.col("v") * 2 + 1)).alias("v"))
    labels = cut(components(cover, twice))
    plain = components(edges, vertices)
    even = labels.where(F.col("v") % 2 == 0).select((F.col("v") / 2).cast("bigint").alias("v"), F.col("label").alias("e"))
    odd = labels.where(F.col("v") % 2 == 1).select(((F.col("v") - 1) / 2).cast("bigint").alias("v"), F.col("label").alias("o"))
    return plain.join(even, "v").join(odd, "v").groupBy("label").agg(F.every(F.col("e") != F.col("o")).alias("bipartite"))


def min_cut_levels(edges: DataFrame, vertices: DataFrame, levels: int = 6, seed: int = 42, components: Components = contracted_components) -> DataFrame:
    """(level, edges, components): what is left of the graph when each edge stays with chance 2 ** -level. The first level that falls apart tells the minimum cut up to a logarithm."""
    out = None
    for level in range(levels + 1):
        kept = edges.where(F.pmod(affine(F.col("src") * 31 + F.col("dst") * 17, seed), F.lit(1 << level)) == 0)
        c = components(kept, vertices).agg(F.count_distinct("label").alias("components"))
        one = kept.agg(F.count(F.lit(1)).alias("edges")).join(c).select(F.lit(level).alias("level"), "edges", "components")
        out = one if out is None else out.unionByName(one)
    return out


def approx_min_cut(levels: DataFrame) -> DataFrame:
    """(low, high) for the minimum cut, from min_cut_levels: 0 if the graph is in pieces from the start."""
    whole = F.max(F.when(F.col("level") == 0, F.col("components")))
    first = F.min(F.when(F.col("components") > 1, F.col("level")))
    got = levels.agg(whole.alias("c"), first.alias("f"), F.max("level").alias("m"))
    return got.select(F.when(F.col("c") > 1, 0).otherwise(F.pow(F.lit(2.0), F.coalesce("f", F.col("m") + 1) - 1)).cast("bigint").alias("low"), F.when(F.col("c") > 1, 0).otherwise(F.pow(F.lit(2.0), F.coalesce("f", F.col("m") + 1)) * 8).cast("bigint").alias("high"))


def single_linkage(forest: DataFrame, vertices: DataFrame, clusters: int | None = None, cut_at: int | None = None, components: Components = contracted_components) -> DataFrame:
    """Labels of single-linkage clusters: without the forest's heaviest edges, or those above a weight."""
    if clusters is not None:
        n = forest.count()
        heavy = forest.orderBy(F.desc("w"), F.desc("src"), F.desc("dst")).limit(max(0, clusters - (vertices.count() - n)))
        left = forest.join(heavy.select("src", "dst"), ["src", "dst"], "left_anti")
    else:
        left = forest.where(F.col("w") <= cut_at)
    return components(left, vertices)


def bottleneck(forest: DataFrame, pairs: DataFrame, vertices: DataFrame, most_phases: int = 64) -> DataFrame:
    """pairs (s, t) with the heaviest edge on their path in the forest; null: no path, or s = t.

    The forest is contracted, every fragment along its lightest edge out, and both ends of a pair climb with their fragments. The
    heaviest edge that the two took until they met weighs as much as the heaviest on their path. That is a logarithmic number of joins
    with tables that shrink; no weight comes to the driver.
    """
    known = vertices.select(F.col("v").alias("__v"), F.lit(True).alias("known"))
    state = pairs.select("s", "t").distinct().withColumn("a", F.col("s")).withColumn("b", F.col("t")).withColumn("w", F.lit(None).cast("bigint"))
    for end in ("s", "t"):
        state = state.join(known.withColumnRenamed("known", f"k{end}"), F.col(end) == F.col("__v"), "left").drop("__v")
    state = cut(state.where((F.col("s") != F.col("t")) & F.col("ks") & F.col("kt")).select("s", "t", "a", "b", "w"))
    active, met = cut(forest.select(F.col("src").alias("a"), F.col("dst").alias("b"), "w", "src", "dst")), None
    for _ in range(most_phases):
        moe = cut(lightest(both_ways(active)))
        if moe.isEmpty() or state.isEmpty():
            break
        roots, _ = collapse(merge_moe(moe))
        took = moe.select("label", "w").join(roots.select(F.col("child").alias("__c"), "root"), F.col("label") == F.col("__c"), "left").select("label", F.col("w").alias("took"), F.coalesce("root", "label").alias("to"))
        for end in ("a", "b"):
            step = took.select(F.col("label").alias("__l"), F.col("took").alias(f"w{end}"), F.col("to").alias("__to"))
            state = state.join(step, F.col(end) == F.col("__l"), "left").withColumn(end, F.coalesce("__to", end)).drop("__l", "__to")
        state = cut(state.select("s", "t", "a", "b", F.greatest("w", "wa", "wb").alias("w")))
        here = state.where("a = b").select("s", "t", "w")
        met = here if met is None else met.unionByName(here)
        state, active = cut(state.where("a <> b")), cut(contracted(active, roots))
    asked = pairs.select("s", "t")
    if met is None:
        return asked.withColumn("w", F.lit(None).cast("bigint"))
    return asked.join(cut(met), ["s", "t"], "left").select("s", "t", "w")


def duplicate_groups(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """(label, size) of groups of two or more."""
    return component_sizes(contracted_components(edges, vertices)).where("size > 1")


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("label").agg(F.count(F.lit(1)).alias("size"))


def largest_component(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).orderBy(F.desc("size"), "label").limit(1)
