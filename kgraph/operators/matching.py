"""Pairing machines, and maximal matchings on rooted forests."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kgraph.operators.contract import FEW
from kgraph.plans.storage import cut


def pair_sorted(ids: DataFrame, column: str = "id") -> DataFrame:
    """(id, partner): neighbours in sorted order pair up; an odd one out has no partner. For machines, a few rows."""
    order = Window.orderBy(column)
    rank = ids.withColumn("__r", F.row_number().over(order) - 1).withColumn("__next", F.lead(column).over(order)).withColumn("__last", F.lag(column).over(order))
    return rank.select(column, F.when(F.col("__r") % 2 == 0, F.col("__next")).otherwise(F.col("__last")).alias("partner"))


def ancestors(links: DataFrame, levels: int) -> DataFrame:
    """(child, up): up[i] is the i-th ancestor, up[0] the node itself; a root is its own ancestor. 2 ** levels + 1 entries, by doubling."""
    nodes = links.select("child").unionByName(links.select(F.col("parent").alias("child"))).distinct()
    base = nodes.join(links.select("child", "parent"), "child", "left")
    now = cut(base.select("child", F.array("child", F.coalesce("parent", "child")).alias("up")))
    for _ in range(levels):
        far = now.select(F.col("child").alias("__c"), F.col("up").alias("__up"))
        now = cut(now.join(far, F.element_at("up", -1) == F.col("__c")).select("child", F.concat("up", F.slice("__up", 2, 1 << 20)).alias("up")))
    return now


def _lowest_difference(own: Column, above: Column) -> Column:
    """Twice the place of the lowest bit in which two colours differ, plus own's bit there."""
    x = own.bitwiseXOR(above)
    low = x.bitwiseAND(-x)
    place = F.bit_count(low - 1)
    bit = F.bit_count(own.bitwiseAND(low))
    return (place * 2 + bit).cast("bigint")


def three_colours(links: DataFrame, levels: int = 4) -> DataFrame:
    """(child, colour): a proper colouring of the forest in 3 colours by bit comparison.

    A node's final colour depends only on its nearest ancestors: a few rounds of comparing bits bring ids down to 6
    colours, then three rounds of shifting down and recolouring bring them to 3. So the ancestors are gathered once,
    and all rounds run inside a row. Four doublings reach 16 ancestors, more than the 14 that the rounds use.
    """
    up = ancestors(links, levels)
    got = up.select("child", "up", F.col("up").alias("c"), F.transform(F.sequence(F.lit(0), F.size("up") - 2), lambda i: F.get("up", i) == F.get("up", i + 1)).alias("root"))
    for _ in range(4):
        # a root (its own ancestor) keeps its lowest bit
        got = got.select("child", "root", F.transform(F.sequence(F.lit(0), F.size("c") - 2), lambda i: F.when(F.get("root", i), F.pmod(F.get("c", i), F.lit(2))).otherwise(_lowest_difference(F.get("c", i), F.get("c", i + 1)))).alias("c"))
        got = cut(got)
    for gone in (5, 4, 3):
        # shift down: everyone takes the parent's colour, a root the least other than its own
        shifted = F.transform(F.sequence(F.lit(0), F.size("c") - 2), lambda i: F.when(F.get("root", i), F.when(F.get("c", i) == 0, 1).otherwise(0).cast("bigint")).otherwise(F.get("c", i + 1)))
        got = got.select("child", "root", "c", shifted.alias("s"))
        # the children's colour is now one's colour before; the parent's is in s

        def fresh(i, gone=gone):
            below, above = F.get("c", i), F.when(F.get("root", i), F.lit(-1).cast("bigint")).otherwise(F.get("s", i + 1))
            free = F.when((below != 0) & (above != 0), 0).when((below != 1) & (above != 1), 1).otherwise(2).cast("bigint")
            return F.when(F.get("s", i) == gone, free).otherwise(F.get("s", i))

        got = cut(got.select("child", "root", F.transform(F.sequence(F.lit(0), F.size("s") - 2), fresh).alias("c")))
    return got.select("child", F.get("c", 0).cast("int").alias("colour"))


#: Rounds that colouring and matching take: each bit comparison and each shift is one, a recolouring and an answer, too.
COLOUR_ROUNDS, MATCH_ROUNDS = 4 + 3 * 2, 3 * 2


def _matched(links: DataFrame) -> DataFrame:
    """match_cole_vishkin by one task on arrays: the same colours, the same matching."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(b.column("child").to_numpy(), b.column("parent").to_numpy()) for b in batches if b.num_rows]
        if not parts:
            return
        child, parent = (np.concatenate(x) for x in zip(*parts))
        ids = np.unique(np.concatenate([child, parent]))
        up = np.arange(len(ids))
        up[np.searchsorted(ids, child)] = np.searchsorted(ids, parent)
        root, c = up == np.arange(len(ids)), ids.copy()
        for _ in range(4):
            low = (c ^ c[up]) & -(c ^ c[up])
            c = np.where(root, c % 2, 2 * np.bitwise_count(low - 1).astype(np.int64) + np.bitwise_count(c & low))
        for gone in (5, 4, 3):
            s = np.where(root, np.where(c == 0, 1, 0), c[up])
            above = np.where(root, -1, s[up])
            free = np.where((c != 0) & (above != 0), 0, np.where((c != 1) & (above != 1), 1, 2))
            c = np.where(s == gone, free, s)
        mate = np.full(len(ids), -1)
        for colour in range(3):
            ask = np.flatnonzero(~root & (c == colour) & (mate < 0) & (mate[up] < 0))
            to, first = np.unique(up[ask], return_index=True)  # positions are in the order of ids: the least child is first
            mate[to], mate[ask[first]] = ask[first], to
        at = np.flatnonzero(mate >= 0)
        yield pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(ids[mate[at]])], ["node", "mate"])

    return links.select("child", "parent").repartition(1).mapInArrow(run, "node bigint, mate bigint")


def match_cole_vishkin(links: DataFrame, few: int = FEW) -> DataFrame:
    """(node, mate): a maximal matching of the forest of links (child, parent). Colour by colour, free nodes propose to free parents, who take the least.

    Up to `few` links are matched by one task.
    """
    if links.limit(few + 1).count() <= few:
        return cut(_matched(links))
    colours = cut(three_colours(links))
    state = links.select("child", "parent").join(colours, "child")
    mates = links.sparkSession.createDataFrame([], "node bigint, mate bigint")
    for colour in range(3):
        taken = mates.select(F.col("node").alias("t"))
        ask = state.where(F.col("colour") == colour).join(taken, F.col("child") == F.col("t"), "left_anti").join(taken, F.col("parent") == F.col("t"), "left_anti")
        won = ask.groupBy("parent").agg(F.min("child").alias("child"))
        pairs = won.select(F.explode(F.array(F.struct(F.col("child").alias("node"), F.col("parent").alias("mate")), F.struct(F.col("parent").alias("node"), F.col("child").alias("mate")))).alias("e")).select("e.*")
        mates = cut(mates.unionByName(pairs))
    return mates


def match_greedy(links: DataFrame, seed: int = 42, most: int = 60) -> DataFrame:
    """(node, mate): the same by random ranks. A link of the least rank at both ends joins, until none is left."""
    left = cut(links.select("child", "parent"))
    mates = cut(links.sparkSession.createDataFrame([], "node bigint, mate bigint"))
    for turn in range(most):
        ranked = left.withColumn("r", F.xxhash64("child", "parent", F.lit(seed + turn)))
        ends = ranked.select(F.explode(F.array("child", "parent")).alias("x"), "r").groupBy("x").agg(F.min("r").alias("least"))
        a, b = ends.select(F.col("x").alias("child"), F.col("least").alias("la")), ends.select(F.col("x").alias("parent"), F.col("least").alias("lb"))
        won = cut(ranked.join(a, "child").join(b, "parent").where((F.col("r") == F.col("la")) & (F.col("r") == F.col("lb"))).select("child", "parent"))
        pairs = won.select(F.explode(F.array(F.struct(F.col("child").alias("node"), F.col("parent").alias("mate")), F.struct(F.col("parent").alias("node"), F.col("child").alias("mate")))).alias("e")).select("e.*")
        mates = cut(mates.unionByName(pairs))
        taken = mates.select(F.col("node").alias("t"))
        left = cut(left.join(taken, F.col("child") == F.col("t"), "left_anti").join(taken, F.col("parent") == F.col("t"), "left_anti"))
        if left.limit(1).count() == 0:
            return mates
    raise RuntimeError("matching did not end")


def matching_checks(links: DataFrame, mates: DataFrame) -> DataFrame:
    """(nodes, valid, maximal): no node has two mates; no link has both ends free."""
    twice = mates.groupBy("node").count().where("count > 1")
    free = links.join(mates.select(F.col("node").alias("child")), "child", "left_anti").join(mates.select(F.col("node").alias("parent")), "parent", "left_anti")
    n = links.select("child").unionByName(links.select(F.col("parent").alias("child"))).distinct().agg(F.count(F.lit(1)).alias("nodes"))
    return n.join(twice.agg((F.count(F.lit(1)) == 0).alias("valid"))).join(free.agg((F.count(F.lit(1)) == 0).alias("maximal")))
