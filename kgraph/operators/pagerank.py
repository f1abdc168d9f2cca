"""PageRank on k machines: by power iteration, and by random walks with and without combining messages."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions.placement import home_of
from kgraph.plans.ledger import Ledger
from kgraph.plans.storage import cut, drop


#: Arcs of a vertex that are numbered together, about.
ARCS = 100_000


def pagerank_power(arcs: DataFrame, damping: float = 0.85, iters: int = 20, digits: int | None = None) -> DataFrame:
    """Ranks (v, mass) of directed arcs (src, dst); the mass of vertices without a way out is spread over all.

    digits: rounds every iteration's masses, so that other engines get the same numbers.
    """
    arcs = cut(arcs.select("src", "dst"))
    nodes = cut(arcs.select(F.explode(F.array("src", "dst")).alias("v")).distinct())
    n = nodes.count()
    if not n:
        return nodes.withColumn("mass", F.lit(1.0))
    out = arcs.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    sends = cut(arcs.join(out, "src"))
    hanging = cut(nodes.join(out, F.col("v") == F.col("src"), "left_anti"))
    ranks = cut(nodes.withColumn("mass", F.lit(1.0 / n)))
    rounded = (lambda c: F.round(c, digits)) if digits is not None else (lambda c: c)
    for _ in range(iters):
        lost = ranks.join(hanging, "v").agg(F.coalesce(F.sum("mass"), F.lit(0.0))).first()[0]
        got = sends.join(ranks, F.col("src") == F.col("v")).groupBy("dst").agg(F.sum(F.col("mass") / F.col("deg")).alias("got"))
        now = nodes.join(got, F.col("v") == F.col("dst"), "left").select("v", rounded((1 - damping) / n + damping * (F.coalesce("got", F.lit(0.0)) + lost / n)).alias("mass"))
        now = cut(now)
        drop(ranks)
        ranks = now
    return ranks


def pagerank_walks(
    arcs: DataFrame, k: int = 8, combine: str = "none", hub_split: bool = False, walks: int = 20, damping: float = 0.85, steps: int = 30, seed: int = 42, placement: str = "xx64", track: bool = True,
) -> tuple[DataFrame, Ledger]:
    """Ranks (v, mass) from `walks` random walks a vertex, and the ledger of their messages.

    Tokens at a vertex move together, as counts: each arc gets its share of them and hashes decide the rest. combine=none sends
    one message an arc; combine=machine sends one message for each pair of machine and target. hub_split places the arcs
    of a vertex by arc rather than by vertex, so that a hub's messages leave from all machines.
    """
    arcs = cut(arcs.select("src", "dst").distinct())
    nodes = cut(arcs.select(F.explode(F.array("src", "dst")).alias("v")).distinct().withColumn("home", home_of(F.col("v"), k, seed, placement)))
    n = nodes.count()
    degrees = arcs.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    home = F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(k)).cast("int") if hub_split else home_of(F.col("src"), k, seed, placement)
    from pyspark.sql import Window

    # arcs of a vertex are numbered part by part, so that a hub's are never sorted together
    part = F.pmod(F.xxhash64("dst", F.lit(seed + 1)), F.ceil(F.col("deg") / F.lit(ARCS)).cast("bigint"))
    dealt = arcs.join(degrees, "src").withColumn("part", part)
    ahead = F.coalesce(F.sum("count").over(Window.partitionBy("src").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = dealt.groupBy("src", "part").count().withColumn("ahead", ahead).select(F.col("src").alias("__s"), F.col("part").alias("__p"), "ahead")
    place = F.row_number().over(Window.partitionBy("src", "part").orderBy(F.xxhash64("src", "dst", F.lit(seed)))) + F.col("ahead")
    placed = dealt.join(parts, (F.col("src") == F.col("__s")) & (F.col("part") == F.col("__p"))).withColumn("place", place - 1)
    sends = cut(placed.drop("part", "ahead", "__s", "__p").withColumn("src_home", home).withColumn("dst_home", home_of(F.col("dst"), k, seed, placement)))
    m = arcs.count()
    width = max(1, (max(2, n) - 1).bit_length())
    ledger = Ledger("pagerank_" + combine, n, m, k, width, degrees.agg(F.max("deg")).first()[0] or 0, track)
    tokens = cut(nodes.select("v", F.lit(walks).cast("bigint").alias("t")))
    visits = tokens
    for step in range(steps):
        alive = tokens.withColumn("t", F.floor(F.col("t") * damping + F.pmod(F.xxhash64("v", F.lit(seed + step)), F.lit(1 << 20)) / (1 << 20)).cast("bigint")).where("t > 0")
        turn = F.pmod(F.xxhash64("src", F.lit(seed + 7 * step)), F.col("deg"))
        share = F.floor(F.col("t") / F.col("deg")) + F.when(F.pmod(F.col("place") + turn, F.col("deg")) < F.pmod(F.col("t"), F.col("deg")), 1).otherwise(0)
        moved = cut(sends.join(alive, F.col("src") == F.col("v")).withColumn("sent", share.cast("bigint")).where("sent > 0").select("src", "dst", "src_home", "dst_home", "sent"))
        if track:
            sent = moved.select("src_home", "dst_home") if combine == "none" else moved.select("src_home", "dst_home", "dst").distinct()
            work = moved.groupBy(F.col("src_home").alias("home")).agg(F.count(F.lit(1)).alias("ops"))
            ledger.sent(step, combine, sent.select("src_home", "dst_home"), 2, work)
        now = cut(moved.groupBy(F.col("dst").alias("v")).agg(F.sum("sent").alias("t")))
        drop(moved)
        if not now.limit(1).count():
            break
        visits = cut(visits.unionByName(now).groupBy("v").agg(F.sum("t").alias("t")))
        tokens = now
    total = visits.agg(F.sum("t")).first()[0] or 1
    return nodes.join(visits, "v", "left").select("v", (F.coalesce("t", F.lit(0)) / F.lit(total)).alias("mass")), ledger
