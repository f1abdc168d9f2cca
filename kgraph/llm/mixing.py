"""Mixing sources to target weights by weighted fair queueing.

Every source's documents are shuffled by a hash of their id and offered up to three times over. A copy's
virtual finish time is the number of its source's words up to its end, divided by the source's target. The copies
of all sources, in the order of finish times, are taken until the total budget (the words of all documents) is
spent. Running sums are made in two steps, within bins and over bins, so that no source and no bin of the global
order is summed by one task alone.

Edge cases: a null text has no words; documents without words are in the mix but take nothing; null sources form
one source, the last; a null id is shuffled as an empty one; repeated rows are documents of their own and, being
alike, get shares whose multiset is the same in every run; an empty table gives an empty mix.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kgraph.llm.common import WORD, keep, table, unused, words_of

#: The most copies of a document, and the weights that sources get in turn.
COPIES, WEIGHTS = 3, (1, 2, 3)
#: Bins of finish time for each unit of it.
BINS_A_TURN = 16_384
#: Types of what orders copies.
PLACE = ("double", "string", "boolean", "int", "string", "bigint")


def targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size, target) from (source, size): shares by weight, none above COPIES times its size.

    With sources in the order of cap / weight, the capped ones come first; the last prefix that leaves the next
    source below its cap fixes the level. Windows here run over one row a source.
    """
    by_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    named = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = by_source.withColumn("weight", F.get(F.array(*map(F.lit, WEIGHTS)), F.pmod(F.row_number().over(named) - 1, F.lit(len(WEIGHTS))))).withColumn("cap", COPIES * F.col("source_size"))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before, after = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    level = (F.sum("source_size").over(Window.partitionBy()) - F.coalesce(F.sum("cap").over(before), F.lit(0))) / F.sum("weight").over(after)
    open_ = ranked.withColumn("level", level).withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
    found = open_.withColumn("final", F.max(F.when(F.col("fits"), F.col("level"))).over(Window.partitionBy()))
    return found.select("source", "source_size", F.coalesce(F.least(F.col("cap").cast("double"), F.col("final") * F.col("weight")), F.col("cap").cast("double")).alias("target"))


def _sums_before(df: DataFrame, keys: list[str], bin_: str, order: list, value: str, out: str) -> DataFrame:
    """df with the running sum of value within keys, in the order of bins and then of `order`, up to each row."""
    bins = df.groupBy(*keys, bin_).agg(F.sum(value).alias("__of"))
    ahead = Window.partitionBy(*keys).orderBy(bin_).rowsBetween(Window.unboundedPreceding, -1)
    bins = bins.withColumn("__ahead", F.coalesce(F.sum("__of").over(ahead), F.lit(0))).drop("__of")
    for k in [*keys, bin_]:
        bins = bins.withColumnRenamed(k, f"__r{k}")
    same = [F.col(k).eqNullSafe(F.col(f"__r{k}")) for k in [*keys, bin_]]
    cond = same[0]
    for c in same[1:]:
        cond = cond & c
    inside = Window.partitionBy(*keys, bin_).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.join(bins, cond).withColumn(out, F.col("__ahead") + F.sum(value).over(inside)).drop("__ahead", *[f"__r{k}" for k in [*keys, bin_]])


def mixed(sizes: DataFrame) -> DataFrame:
    """(key, source, size) -> those, source_size, target, finish (of the first copy), copies and taken.

    key: what shuffles and tells rows apart; rows of equal key, source and size are interchangeable.
    """
    sizes = keep(sizes.select("key", "source", "size"), "sizes")
    rows = sizes.select("key", "source", "size", F.md5(F.coalesce(F.col("key").cast("string"), F.lit(""))).alias("shuffled"))
    rows = rows.withColumn("slot", F.substring("shuffled", 1, 3))
    order = [F.col("shuffled"), F.col("key").asc_nulls_first(), F.col("size")]
    summed = _sums_before(rows, ["source"], "slot", order, "size", "upto")
    known = targets(sizes)
    summed = summed.join(known.withColumnRenamed("source", "__s"), F.col("source").eqNullSafe(F.col("__s"))).drop("__s")
    turn = lambda e: (F.col("upto") + e * F.col("source_size")) / F.col("target")
    place = lambda f, e: F.struct(f.alias("finish"), F.coalesce(F.col("source"), F.lit("")).alias("source"), F.col("source").isNull().alias("last"), e.alias("copy"), F.col("shuffled"), F.coalesce(F.col("upto"), F.lit(0)).alias("upto"))
    queue = keep(summed.drop("slot"), "queue")
    budget = queue.agg(F.sum("size")).first()[0] or 0
    taken = _copies_until(queue, budget, turn, place) if budget else F.lit(0)
    return queue.select("key", "source", "size", "source_size", "target", F.when(F.col("size") > 0, turn(F.lit(0))).alias("finish"), taken.alias("copies")).withColumn("taken", (F.col("copies") * F.col("size")).cast("bigint"))


def _copies_until(queue: DataFrame, budget: int, turn, place) -> Column:
    """How many copies of a row come before the global order has used up the budget.

    The order is cut into bins of finish time; their sums tell the bin in which the budget ends, and only that one
    is summed row by row. One row, the last taken, comes to the driver.
    """
    bin_of = lambda f: F.least(F.floor(f * BINS_A_TURN), F.lit(COPIES * BINS_A_TURN * 2))
    offered = (
        queue.where(F.col("size") > 0)
        .select("size", "source", "shuffled", "upto", "source_size", "target", F.explode(F.array(*[F.lit(e) for e in range(COPIES)])).alias("copy"))
        .withColumn("finish", turn(F.col("copy")))
        .withColumn("bin", bin_of(F.col("finish")))
    )
    ahead = F.coalesce(F.sum("of").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    edge = offered.groupBy("bin").agg(F.sum("size").alias("of")).withColumn("ahead", ahead).where(F.col("ahead") <= budget).orderBy(F.desc("bin")).first()
    upto = F.sum("size").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, 0)) + edge["ahead"]
    cut = offered.where(F.col("bin") == edge["bin"]).select("size", place(F.col("finish"), F.col("copy")).alias("__p")).withColumn("sum", upto).where(F.col("sum") <= budget).agg(F.max("__p").alias("p")).first()["p"]
    taken = []
    for e in range(COPIES):
        early = bin_of(turn(F.lit(e))) < edge["bin"]
        if cut:
            early = early | (place(turn(F.lit(e)), F.lit(e)) <= F.struct(*[F.lit(v).cast(t).alias(k) for (k, v), t in zip(cut.asDict().items(), PLACE)]))
        taken.append(F.when((F.col("size") > 0) & early, 1).otherwise(0))
    return taken[0] + taken[1] + taken[2]


def sized(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").alias("key"), "source", F.size(words_of(F.col("text"))).cast("bigint").alias("size"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: each document as many times as it is taken. Rows are told apart by id and number of words.

    Documents that hold no words stay as they are, once: they cost nothing of the budget.
    """
    size, all_, times, key, source, n, place, copy = (unused(docs.columns, f"__{x}") for x in ("size", "all", "rows", "key", "source", "n", "nth", "copy"))
    rows = docs.withColumn(size, F.size(words_of(F.col("text"))).cast("bigint"))
    got = mixed(sized(docs))
    per = got.groupBy("key", "source", "size").agg(F.sum("copies").alias(all_), F.count(F.lit(1)).alias(times))
    per = per.select(F.col("key").alias(key), F.col("source").alias(source), F.col("size").alias(n), all_, times)
    same = F.col("doc_id").eqNullSafe(F.col(key)) & F.col("source").eqNullSafe(F.col(source)) & (F.col(size) == F.col(n))
    nth = F.row_number().over(Window.partitionBy("doc_id", "source", size).orderBy("text"))
    joined = rows.join(per, same).withColumn(place, F.when(F.col(times) > 1, nth).otherwise(1))
    copies = F.floor(F.col(all_) / F.col(times)) + F.when(F.col(place) <= F.pmod(F.col(all_), F.col(times)), 1).otherwise(0)
    copies = F.when(F.col(size) == 0, F.lit(1)).otherwise(copies).cast("int")
    return joined.withColumn(copy, F.explode(F.array_repeat(F.lit(1), copies))).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed(sized(table(spark, sf_dir, "documents"))).select(F.col("key").alias("doc_id"), "size", "source_size", "target", "taken")


#: The same mix with plain windows.
ORACLE = rf"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '{WORD}')) AS BIGINT) AS size, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS h
  FROM documents
), s AS (
  SELECT *, [1, 2, 3][1 + CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS BIGINT)] AS weight
  FROM (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source)
), l AS (
  SELECT *, CAST(sum(source_size) OVER () - coalesce(sum(3 * source_size) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT)
    / CAST(sum(weight) OVER (w ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS level
  FROM s WINDOW w AS (ORDER BY 3 * source_size / weight, source NULLS LAST)
), t AS (
  SELECT source, source_size, least(CAST(3 * source_size AS DOUBLE), max(level) FILTER (WHERE level * weight <= 3 * source_size) OVER () * weight) AS target FROM l
), q AS (
  SELECT d.*, t.source_size, t.target, CAST(sum(size) OVER (PARTITION BY d.source ORDER BY h, doc_id NULLS FIRST, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), o AS (
  SELECT q.*, copy, (upto + copy * source_size) / target AS finish FROM q, unnest([0, 1, 2]) AS u(copy) WHERE size > 0
), r AS (
  SELECT doc_id, source, h, upto, size, sum(size) OVER (ORDER BY finish, coalesce(source, ''), source IS NULL, copy, h, upto ROWS UNBOUNDED PRECEDING) AS spent FROM o
), c AS (
  SELECT source, h, upto, sum(size) AS taken FROM r WHERE spent <= (SELECT sum(size) FROM d) GROUP BY ALL
)
SELECT q.doc_id, q.size, q.source_size, q.target, CAST(coalesce(c.taken, 0) AS BIGINT) AS taken
FROM q LEFT JOIN c ON q.size > 0 AND q.source IS NOT DISTINCT FROM c.source AND q.h = c.h AND q.upto = c.upto
"""
