"""Table operators around the graph methods, all of them built-in expressions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kgraph.functions.placement import affine


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("degree"))


def topk_degree(edges: DataFrame, k: int = 10) -> DataFrame:
    return degrees(edges).orderBy(F.desc("degree"), "v").limit(k)


def lightest_per_vertex(edges: DataFrame, q: int = 3) -> DataFrame:
    """Each vertex's q lightest edges (v, nbr, w, rank); a group limit runs before the rows move."""
    both = edges.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("nbr")), F.struct(F.col("dst").alias("v"), F.col("src").alias("nbr")))).alias("e"), "w").select("e.*", "w")
    return both.withColumn("rank", F.row_number().over(Window.partitionBy("v").orderBy("w", "nbr"))).where(F.col("rank") <= q)


def filter_weights(edges: DataFrame, low: int | None = None, high: int | None = None) -> DataFrame:
    if low is not None:
        edges = edges.where(F.col("w") >= low)
    return edges if high is None else edges.where(F.col("w") <= high)


def filter_degree(edges: DataFrame, most: int) -> DataFrame:
    """Edges whose ends both have at most so many neighbours."""
    ok = degrees(edges).where(F.col("degree") <= most).select("v")
    return edges.join(ok.withColumnRenamed("v", "src"), "src", "left_semi").join(ok.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst", "w")


def asof_previous(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the last value of right at or before each row's time, by key: one shuffle, one sort, no pairs."""
    l = left.select(key, at, *[c for c in left.columns if c not in (key, at)]).withColumn("__side", F.lit(1)).withColumn("__value", F.lit(None).cast(right.schema[value].dataType))
    r = right.select(key, at, F.col(value).alias("__value")).withColumn("__side", F.lit(0))
    turn = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r, allowMissingColumns=True).withColumn(f"previous_{value}", F.last("__value", ignorenulls=True).over(turn))
    return both.where("__side = 1").drop("__side", "__value")


def interval_join(left: DataFrame, right: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Pairs of one key, the right one at most so many seconds after the left: an equi-join on time slots, then the exact test."""
    slot = lambda c: F.floor(F.unix_micros(c.cast("timestamp")) / (seconds * 1_000_000))
    l = left.withColumn("__slot", F.explode(F.array(slot(F.col(at)), slot(F.col(at)) + 1)))
    r = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("__rslot", slot(F.col(f"r_{at}")))
    gap = F.unix_micros(F.col(f"r_{at}").cast("timestamp")) - F.unix_micros(F.col(at).cast("timestamp"))
    return l.join(r, (F.col(key) == F.col(f"r_{key}")) & (F.col("__slot") == F.col("__rslot"))).where((gap > 0) & (gap <= seconds * 1_000_000)).drop("__slot", "__rslot")


def range_join(edges: DataFrame, windows: DataFrame, width: int) -> DataFrame:
    """Edges with the windows (id, low, high) that hold their weight: windows are cut into slots of `width`."""
    cut = windows.withColumn("__slot", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor(F.col("high") / width))))
    return edges.withColumn("__s", F.floor(F.col("w") / width)).join(cut, F.col("__s") == F.col("__slot")).where(F.col("w").between(F.col("low"), F.col("high"))).drop("__s", "__slot")


def isolated(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices without an edge."""
    return vertices.join(edges.select(F.explode(F.array("src", "dst")).alias("v")), "v", "left_anti").select("v")


def frontier(vertices: DataFrame, changed: DataFrame) -> DataFrame:
    return vertices.join(changed, "v", "left_semi")


def forest_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either forest that the other lacks."""
    x, y = a.select("src", "dst", "w"), b.select("src", "dst", "w")
    return x.exceptAll(y).withColumn("side", F.lit("a")).unionByName(y.exceptAll(x).withColumn("side", F.lit("b")))


def degree_rollup(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Vertices by home and degree class, with totals (nulls)."""
    d = degrees(edges).join(vertices, "v").withColumn("class", F.floor(F.log2("degree")).cast("int"))
    return d.rollup("home", "class").agg(F.count(F.lit(1)).alias("n"), F.sum("degree").alias("degree"))


def degree_cube(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    d = degrees(edges).join(vertices, "v").withColumn("class", F.floor(F.log2("degree")).cast("int"))
    return d.cube("home", "class").agg(F.count(F.lit(1)).alias("n"), F.sum("degree").alias("degree"))


def approximate_counts(labels: DataFrame, error: float = 0.05) -> DataFrame:
    """(components): about how many labels there are, in one pass of fixed memory."""
    return labels.agg(F.approx_count_distinct("label", error).alias("components"))


def bernoulli(edges: DataFrame, chance: float, seed: int = 42) -> DataFrame:
    """A sample by a hash of the edge: the same in every run."""
    return edges.where(F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(1 << 30)) < int(chance * (1 << 30)))


def pivot_rounds(rows: DataFrame) -> DataFrame:
    """Rounds by method (rows) and k (columns)."""
    return rows.groupBy("method").pivot("k").agg(F.sum("rounds"))


def neighbours(edges: DataFrame, most: int = 1_000_000) -> DataFrame:
    """(v, nbrs): sorted neighbour lists, for graphs of bounded degree; a hub beyond `most` is an error."""
    both = edges.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("nbr")), F.struct(F.col("dst").alias("v"), F.col("src").alias("nbr")))).alias("e")).select("e.*")
    if degrees(edges).where(F.col("degree") > most).limit(1).count():
        raise ValueError("a vertex has more neighbours than one row should hold")
    return both.groupBy("v").agg(F.sort_array(F.collect_list("nbr")).alias("nbrs"))


def relayed(messages: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """(hop, src_home, dst_home, n): the load of every link when each message (src_home, dst_home, id) goes by way of another machine, dealt by its id."""
    via = F.pmod(F.col("src_home") + 1 + F.pmod(affine(F.col("id"), seed), F.lit(max(1, k - 1))), F.lit(k)).cast("int")
    sent = messages.where(F.col("src_home") != F.col("dst_home")).select("src_home", "dst_home", via.alias("via"))
    first = sent.select(F.lit(1).alias("hop"), "src_home", F.col("via").alias("dst_home"))
    second = sent.select(F.lit(2).alias("hop"), F.col("via").alias("src_home"), "dst_home")
    return first.unionByName(second).where("src_home <> dst_home").groupBy("hop", "src_home", "dst_home").agg(F.count(F.lit(1)).alias("n"))
