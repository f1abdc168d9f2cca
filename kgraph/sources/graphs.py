"""Graphs from tables. Each builder gives edges (src, dst, w), src < dst, one row a pair, the lightest weight kept."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kgraph.sources.tables import load_table


def canonical(raw: DataFrame, src: str = "src", dst: str = "dst", w: str | None = "w") -> DataFrame:
    """Undirected edges of raw pairs: no loops, one row a pair. Null ends or weights are an error when read."""
    weight = F.col(w).cast("bigint") if w and w in raw.columns else F.lit(1).cast("bigint")
    bad = F.col(src).isNull() | F.col(dst).isNull() | weight.isNull()
    first = F.when(bad, F.raise_error(F.lit("an edge has a null end or weight")).cast("bigint")).otherwise(F.col(src).cast("bigint"))
    ends = raw.select(first.alias("a"), F.col(dst).cast("bigint").alias("b"), weight.alias("w"))
    return ends.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), "w").where("src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w"))


def dropped(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """(loops, parallel): how many rows canonical() drops, and why."""
    loops = F.count(F.when(F.col(src) == F.col(dst), 1))
    pairs = raw.select(F.least(src, dst).alias("a"), F.greatest(src, dst).alias("b"))
    one = pairs.where("a <> b").groupBy("a", "b").count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("parallel"))
    return raw.agg(loops.alias("loops")).join(one)


def edges_from_bipartite(pairs: DataFrame, left: str, right: str, offset: int, w: Column | None = None) -> DataFrame:
    """left ids move up by offset, the size of the right ids' range."""
    return canonical(pairs.select((F.col(left) + offset).alias("src"), F.col(right).alias("dst"), (w if w is not None else F.lit(1)).alias("w")))


def edges_from_sequence(rows: DataFrame, key: str, order: list[str], node: str, w: Callable[[Column, Column], Column] | None = None) -> DataFrame:
    """An edge between neighbours of each key's sequence; w: of the first order column of both."""
    turn = Window.partitionBy(key).orderBy(*order)
    both = rows.select(F.col(node).alias("src"), F.lead(node).over(turn).alias("dst"), F.col(order[0]).alias("a"), F.lead(order[0]).over(turn).alias("b")).where(F.col("dst").isNotNull())
    return canonical(both.select("src", "dst", (w(F.col("a"), F.col("b")) if w else F.lit(1)).alias("w")))


def edges_from_shared_key(rows: DataFrame, node: str, key: str, shape: str = "chain") -> DataFrame:
    """Nodes that share a key, as connected as all their pairs and linear in their number. Nulls are a key, too.

    chain: in their order, which sorts each key's nodes in one task. star: each to the least one, which needs no order:
    minima are made before the shuffle and the join may split a key of many nodes.
    """
    if shape == "star":
        least = rows.groupBy(F.col(key).alias("__key")).agg(F.min(node).alias("__least"))
        return canonical(rows.join(least, F.col(key).eqNullSafe(F.col("__key"))).select(F.col("__least").alias("src"), F.col(node).alias("dst")))
    if shape != "chain":
        raise ValueError("shape must be chain or star")
    turn = Window.partitionBy(key).orderBy(node)
    return canonical(rows.select(F.lag(node).over(turn).alias("src"), F.col(node).alias("dst")).where(F.col("src").isNotNull()))


def edges_from_links(pages: DataFrame) -> DataFrame:
    """Directed (page_id, target): one row a link of the page's html, targets as they are written."""
    hrefs = F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))
    return pages.select("page_id", F.explode(F.array_distinct(hrefs)).alias("target"))


def name_id(text: Column) -> Column:
    """An id of a text from its MD5, past 10**10, so that keys of tables stay below."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 14), 16, 10).cast("bigint") + 10_000_000_000


def quantised(vector: Column, scale: int = 1000) -> Column:
    """Components as whole numbers, so that all engines get the same sums."""
    return F.transform(vector, lambda x: F.round(x.cast("double") * scale).cast("bigint"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0).cast("bigint"), lambda s, x: s + x)


def _scores(rows: DataFrame, q: int | None, least: int | None, size: int) -> DataFrame:
    """(a, b, s) of all pairs with a <> b, block of rows by block of rows in tasks: of each block each a's q best, or what reaches `least` with a < b."""
    rows = rows.where(F.col("a").isNotNull() & F.col("x").isNotNull())
    blocks = max(1, -(-rows.count() // size))
    held = rows.groupBy(F.pmod(F.xxhash64("a"), F.lit(blocks)).cast("int").alias("block")).agg(F.collect_list("a").alias("a"), F.flatten(F.collect_list("x")).alias("x"))
    every = held.select("a", "x", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    pairs = every.join(held.select("block", F.col("a").alias("b"), F.col("x").alias("y")).hint("merge"), "block").select("a", "x", "b", "y")

    def score(batches):
        import numpy as np
        import pyarrow as pa

        matrix = lambda batch, name, k, n: batch.column(name)[k].values.to_numpy().reshape(n, -1)
        for batch in batches:
            for k in range(batch.num_rows):
                a, b = (batch.column(c)[k].values.to_numpy() for c in "ab")
                x, y = matrix(batch, "x", k, len(a)), matrix(batch, "y", k, len(b))
                # float64 is exact, and much faster, while all sums are below 2^53
                small = float(np.abs(x).max(initial=0)) * float(np.abs(y).max(initial=0)) * x.shape[1] < 2**53
                s = (x.astype(np.float64) @ y.T.astype(np.float64)).astype(np.int64) if small else x @ y.T
                if q is None:
                    i, j = np.nonzero((s >= least) & (a[:, None] < b[None, :]))
                else:
                    order = np.argsort(b, kind="stable")
                    b, s = b[order], s[:, order]
                    s = np.where(a[:, None] == b[None, :], np.iinfo(np.int64).min, s)
                    j = np.argsort(-s.astype(np.float64) if small else ~s, axis=1, kind="stable")[:, :q]
                    i = np.repeat(np.arange(len(a)), j.shape[1])
                    j = j.ravel()
                    other = a[i] != b[j]
                    i, j = i[other], j[other]
                yield pa.RecordBatch.from_arrays([pa.array(a[i]), pa.array(b[j]), pa.array(s[i, j])], ["a", "b", "s"])

    kind = dict(rows.dtypes)["a"]
    return pairs.mapInArrow(score, f"a {kind}, b {kind}, s bigint")


def edges_from_knn(vectors: DataFrame, key: str, vector: str, q: int, size: int = 1_024) -> DataFrame:
    """Each vector's q nearest by quantised dot product, w growing with distance. All pairs, by blocks of about `size` rows; vectors are of one length."""
    rows = vectors.select(F.col(key).alias("a"), quantised(F.col(vector)).alias("x"))
    pairs = _scores(rows, q, None, size)
    near = pairs.withColumn("rank", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))).where(F.col("rank") <= q)
    return canonical(near.select(F.col("a").alias("src"), F.col("b").alias("dst"), (2_000_000 - F.col("s")).alias("w")))


def edges_above(vectors: DataFrame, key: str, vector: str, least: int, size: int = 1_024) -> DataFrame:
    """Pairs whose quantised dot product is at least `least`, w growing with distance. All pairs, by blocks of about `size` rows; vectors are of one length."""
    rows = vectors.select(F.col(key).alias("a"), quantised(F.col(vector)).alias("x"))
    pairs = _scores(rows, None, least, size)
    return canonical(pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), (2_000_000 - F.col("s")).alias("w")))


# ---- the graphs that the tables carry -------------------------------------------------


def part_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    suppliers = load_table(spark, sf_dir, "supplier").count()
    lines = load_table(spark, sf_dir, "lineitem").groupBy("l_partkey", "l_suppkey").agg(F.min("l_extendedprice").alias("p"))
    return edges_from_bipartite(lines, "l_partkey", "l_suppkey", suppliers, F.round(F.col("p") * 100).cast("bigint"))


def order_part(spark: SparkSession, sf_dir: str, shipped: tuple[str, str] | None = None) -> DataFrame:
    lines = load_table(spark, sf_dir, "lineitem")
    if shipped:  # reaches the scan
        lines = lines.where((F.col("l_shipdate") >= F.lit(shipped[0]).cast("timestamp")) & (F.col("l_shipdate") < F.lit(shipped[1]).cast("timestamp")))
    return edges_from_bipartite(lines.select("l_orderkey", "l_partkey"), "l_orderkey", "l_partkey", 10_000_000)


def order_part_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_part(spark, sf_dir, ("1998-03-01", "1998-03-08"))


def cust_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edges_from_bipartite(load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey", 10_000_000)


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    gap = lambda a, b: F.unix_micros(b.cast("timestamp")) - F.unix_micros(a.cast("timestamp"))
    return edges_from_sequence(load_table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], "event_id", gap)


def event_session(spark: SparkSession, sf_dir: str, hours: int = 2) -> DataFrame:
    return event_chain(spark, sf_dir).where(F.col("w") <= hours * 3_600_000_000)


def user_prop(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = load_table(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), F.round(F.col("value") * 100).cast("bigint").alias("w"))
    return edges_from_bipartite(pairs.where("k is not null"), "user_id", "k", 10_000_000, F.col("w"))


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = load_table(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 1000 + F.col("turn")).alias("node"))
    return edges_from_sequence(turns, "conv_id", ["turn"], "node")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed (src, dst): page to anchor. Anchors get ids of their text."""
    links = edges_from_links(load_table(spark, sf_dir, "pages").select("page_id", "html"))
    return links.select(F.col("page_id").alias("src"), name_id(F.col("target")).alias("dst")).distinct()


def page_anchor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical(page_links(spark, sf_dir))


def doc_line(spark: SparkSession, sf_dir: str, least: int = 30) -> DataFrame:
    """Documents and the lines of at least 30 characters that they hold; lines get ids of a hash of theirs."""
    docs = load_table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least)
    return canonical(lines.select(F.col("doc_id").alias("src"), name_id(F.col("line")).alias("dst")).distinct())


def doc_copy(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents").select("doc_id", F.sha2("text", 256).alias("k"))
    return edges_from_shared_key(docs, "doc_id", "k", "star")


def embed_knn8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edges_from_knn(load_table(spark, sf_dir, "embeddings"), "vec_id", "embedding", 8)


def embed_cos35(spark: SparkSession, sf_dir: str, least: int = 350_000) -> DataFrame:
    """Pairs of vectors whose quantised inner product is at least 0.35 (vectors have length 1)."""
    return edges_above(load_table(spark, sf_dir, "embeddings"), "vec_id", "embedding", least)


def page_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the hosts of their addresses; pages without a host have no edge."""
    pages = load_table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^[A-Za-z]+://([^/?#]+)", 1).alias("host"))
    return canonical(pages.where("host <> ''").select(F.col("page_id").alias("src"), name_id(F.col("host")).alias("dst")))


def _runs(rows: DataFrame, key: str, width: int) -> DataFrame:
    """(key, run): each row's distinct runs of `width` lower-cased words, as one text each."""
    words = F.array_remove(F.split(F.lower("text"), r"\s+"), "")
    held = rows.select(F.col(key).alias("key"), words.alias("words")).where(F.size("words") >= width)
    return held.select("key", F.explode(F.transform(F.sequence(F.lit(1), F.size("words") - width + 1), lambda i: F.array_join(F.slice("words", i, width), " "))).alias("run")).distinct()


def doc_bench(spark: SparkSession, sf_dir: str, width: int = 8) -> DataFrame:
    """Documents and the benchmark items that share a run of 8 words with them. Items are 10**9 up."""
    docs = _runs(load_table(spark, sf_dir, "documents").select("doc_id", "text"), "doc_id", width)
    items = _runs(load_table(spark, sf_dir, "benchmark").select("item_id", "text"), "item_id", width)
    both = docs.join(items.withColumnRenamed("key", "item"), "run").select(F.col("key").alias("src"), (F.col("item") + 10**9).alias("dst"))
    return canonical(both)


def hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers under nations under regions: a tree for each region. Kinds are 10**9 apart."""
    n = load_table(spark, sf_dir, "nation").select((F.col("n_nationkey") + 10**9).alias("src"), (F.col("n_regionkey") + 0).cast("bigint").alias("dst"))
    c = load_table(spark, sf_dir, "customer").select((F.col("c_custkey") + 2 * 10**9).alias("src"), (F.col("c_nationkey") + 10**9).alias("dst"))
    s = load_table(spark, sf_dir, "supplier").select((F.col("s_suppkey") + 3 * 10**9).alias("src"), (F.col("s_nationkey") + 10**9).alias("dst"))
    return canonical(n.unionByName(c).unionByName(s))


def part_attr(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = load_table(spark, sf_dir, "part")
    return canonical(parts.select(F.col("p_partkey").alias("src"), name_id(F.concat_ws("|", "p_brand", "p_type")).alias("dst")))


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (part_supp, order_part, order_part_week, cust_order, event_chain, event_session, user_prop, conv_chain, page_anchor, doc_line, doc_copy, doc_bench, embed_knn8, embed_cos35, page_host, hierarchy, part_attr)
}
