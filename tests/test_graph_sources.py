import pytest
from pyspark.errors import PySparkException

from kgraph.functions.placement import PRIME, home_of, place_edges, place_vertices
from kgraph.operators import relational
from kgraph.plans.advisor import choose_method, exchanges, has
from kgraph.sources import generators
from kgraph.sources.graphs import canonical, dropped, edges_from_shared_key, order_part_week
from kgraph.sources.tables import read_edges, write_result

E = "src bigint, dst bigint, w bigint"


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_canonical_drops_loops_and_parallel_edges(spark):
    raw = spark.createDataFrame([(1, 2, 5), (2, 1, 3), (3, 3, 1), (2, 5, 7)], E)
    assert rows(canonical(raw)) == [(1, 2, 3), (2, 5, 7)]
    assert tuple(dropped(raw).first()) == (1, 1)
    with pytest.raises(PySparkException):
        canonical(spark.createDataFrame([(1, None, 5)], E)).collect()
    with pytest.raises(PySparkException):
        canonical(spark.createDataFrame([(1, 2, None)], E)).collect()


def test_generators(spark):
    assert generators.path(spark, 5).count() == 4 and generators.path(spark, 1).count() == 0
    assert generators.cycle(spark, 5).count() == 5 and generators.star(spark, 6).count() == 5
    assert generators.clique(spark, 6).count() == 15 and generators.grid(spark, 3, 4).count() == 17
    assert generators.forest_of_cliques(spark, 3, 4).count() == 18 and 0 < generators.gnm(spark, 20, 50).count() <= 50
    spark.dataSource.register(generators.GraphGen)
    got = spark.read.format("graphgen").option("shape", "cycle").option("n", 7).load()
    assert got.count() == 7 and got.columns == ["src", "dst", "w"]


def test_formats_round_trip(spark, tmp_path):
    e = generators.cycle(spark, 9)
    for fmt in ("parquet", "json", "orc"):
        write_result(e, f"{tmp_path}/{fmt}", fmt)
        assert rows(read_edges(spark, f"{tmp_path}/{fmt}", fmt)) == rows(e)
    e.write.option("header", True).csv(f"{tmp_path}/csv")
    assert rows(read_edges(spark, f"{tmp_path}/csv", "csv")) == rows(e)
    (tmp_path / "g.txt").write_text("# comment\n1 2\n2 3 9\n\n")
    assert rows(read_edges(spark, f"{tmp_path}/g.txt", "text")) == [(1, 2, 1), (2, 3, 9)]
    write_result(place_vertices(spark.range(20).withColumnRenamed("id", "v"), 4), f"{tmp_path}/homes", partition_by="home")
    assert (tmp_path / "homes/home=0").exists()


def test_placement(spark):
    v = spark.range(4000).withColumnRenamed("id", "v")
    for kind in ("xx64", "affine"):
        n = [r["count"] for r in place_vertices(v, 8, 42, kind).groupBy("home").count().collect()]
        assert len(n) == 8 and max(n) < 6 * 4000 / 8
    one = spark.range(5, 6)
    assert one.select(home_of(one.id, 7, 42, "affine")).first()[0] == (5 * 48271 + 42) % PRIME % 7
    assert place_edges(generators.star(spark, 100), 4).select("home").distinct().count() == 4
    with pytest.raises(ValueError):
        place_vertices(v, 0)


def test_filters_reach_the_scan(spark, smoke):
    plan = order_part_week(spark, smoke)
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate)" in text and "l_extendedprice" not in text
    assert not has(plan, "CartesianProduct")


def test_bucketed_lists_are_not_moved_again(spark):
    from kgraph.plans.storage import bucketed, drop_table

    near = bucketed(generators.gnm(spark, 200, 900).selectExpr("src AS v", "dst AS nbr"), "v", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        state = spark.range(200).withColumnRenamed("id", "v")
        assert exchanges(near.join(state, "v")) == 1  # the states only
        assert exchanges(near.groupBy("v").count()) == 0
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        drop_table(near)


def test_relational(spark):
    e = generators.star(spark, 6)
    assert [tuple(r) for r in relational.topk_degree(e, 2).collect()] == [(0, 5), (1, 1)]
    assert relational.isolated(spark.range(8).withColumnRenamed("id", "v"), e).count() == 2
    assert {tuple(r) for r in relational.neighbours(generators.path(spark, 3)).select("v").collect()} == {(0,), (1,), (2,)}
    with pytest.raises(ValueError):
        relational.neighbours(e, most=3)
    assert relational.bernoulli(e, 1.0).count() == 5 and relational.bernoulli(e, 0.0).count() == 0
    chain = edges_from_shared_key(spark.createDataFrame([(1, "a"), (2, "a"), (3, "a"), (4, "b")], "v bigint, k string"), "v", "k")
    assert rows(chain) == [(1, 2, 1), (2, 3, 1)]
    star = edges_from_shared_key(spark.createDataFrame([(1, "a"), (2, "a"), (3, "a"), (4, "b"), (5, None), (6, None)], "v bigint, k string"), "v", "k", "star")
    assert rows(star) == [(1, 2, 1), (1, 3, 1), (5, 6, 1)]


def test_advice():
    assert choose_method(10**6, 10**7, 100, 16, 5) == "flooding" and choose_method(10**6, 10**7, 100, 16, 10**4) == "sketch"
    assert choose_method(10**6, 10**7, 100, 16, 5, "forest") == "filtering" and choose_method(10**9, 10**10, 100, 16, 5, "forest") == "improved"


def test_all_pairs_by_blocks_beyond_5000_rows(spark):
    import numpy as np

    from kgraph.sources.graphs import edges_above, edges_from_knn

    rng, n, q = np.random.default_rng(3), 5_200, 3
    x = rng.integers(-9, 10, (n, 4))
    vectors = spark.createDataFrame([(i, (v / 1000).tolist()) for i, v in enumerate(x)], "id bigint, v array<double>")
    s = x @ x.T
    above = {(i, j): 2_000_000 - s[i, j] for i, j in np.argwhere(s >= 300).tolist() if i < j}
    assert {(r["src"], r["dst"]): r["w"] for r in edges_above(vectors, "id", "v", 300, size=700).collect()} == above
    np.fill_diagonal(s, -10**6)
    near = {(min(i, int(j)), max(i, int(j))): 2_000_000 - s[i, j] for i in range(n) for j in np.argsort(-s[i], kind="stable")[:q]}
    assert {(r["src"], r["dst"]): r["w"] for r in edges_from_knn(vectors, "id", "v", q, size=700).collect()} == near
