from collections import Counter

import duckdb
import pytest

from kgraph.llm import mixing


def test_against_sql(spark, smoke):
    con = duckdb.connect()
    con.sql(f"create view documents as select * from read_parquet('{smoke}/documents.parquet')")
    want = Counter(con.sql(mixing.ORACLE).fetchall())
    assert Counter(map(tuple, mixing.query(spark, smoke).collect())) == want


def test_targets_are_filled_by_level(spark):
    sizes = spark.createDataFrame([("a", 100), ("b", 10), ("c", 1), ("d", 0), (None, 50)], "source string, size bigint")
    got = {r["source"]: r["target"] for r in mixing.targets(sizes).collect()}
    # weights 1, 2, 3, 1, 2 in the order a, b, c, d, none; c and b are capped, d is empty
    assert got["d"] == 0 and got["c"] == 3 and got["b"] == 30
    assert got["a"] == pytest.approx((161 - 33) / 3) and got[None] == pytest.approx((161 - 33) / 3 * 2)
    assert sum(got.values()) == pytest.approx(161)


def test_odd_rows_and_reruns(spark, odd, none):
    first, again = (Counter(map(tuple, mixing.mixed(mixing.sized(odd)).collect())) for _ in range(2))
    assert first == again and sum(first.values()) == 9
    assert all(r["taken"] <= 3 * r["size"] for r in mixing.mixed(mixing.sized(odd)).collect())
    assert mixing.mixed(mixing.sized(none)).count() == 0
    assert mixing.stage(spark, odd, "").columns == odd.columns and mixing.stage(spark, none, "").count() == 0


def test_stage_holds_the_mix(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    taken = {r["doc_id"]: r["taken"] for r in mixing.query(spark, smoke).collect()}
    sizes = {r["key"]: r["size"] for r in mixing.sized(docs).collect()}
    held = Counter(r["doc_id"] for r in mixing.stage(spark, docs, smoke).collect())
    assert {i: held[i] * sizes[i] for i in sizes} == taken


def test_stage_keeps_columns_named_like_its_own(spark, smoke):
    names = ("__size", "__all", "__rows", "__key", "__source", "__n", "__nth", "__copy")
    docs = spark.read.parquet(f"{smoke}/documents.parquet").selectExpr("*", *(f"concat('{x}', doc_id) AS {x}" for x in names))
    out = mixing.stage(spark, docs, smoke)
    assert out.columns == docs.columns and out.count() > 50
    assert out.where(" or ".join(f"{x} <> concat('{x}', doc_id)" for x in names)).count() == 0
