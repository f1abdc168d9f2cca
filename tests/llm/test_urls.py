import fnmatch
import random
import re

import duckdb

from kgraph.llm import urls


def fits(glob, text):
    return re.fullmatch("".join(".*" if c == "*" else "." if c == "?" else re.escape(c) for c in glob), text, re.S) is not None


def test_automaton_against_regular_expressions():
    rng = random.Random(3)
    globs = ["", "*", "**", "?", "a*", "*a", "a*b", "*ab*", "??", "*?b", "a?c*", "é*", "*" + "ab" * 50 + "*", "b" * 70] + ["".join(rng.choice("ab?*") for _ in range(rng.randint(1, 9))) for _ in range(60)]
    texts = ["", "a", "b", "ab", "ba", "éa", "ab" * 50, "b" * 70, "xx" + "ab" * 51] + ["".join(rng.choice("abcé") for _ in range(rng.randint(0, 12))) for _ in range(300)]
    got = urls.Globs(globs).matched(texts)
    assert all(got[i, k] == fits(g, t) for i, t in enumerate(texts) for k, g in enumerate(globs))


def test_query_against_sql(spark, smoke):
    con = duckdb.connect()
    con.sql(f"create view pages as select * from read_parquet('{smoke}/pages.parquet')")
    assert sorted(map(tuple, urls.query(spark, smoke).collect()), key=str) == sorted(con.sql(urls.ORACLE).fetchall(), key=str)


def test_rules_and_odd_rows(spark):
    rows = [
        (1, "http://WWW.Example.com/en/x?casino"), (2, "https://m.example.com/en/"), (3, "http://a.net/es/1"), (4, "http://example.com"), (5, None), (6, "no scheme/en/"),
        (7, "http://x.org/" + "a" * 300_000 + "casino"), (8, "http://notexample.com/en/"), (8, "http://notexample.com/en/"), (9, ""), (10, "http://h.org?casino#x"),
    ]
    df = spark.createDataFrame(rows, "page_id bigint, url string").selectExpr("*", "'x' as host", "1 as path", "2 as key")
    got = {r["page_id"]: (r["host"], r["path"][:9], r["rule"], r["verdict"]) for r in urls.judged(df, "page_id", "url").collect()}
    assert got[1] == ("www.example.com", "/en/x", "www.example.com/en/", "allow")
    assert got[2] == ("m.example.com", "/en/", "example.com/en/", "block")
    assert got[3] == ("a.net", "/es/1", "net/es/", "block")
    assert got[4] == ("example.com", "", None, "allow")
    assert got[5] == got[6] == got[9] == ("", "", None, "allow")
    assert got[7][2:] == (None, "block") and got[8] == ("notexample.com", "/en/", "com/", "allow") and got[10][3] == "block"
    assert urls.judged(df.where("false"), "page_id", "url").count() == 0
    assert urls.judged(df, "page_id", "url").count() == 11
    assert fnmatch.fnmatch("ab", "a*")
