from collections import Counter

import duckdb

from kgraph.llm import licenses


def test_query_against_sql(spark):
    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.sql(f"create view documents as select * from read_parquet('{sf}/documents.parquet')")
    got = licenses.query(spark, sf)
    want = con.sql(licenses.ORACLE).df()
    assert sorted(got.columns) == sorted(want.columns) and got.count() == len(want)
    a = {r["doc_id"]: (r["licence"], r["origin"], r["from_dir"], r["path"]) for r in got.collect()}
    none = lambda x: None if x is None or x != x else x
    b = {r.doc_id: (none(r.licence), r.origin, none(r.from_dir), r.path) for r in want.itertuples()}
    assert a == b and Counter(x[1] for x in a.values())["own"] > 10


def test_nearest_ancestor_wins(spark):
    rows = [
        (1, "LICENSE", "Released under the MIT License."), (2, "src/COPYING", "Licensed under the Apache License, Version 2.0."), (3, "src/deep/er/a.py", "x = 1"), (4, "b.py", ""),
        (5, "src/c.py", "# SPDX-License-Identifier: GPL-3.0-only\ncode"), (6, None, "Licensed under CC BY-NC 4.0."), (7, None, None), (7, None, None), (8, "srcs/a.py", "no copyright here at all, nor words like it"),
        (9, "src/deep/LICENSE.txt", "nothing of the kind"),
    ]
    df = spark.createDataFrame(rows, "id bigint, p string, t string").selectExpr("*", "1 as row", "2 as key", "3 as text", "4 as path")
    got = {r["id"]: (r["licence"], r["origin"], r["from_dir"]) for r in licenses.scanned(df, "id", "p", "t").collect()}
    assert got == {
        1: ("MIT", "own", None), 2: ("Apache-2.0", "own", None), 3: ("Apache-2.0", "inherited", "src"), 4: ("MIT", "inherited", ""), 5: ("GPL-3.0", "own", None),
        6: ("CC-BY-NC-4.0", "own", None), 7: (None, "none", None), 8: ("MIT", "inherited", ""), 9: ("Apache-2.0", "inherited", "src"),
    }
    assert licenses.scanned(df, "id", "p", "t").count() == 10
    assert licenses.scanned(df.where("false"), "id", "p", "t").count() == 0


def test_null_columns_do_not_meet(spark):
    notice = "Released under the MIT License"
    rows = [(1, None, notice), (1, notice, None), (None, "a", notice), (None, "a", None), (1, None, notice)]
    df = spark.createDataFrame(rows, "id bigint, p string, t string")
    got = Counter((r["id"], r["p"], r["licence"], r["origin"]) for r in licenses.scanned(df, "id", "p", "t").collect())
    assert got == {(1, None, "MIT", "own"): 2, (1, notice, None, "none"): 1, (None, "a", "MIT", "own"): 1, (None, "a", None, "none"): 1}


def test_whole_texts_and_notices_over_several_lines(spark):
    def wrapped(text, mark, width=60):
        out, line = [], mark
        for word in text.split():
            if len(line) > width:
                out.append(line)
                line = mark
            line += " " + word
        return "\n".join([*out, line])

    rows = []
    for n, name in enumerate(sorted(licenses.TEMPLATES)):
        whole = licenses.TEMPLATES[name][0]
        rows += [(3 * n, name, f"{wrapped(whole, '#')}\n#\nimport os\nprint(os.name)"), (3 * n + 1, name, f"/*\n{wrapped(whole, ' *', 40)}\n */\n\nint main() {{ return 0; }}\n" + "int x;\n" * 200), (3 * n + 2, name, "Copyright 2020 The Authors\n\n" + whole)]
    df = spark.createDataFrame([(i, f"d{i}/f", t) for i, _, t in rows], "id bigint, p string, t string")
    got = {r["id"]: r["licence"] for r in licenses.scanned(df, "id", "p", "t").collect()}
    assert got == {i: name for i, name, _ in rows}
