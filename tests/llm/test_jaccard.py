import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from kgraph.llm import components, jaccard


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)


def sets_of(rows):
    import re

    out = []
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(t or ""))
        out.append((i, {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()))
    return out


def brute(rows):
    """doc_id -> (sizes, component) by comparing all pairs of sets."""
    sets = sets_of(rows)
    up = {i: i for i, _ in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 4 * min(len(a), len(b)) >= 3 * max(len(a), len(b)):
                n = len(a & b)
                if 100 * n >= 75 * (len(a) + len(b) - n):
                    x, y = sorted((root(i), root(j)))
                    up[y] = x
    return {(i, len(s), root(i)) for i, s in sets}


def near_copies(seed, groups=12, size=14, words=60):
    rng = random.Random(seed)
    vocab = [f"w{k}" for k in range(400)]
    rows = []
    common = [rng.choice(vocab) for _ in range(30)]
    for g in range(groups):
        base = [rng.choice(vocab) for _ in range(words)] + (common if g % 2 else [])
        for _ in range(size):
            copy = list(base)
            for _ in range(rng.randint(0, 5)):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            rows.append(" ".join(copy))
    rng.shuffle(rows)
    return list(enumerate(rows))


@pytest.mark.parametrize("region", [jaccard.REGION, 300])
def test_near_copies_against_brute_force(spark, region, monkeypatch):
    monkeypatch.setattr(jaccard, "PIVOTS", 4)
    rows = near_copies(1)
    got = jaccard.joined(spark.createDataFrame(rows, "doc_id bigint, text string"), region=region)
    assert {tuple(r) for r in got.collect()} == brute(rows)


@pytest.mark.parametrize("region", [jaccard.REGION, 2000])
def test_documents_against_brute_force(spark, smoke, region, monkeypatch):
    monkeypatch.setattr(jaccard, "PIVOTS", 8)
    df = spark.read.parquet(f"{smoke}/documents.parquet").select("doc_id", "text")
    assert {tuple(r) for r in jaccard.joined(df, region=region).collect()} == brute([tuple(r) for r in df.collect()])


def linked_by_brute_force(sets, ids):
    want = jaccard.Union(ids)
    for i in range(len(sets)):
        for j in range(i):
            n = len(np.intersect1d(sets[i], sets[j]))
            if 100 * n >= 75 * (len(sets[i]) + len(sets[j]) - n):
                want.link(i, j)
    return [want.root(i) for i in range(len(ids))]


def test_regions_recur_exactly(monkeypatch):
    """Groups of near copies at many distances from each other, with few and with many pivots."""
    for seed in range(6):
        monkeypatch.setattr(jaccard, "PIVOTS", (2, 5, 64)[seed % 3])
        rng = np.random.default_rng(seed)
        sets = []
        for _ in range(20):
            base = rng.integers(0, 5000 if seed < 3 else 60, 40)
            for _ in range(12):
                keep = base[rng.random(40) < (0.9 if seed < 3 else 0.8)]
                sets.append(np.unique(np.concatenate([keep, rng.integers(0, 5000, rng.integers(0, 5))])).astype(np.uint64))
        ids = rng.permutation(len(sets)).tolist()
        union, tally = jaccard.Union(ids), {}
        jaccard.join_region(sets, union, tally)
        assert [union.root(i) for i in range(len(sets))] == linked_by_brute_force(sets, ids)
        assert tally["cells"] and tally["distances"] < len(sets) * len(sets)


def test_pivots_save_distances():
    """One group of near copies beside others: nearly all of its pairs are never measured."""
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 40, 100)
    sets = [np.unique(np.concatenate([base[rng.random(100) < 0.97], rng.integers(0, 1 << 40, 2)])).astype(np.uint64) for _ in range(1500)]
    half = [np.unique(np.concatenate([base[rng.random(100) < 0.7], rng.integers(0, 1 << 40, 30)])).astype(np.uint64) for _ in range(100)]
    union, tally = jaccard.Union(list(range(1600))), {}
    jaccard.join_region([*sets, *half], union, tally)
    assert len({union.root(i) for i in range(1500)}) == 1 and len({union.root(i) for i in range(1600)}) == 101
    assert tally["distances"] < 1600 * 1600 / 2 / 3


def test_pivots_join_the_given_documents(spark):
    """On the small table too, every link comes from distances to pivots."""
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    cache = jaccard.Ids()
    rows = {r["doc_id"]: jaccard.shingles(cache, (r["text"] or "").encode()) for r in df.collect()}
    groups = {}
    for r in jaccard.joined(df).collect():
        groups.setdefault(r["component_id"], []).append(r["doc_id"])
    tally = {}
    for ids in groups.values():
        if len(ids) > 1:
            union = jaccard.Union(ids)
            jaccard.join_region([rows[i] for i in ids], union, tally)
            assert len({union.root(i) for i in range(len(ids))}) == 1
    assert tally["distances"] >= sum(len(ids) - 1 for ids in groups.values()) > 50


def test_query_against_sql(spark):
    import duckdb

    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.sql(f"create view documents as select * from read_parquet('{sf}/documents.parquet')")
    assert {tuple(r) for r in jaccard.query(spark, sf).collect()} == set(con.sql(jaccard.ORACLE).fetchall())


def test_odd_rows(spark, odd, none):
    rows = [(1, "a b c d e f"), (2, "A  B c\nd e F"), (3, None), (4, ""), (5, "x y"), (6, "X Y"), (7, "y x"), (None, "a b c d e f"), (None, "zz"), (8, "p q r s t u"), (8, "x y"), (9, "p q r s t u")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sorted((tuple(r) for r in jaccard.joined(df).collect()), key=str)
    want = [(1, 2, 1), (2, 2, 1), (3, 0, 3), (4, 0, 4), (5, 1, 5), (6, 1, 5), (7, 1, 7), (None, 2, 1), (None, 1, None), (8, 2, 5), (8, 1, 5), (9, 2, 5)]
    assert got == sorted(want, key=str)
    assert jaccard.joined(odd).count() == 9 and jaccard.joined(none).count() == 0
    kept = jaccard.stage(spark, odd.withColumn("__nth", F.lit("x")).withColumn("__id", F.lit("y")), "")
    assert {(r["__nth"], r["__id"], r["size"]) for r in kept.collect()} == {("x", "y", "x")}
    kept = jaccard.stage(spark, odd, "")
    assert kept.columns == odd.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 2, 3, 4, 5, 6, 7]


def test_components_of_a_long_path(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1001), (5, 5)], "a bigint, b bigint")
    got = {(r["node"], r["root"]) for r in components.rooted(links).collect()}
    assert got == {(i, 0) for i in range(1, 301)} | {(1001, 1000)}
