import re
from collections import Counter
from math import log

import xxhash

from kgraph.llm import quality
from kgraph.llm.quality import OWN

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def base(text):
    text = text or ""
    w = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    spans = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    n, held = Counter(spans), set()
    for i, s in enumerate(spans):
        if n[s] > 1:
            held |= set(range(i, i + 5))
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(held)


def hash_of(word):
    h = xxhash.xxh64_intdigest(word.encode(), seed=42)
    return h - (1 << 64) if h >> 63 else h


def grams(text, spark, buckets):
    w = [hash_of(x) for x in WORD.findall(text or "")]
    two = []
    for a, b in zip(w, w[1:]):
        h = xxhash.xxh64_intdigest((b & (1 << 64) - 1).to_bytes(8, "little"), seed=xxhash.xxh64_intdigest((a & (1 << 64) - 1).to_bytes(8, "little"), seed=42))
        two.append((h - (1 << 64) if h >> 63 else h) % buckets)
    return [h % buckets for h in w] + two


def test_counts_and_ratio_against_brute_force(spark, smoke, monkeypatch):
    docs, labels = spark.read.parquet(f"{smoke}/documents.parquet"), spark.read.parquet(f"{smoke}/labels.parquet")
    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    good = {r["doc_id"] for r in labels.collect() if r["quality"] == 1}
    raw, target = Counter(), Counter()
    for i, t in rows.items():
        g = grams(t, spark, 512)
        raw.update(g)
        if i in good:
            target.update(g)
    total = lambda c: sum(c.values()) + 512
    weights = [round(1e6 * (log((target[b] + 1) / total(target)) - log((raw[b] + 1) / total(raw)))) for b in range(512)]
    got = quality.trained(docs, labels, buckets=512)
    monkeypatch.setattr(quality, "SENT", 3)
    assert quality.trained(docs, labels, buckets=512) == got
    assert max(abs(a - b) for a, b in zip(got, weights)) <= 1
    for r in quality.judged(docs, got).collect():
        q = r[OWN]
        want = base(r["text"])
        assert (q["n_words"], q["word_chars"], q["n_symbols"], q["n_dup_lines"], q["n_repeat_words"]) == want
        assert q["base_failed"] == (want[0] < 10 or 100 * want[4] > 20 * want[0])
        g = grams(r["text"], spark, 512)
        assert q["kept"] == (not q["base_failed"] and sum(got[b] for b in g) >= quality.THRESHOLD * max(1, len(g)))


def test_labelled_good_documents_stay_and_junk_goes(spark):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = quality.query(spark, sf).where("not base_failed").join(labels, "doc_id").groupBy("quality").agg({"kept": "count"})
    kept = quality.query(spark, sf).where("not base_failed and kept").join(labels, "doc_id").groupBy("quality").count()
    n, k = {r[0]: r[1] for r in got.collect()}, {r[0]: r[1] for r in kept.collect()}
    assert k[1] == n[1] and k.get(0, 0) < 0.3 * n[0]


def test_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1, 0), (1, 1, 0), (None, 1, 1), (3, None, None)], "doc_id bigint, quality int, toxic int")
    w = quality.trained(odd, labels)
    got = quality.judged(odd, w).collect()
    assert len(got) == 9 and all(base(r["text"])[4] == r[OWN]["n_repeat_words"] for r in got)
    assert set(quality.trained(none, labels)) == {0} and quality.judged(none, w).count() == 0
    assert quality.judged(odd, w).drop(OWN).columns == odd.columns


def test_base_counts_against_sql(spark):
    import duckdb

    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.sql(f"create view documents as select * from read_parquet('{sf}/documents.parquet')")
    assert Counter(map(tuple, quality.base_query(spark, sf).collect())) == Counter(con.sql(quality.BASE_ORACLE).fetchall())


def test_stage_keeps_a_column_named_like_its_own(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet").selectExpr("*", "concat('x', doc_id) AS __quality", "doc_id AS __QUALITY_")
    out = quality.stage(spark, docs, smoke)
    assert out.columns == docs.columns and out.count() > 20 and out.where("__quality <> concat('x', doc_id) or __QUALITY_ <> doc_id").count() == 0
