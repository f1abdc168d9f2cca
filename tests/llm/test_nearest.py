import numpy as np
from pyspark.sql import functions as F

from kgraph.llm import nearest


def test_recall_and_scores(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    assert min(nearest.SAMPLE, max(nearest.LEAST, df.count() // nearest.SHARE)) <= df.count() / 10
    got = nearest.query(spark, "/root/testdata/sf0.1").collect()
    ids = sorted({r["query_id"] for r in got})
    want = nearest.exact(df, "vec_id", "embedding", ids)
    found = {i: [r["vec_id"] for r in sorted((r for r in got if r["query_id"] == i), key=lambda r: r["rank"])] for i in ids}
    assert np.mean([len(set(found[i]) & set(want[i])) / 20 for i in ids]) >= 0.9
    v = {r["vec_id"]: np.array(r["embedding"], float) for r in df.collect()}
    assert all(abs(r["score"] - float(v[r["query_id"]] @ v[r["vec_id"]])) < 1e-12 for r in got)
    assert all(len(x) == 20 and len(set(x)) == 20 for x in found.values())


def recall_of(got, want):
    hits = {}
    for r in got:
        hits.setdefault(r["query_id"], set()).add(r["vec_id"])
    return np.mean([len(hits[i] & set(want[i])) / max(1, len(want[i])) for i in want])


def test_small_shelves_and_a_small_sample(spark, monkeypatch):
    """A sample of a fiftieth of the rows, and shelves so small that lists lie on several."""
    monkeypatch.setattr(nearest, "SAMPLE", 40)
    monkeypatch.setattr(nearest, "LEAST", 40)
    monkeypatch.setattr(nearest, "SHELF", 300)
    monkeypatch.setattr(nearest, "ASKED", 7)
    monkeypatch.setattr(nearest, "ROWS", 64)
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    got = nearest.searched(df, "vec_id", "embedding", F.col("id") % 20 == 0).collect()
    want = nearest.exact(df, "vec_id", "embedding", sorted({r["query_id"] for r in got}))
    assert recall_of(got, want) >= 0.9


def test_sample_is_a_small_part_and_lists_are_not_all_probed(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = nearest.read(df, "vec_id", "embedding", 20)
    index = nearest.fitted(rows, 20)
    assert rows.n == 2000 and len(index.centres) <= 200 // 8 and index.first < index.probes <= len(index.centres)


def test_the_test_drops_what_is_far_and_keeps_what_is_near():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(4000, 65)).astype(np.float32)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ends, limits = nearest.share_limits(65)
    assert ends[-1] == 65 and limits[-1] == 1.0 and limits == sorted(limits)
    d = ((x[:50, None] - x[None]) ** 2).sum(2)
    bound = np.sort(d, axis=1)[:, 20].astype(np.float32)
    i, j, s = nearest.scan(x[:50], x, bound, 21, ends, limits)
    near = d <= bound[:, None] + 1e-6
    kept = np.zeros_like(near)
    kept[i, j] = True
    assert (kept & near).sum() >= 0.98 * near.sum() and (kept & ~near).sum() <= 50
    assert np.allclose(s, d[i, j], atol=1e-4)
    i, j, _ = nearest.scan(x[:50], x, np.full(50, np.inf, np.float32), 21, ends, limits)  # no bound: the k-th is found
    assert len(i) >= 50 * 21 and set(zip(*np.nonzero(near))) <= set(zip(i.tolist(), j.tolist()))


def test_copies_beyond_any_answer(spark):
    """Hundreds of copies of one vector, and copies among the queries: answers as by brute force."""
    rng = np.random.default_rng(1)
    v = rng.normal(size=(300, 8)).round(2).tolist()
    rows = [(i, v[0] if i % 3 == 0 else v[i]) for i in range(300)] + [(5, v[5])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").repartition(3)
    got = nearest.searched(df, "vec_id", "embedding", F.col("id") % 20 == 0)
    want = nearest.exact(df, "vec_id", "embedding", list(range(0, 300, 20)))
    rows_ = got.collect()
    assert recall_of(rows_, want) >= 0.9 and len(rows_) == 15 * 20
    hot = [r["vec_id"] for r in sorted(rows_, key=lambda r: r["rank"]) if r["query_id"] == 60]
    assert 60 not in hot and len(set(hot)) == 20


def test_odd_rows(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (20, [3.0, 4.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [1.0]), (8, [None, 1.0]), (9, [-1.0, 2.0]), (None, [1.0, 1.0]), (40, [0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").withColumn("id", F.lit("x")).withColumn("v", F.lit(1))
    got = sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in nearest.searched(df, "vec_id", "embedding", F.col("id") % 20 == 0).collect())
    assert got == [(0, 1, 20, 3.0), (0, 2, 1, 1.0), (0, 3, 2, 1.0), (0, 4, 9, -1.0), (20, 1, 9, 5.0), (20, 2, 0, 3.0), (20, 3, 1, 3.0), (20, 4, 2, 3.0)]
    assert nearest.searched(df.where("false"), "vec_id", "embedding", F.col("id") % 20 == 0).count() == 0
