import numpy as np
from pyspark.sql import functions as F

from kgraph.llm import language, toxicity


def test_toxicity_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    got = toxicity.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out")
    right = got.agg(F.avg((F.col("predicted") == F.col("toxic")).cast("int"))).first()[0]
    assert right >= 0.95


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1, 1), (3, 0, 0), (5, 1, None), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    model = toxicity.learned(odd, labels)
    got = toxicity.scored(odd, model).collect()
    assert len(got) == 9 and all(0 <= r["score"] <= 1 for r in got)
    empty = toxicity.learned(none, labels.where("false"))
    assert toxicity.scored(none, empty).count() == 0 and {r["score"] < 0.5 for r in toxicity.scored(odd, empty).collect()} == {True}


def plain_features(text):
    """Coordinates of words, neighbours and words two apart, in whole numbers."""
    import xxhash

    m = (1 << 64) - 1

    def spread(x):
        for step in (0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53):
            x = ((x ^ x >> 33) * step) & m
        return x ^ x >> 33

    words = [w.strip(toxicity.EDGES) for w in (text or "").encode().lower().split()]
    ids = [xxhash.xxh64_intdigest(w) for w in words]
    out = {spread(a) for a in ids}
    out |= {spread((a * 0x9E3779B97F4A7C15 + b) & m) ^ int(toxicity.PAIR) for a, b in zip(ids, ids[1:])}
    out |= {spread((a * int(toxicity.SKIP) + b) & m) for a, b in zip(ids, ids[2:])}
    return sorted({x & (toxicity.DIMS - 1) for x in out})


def test_features_are_words_pairs_and_skip_pairs():
    cache = toxicity.new_cache()
    for text in ["", "One", "one two", "You, are BAD... bad you are", "a a a a", "é ß 日本 x"]:
        assert toxicity.features(toxicity.word_ids(cache, text.encode())).tolist() == plain_features(text)
    assert len(plain_features("a b c d")) == 4 + 3 + 2


def test_toxicity_against_plain_learning(spark, smoke):
    """The same documents in the same order, learned with dictionaries and one number at a time."""
    import math
    import zlib

    docs, labels = spark.read.parquet(f"{smoke}/documents.parquet"), spark.read.parquet(f"{smoke}/labels.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    known = {r["doc_id"]: r["toxic"] for r in labels.collect() if r["toxic"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5 and r["doc_id"] in texts}
    order = [r["doc_id"] for r in spark.createDataFrame([(i, e) for i in known for e in range(toxicity.EPOCHS)], "doc_id bigint, epoch int").orderBy("epoch", F.xxhash64("doc_id", "epoch"), "doc_id").collect()]
    z, n, zb, nb = {}, {}, 0.0, 0.0

    def weight(i):
        a = z.get(i, 0.0)
        return 0.0 if abs(a) <= toxicity.L1 else -(a - math.copysign(toxicity.L1, a)) / ((toxicity.SOFT + math.sqrt(n.get(i, 0.0))) / toxicity.RATE + toxicity.L2)

    bias = lambda: toxicity.START_BIAS - zb / ((toxicity.SOFT + math.sqrt(nb)) / toxicity.RATE)
    features = {i: plain_features(t) for i, t in texts.items()}
    for i in order:
        w = {f: weight(f) for f in features[i]}
        g = 1 / (1 + math.exp(-(bias() + sum(w.values())))) - known[i]
        for f, x in w.items():
            old = n.get(f, 0.0)
            z[f] = z.get(f, 0.0) + g - (math.sqrt(old + g * g) - math.sqrt(old)) / toxicity.RATE * x
            n[f] = old + g * g
        b = bias() - toxicity.START_BIAS
        zb += g - (math.sqrt(nb + g * g) - math.sqrt(nb)) / toxicity.RATE * b
        nb += g * g
    at, w, start = toxicity.learned(docs, labels)
    want = {f: weight(f) for f in z if weight(f)}
    assert set(at.tolist()) == set(want) and len(want) > 5 and np.allclose([want[i] for i in at.tolist()], w, atol=1e-9) and abs(start - bias()) < 1e-9
    for r in toxicity.query(spark, smoke).collect():
        p = 1 / (1 + math.exp(-(bias() + sum(want.get(f, 0.0) for f in features[r["doc_id"]]))))
        assert abs(r["score"] - p) < 1e-9 and r["predicted"] == int(p >= 0.5) and r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)


def test_texts_come_in_slices(spark):
    import pyarrow as pa

    from kgraph.llm.common import slices

    batch = pa.RecordBatch.from_arrays([pa.array(["x" * k if k else None for k in (3, 0, 40, 5, 5, 5, 90, 1, 1)])], ["text"])
    got = [s.column("text").to_pylist() for s in slices(batch, most=10)]
    assert [t for s in got for t in s] == batch.column("text").to_pylist() and all(sum(len(t or "") for t in s[:-1]) < 10 for s in got) and len(got) == 4
    df = spark.createDataFrame([(None, "a b"), (5, "a b")], "doc_id bigint, text string")
    assert sorted(map(tuple, df.select("doc_id", toxicity.held_out(F.col("doc_id"))).collect()), key=str)[1] == (None, False)


def test_ftrl_finds_the_telling_coordinate():
    rng, model = np.random.default_rng(0), toxicity.Ftrl(64)
    for _ in range(2000):
        bad = rng.random() < 0.3
        at = np.unique(np.append(rng.choice(np.arange(1, 64), 8), [0] if bad else []).astype(np.int32))
        model.learn(at, float(bad))
    w = model.weights(slice(None))
    assert w[0] > 3 and abs(w[1:]).max() < w[0] / 3 and (w == 0).sum() > 10


def brute(texts, good):
    words, pairs, contexts = (np.zeros((2, n)) for n in (language.WORDS, language.PAIRS, language.WORDS))
    cache = language.Ids()
    for t, g in zip(texts, good):
        w, p = language.tokens(cache, (t or "").encode())
        for side in ([0, 1] if g else [1]):
            np.add.at(words[side], w, 1)
            np.add.at(pairs[side], p, 1)
            np.add.at(contexts[side], w[:-1], 1)
    out = []
    for t in texts:
        w, p = language.tokens(cache, (t or "").encode())
        loss = []
        for s in (0, 1):
            total = 0.0
            for k in range(len(w)):
                q = language.OF_WORD * words[s][w[k]] / words[s].sum() + (1 - language.OF_PAIR - language.OF_WORD) / language.WORDS
                if k:
                    q += language.OF_PAIR * min(1.0, pairs[s][p[k - 1]] / max(1, contexts[s][w[k - 1]]))
                total -= np.log(q)
            loss.append(total / max(1, len(w)))
        out.append(loss[0] - loss[1])
    return out


def test_language_model_against_brute_force(spark):
    texts = ["the cat sat on the mat", "the dog sat on the log", "buy now buy now", None, "", "a cat", "zzz qqq"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    labels = spark.createDataFrame([(0, 1, 0), (1, 1, 0), (1, 1, 0), (2, 0, 0), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    got = {r["doc_id"]: r["score"] for r in language.scored(docs, language.trained(docs, labels)).collect()}
    want = brute(texts, [True, True, *[False] * 5])
    assert np.allclose([got[i] for i in range(7)], want, atol=1e-4)
    assert got[5] < got[2]


def test_language_model_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    got = language.scored(odd, language.trained(odd, labels)).collect()
    assert len(got) == 9 and {r["score"] for r in got} == {0.0}
    assert language.scored(none, language.trained(none, labels)).count() == 0


def test_language_counts_beyond_the_classes(spark):
    """More words and pairs than classes: each is counted by itself, so that scores are those of exact counts."""
    from collections import Counter

    n = 1_000
    held = [" ".join(f"w{(d * 97 + k * k) % 90_000 if k % 2 else d * 90 + k}" for k in range(150)) for d in range(n)]
    good = [d % 3 == 0 for d in range(n)]
    df = spark.createDataFrame(list(enumerate(held)), "doc_id bigint, text string").repartition(5)
    labels = spark.createDataFrame([(d, int(g), 0) for d, g in enumerate(good)], "doc_id bigint, quality int, toxic int")
    models = [(Counter(), Counter(), Counter()) for _ in "tb"]
    for text, g in zip(held, good):
        w = text.split()
        for words, pairs, contexts in models[0 if g else 1 :]:
            words.update(w)
            pairs.update(zip(w, w[1:]))
            contexts.update(w[:-1])
    assert len(models[1][0]) > language.WORDS
    got = {r["doc_id"]: r for r in language.scored(df, language.trained(df, labels)).collect()}
    for d in range(0, n, 7):
        w, losses = held[d].split(), []
        for words, pairs, contexts in models:
            total, uniform = sum(words.values()), (1 - language.OF_PAIR - language.OF_WORD) / language.WORDS
            p = [language.OF_WORD * words[x] / total + uniform + (language.OF_PAIR * pairs[w[k - 1], x] / max(1, contexts[w[k - 1]]) if k else 0) for k, x in enumerate(w)]
            losses.append(-np.log(p).mean())
        assert np.allclose([got[d]["target_loss"], got[d]["background_loss"]], losses, atol=1e-9) and got[d]["n_tokens"] == len(w)
