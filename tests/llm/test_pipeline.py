from collections import Counter

import corpus_pipeline
from kgraph.llm import mixing, pieces, quality, secrets
from kgraph.llm.common import keep
from test_jaccard import brute


def test_run_against_brute_force(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    w = quality.trained(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    good = {r["doc_id"] for r in quality.judged(docs, w).collect() if r[quality.OWN]["kept"]}
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect() if r["doc_id"] in good]
    stay = {c for _, _, c in brute([(i, t) for i, t, _ in rows])}
    masked = {i: (secrets.masked(t), s) for i, t, s in rows if i in stay}
    mix = mixing.mixed(mixing.sized(spark.createDataFrame([(i, t, s) for i, (t, s) in masked.items()], "doc_id bigint, text string, source string")))
    copies = {r["key"]: r["copies"] for r in mix.collect()}
    encoder = pieces.Encoder(pieces.Vocabulary())
    want = Counter({(i, encoder.encode(masked[i][0])[0][1]): n for i, n in copies.items() if n})
    got = Counter((r["doc_id"], tuple(r["ids"])) for r in corpus_pipeline.run(spark, sf).collect())
    assert got == want


def test_stages_take_odd_rows_and_empty_tables(spark, odd, none, tmp_path):
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for start in (odd, none):
        docs = start
        for _, stage in corpus_pipeline.STAGES:
            docs = keep(stage(spark, docs, str(tmp_path)))
        assert docs.columns == ["doc_id", "ids", "n_pieces", "score"]
