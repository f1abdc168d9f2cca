import random

import pytest

from kgraph.llm import pieces


@pytest.fixture(scope="module")
def encoder():
    return pieces.Encoder(pieces.Vocabulary(), n=5)


def every(encoder, link):
    """Scores of all segmentations of a link, best first."""
    ids, low = encoder.v.ids, encoder.v.low
    done = {len(link): [0.0]}
    for i in reversed(range(len(link))):
        done[i] = [ids[link[i:j]][1] + s for j in range(i + 1, len(link) + 1) if link[i:j] in ids for s in done[j]]
        if link[i] not in ids:
            done[i] += [low + s for s in done[i + 1]]
    return sorted(done[0], reverse=True)


def test_links_against_enumeration(encoder):
    rng = random.Random(5)
    for link in ["▁the", "▁thand", "x", "日本", "▁▁", "☃a"] + ["▁" + "".join(rng.choice("thandeo.9é") for _ in range(rng.randint(1, 9))) for _ in range(60)]:
        want = every(encoder, link)[: encoder.n]
        got = encoder.paths(link)
        assert [s for s, _ in got] == want and len({p for _, p in got}) == len(got)
        top, loss, ids = encoder.first(link)
        assert top == want[0] and loss == (want[0] - want[1] if len(want) > 1 else float("inf"))
        assert encoder.decode(ids) == link.replace("▁", " ").removeprefix(" ")


def test_texts_against_enumeration(encoder):
    for text in ["the hand", "a b", "to\nan", "and  the", "", "ab. c"]:
        got = encoder.encode(text)
        if not text:
            assert got == [(0.0, ())]
            continue
        assert [s for s, _ in got] == every(encoder, encoder.normal(text))[: encoder.n]
        assert all(encoder.decode(p) == text for _, p in got) and len({p for _, p in got}) == len(got)


def test_round_trip(encoder):
    for text in ["Hello  world\n\tab é日本 🙂", " lead", "x" * 3000, "\x00\x7f", "ß" * 50]:
        assert encoder.decode(encoder.encode(text)[0][1]) == text


def test_query_and_odd_rows(spark, odd, none):
    got = pieces.encoded(odd, alternatives=True)
    rows = got.collect()
    assert len(rows) == 9 and all(list(r["ids"]) == list(r["n_best"][0]) for r in rows)
    assert {r["doc_id"]: r["round_trip"] for r in rows}[7] is False and sum(r["round_trip"] for r in rows) == 8
    back = {r["doc_id"]: r["text"] for r in pieces.decoded(got).collect()}
    assert back[2] == "" and back[6] == "Solo" and back[5] == "word " * 50_000
    assert pieces.encoded(none).count() == 0 and pieces.stage(spark, none, "").count() == 0


def test_query_spells_and_decodes_all_of_the_n_best(spark, smoke, encoder):
    import numpy as np
    from pyspark.sql import functions as F

    docs = spark.read.parquet(f"{smoke}/documents.parquet").where("n_chars < 400").limit(20)
    want = pieces.Encoder(pieces.Vocabulary())
    found = pieces.encoded(docs, alternatives=True).select("doc_id", "n_best", "round_trip", F.xxhash64("n_best").alias("h")).collect()
    hashes = {r["doc_id"]: r["n_best_hash"] for r in pieces.query(spark, smoke).collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert any(len(r["n_best"]) == pieces.N_BEST for r in found)
    for r in found:
        assert [tuple(p) for p in r["n_best"]] == [p for _, p in want.encode(texts[r["doc_id"]])]
        assert r["round_trip"] == all(want.decode(p) == texts[r["doc_id"]] for p in r["n_best"]) and hashes[r["doc_id"]] == r["h"]
    ids, other = (np.array(encoder.encode(t)[0][1], np.int32) for t in ("the hand", "é☃ b"))
    assert encoder.decode_all(np.concatenate([ids, other]), np.array([0, len(ids), len(ids), len(ids) + len(other)])) == [b"the hand", b"", "é☃ b".encode()]
