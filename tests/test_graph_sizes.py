"""Graph methods beyond the sizes of the small tables."""

from threading import Barrier
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from kgraph import queries
from kgraph.operators import flooding, randomized, sketch
from kgraph.operators.model import MachineGraph
from kgraph.operators.randomized import _seen
from kgraph.queries import QUERIES
from kgraph.sources import generators
from kgraph.sources.graphs import GRAPHS


def labels_of(edges):
    """{vertex: least vertex of its component} by repeated renaming."""
    label = {v: v for e in edges for v in e[:2]}
    moved = True
    while moved:
        moved = False
        for a, b, *_ in edges:
            least = min(label[a], label[b])
            moved |= label[a] != least or label[b] != least
            label[a] = label[b] = least
    return label


@pytest.fixture(scope="module")
def users(spark, tmp_path_factory):
    """Events of 700 users with two values of k each: 720 vertices."""
    folder = str(tmp_path_factory.mktemp("users"))
    k = F.when(F.col("id") < 700, F.col("id") % 20).otherwise((F.col("id") * 7) % 20)
    spark.range(1400).select((F.col("id") % 700).alias("user_id"), F.format_string('{"k": %d}', k).alias("props"), F.col("id").cast("double").alias("value")).write.parquet(f"{folder}/events.parquet")
    return folder


def test_dense_without_zeros_finds_the_same_edges(spark):
    g = MachineGraph.build(generators.gnm(spark, 30, 40, 5), k=2)
    inc = _seen(g.edges.select((F.col("src") % 7).alias("a"), (F.col("dst") % 7).alias("b"), "src", "dst", "w"))
    found = [sorted(map(tuple, sketch.dense(inc, g.vertices.select("v"), 3, zeros=z).collect())) for z in (True, False)]
    assert found[0] == found[1] and found[0]


def test_dense_components_of_more_vertices(spark):
    g = MachineGraph.build(generators.gnm(spark, 900, 500, 5), k=3)
    assert g.n > sketch.DENSE_NODES
    got = randomized.sketch_components(g, sketch="dense", finish_below=0).answer
    assert {r["v"]: r["label"] for r in got.collect()} == labels_of([tuple(e) for e in g.edges.collect()])


def test_dense_query_on_more_vertices(spark, users):
    edges = [tuple(e) for e in GRAPHS["user_prop"](spark, users).collect()]
    got = {r["v"]: r["label"] for r in QUERIES["cc_random_dense_user_prop"](spark, users).collect()}
    assert got == labels_of(edges) and len(got) == 720


def test_sparse_sketches_hold_few_sums_a_row(spark):
    g = MachineGraph.build(generators.gnm(spark, 300, 900, 5), k=2)
    inc = _seen(g.edges.select((F.col("src") % 40).alias("a"), (F.col("dst") % 40).alias("b"), "src", "dst", "w"))
    got = sketch.sparse_l0(inc, 3)
    sums = max(line.count("sum(") for line in got._jdf.queryExecution().optimizedPlan().toString().split("\n"))
    assert sums <= 8  # eighty a fragment before, which on 90,000 fragments took more than a small heap
    sign = F.when(F.col("v") == F.col("src"), 1).otherwise(-1)
    check = F.xxhash64("dst", "src", F.lit(10))
    rows = inc.select("label", "src", "dst", sign, check, sketch._trailing_zeros(sketch.edge_hash(3))).collect()
    checks, want = {(r[1], r[2]): r[4] for r in rows}, {}
    for label in {r[0] for r in rows}:
        for level in range(0, sketch.LEVELS, 2):
            held = [r for r in rows if r[0] == label and r[5] >= level]
            s, a, b, c = (sum(r[3] * x for r, x in zip(held, xs, strict=True)) for xs in ([1] * len(held), [r[1] for r in held], [r[2] for r in held], [r[4] for r in held]))
            if abs(s) == 1 and checks.get((a * s, b * s)) == c * s:
                want[label] = (a * s, b * s)
                break
    assert {r["label"]: (r["src"], r["dst"]) for r in got.collect()} == want and want


def test_workload_sketches_on_more_vertices(spark, users):
    got = {r["form"]: r for r in QUERIES["workload_sketches"](spark, users).collect()}
    assert set(got) == {"dense", "sparse_l0", "threshold", "odd64"}
    assert got["dense"]["sketch_bits"] == 720 * 719  # two bits a pair
    assert got["dense"]["success"] == 1.0  # every vertex has an edge
    assert got["dense"]["local_ops"] > 720 / 8 * 720 * 719 / 2  # whole vectors are counted, on the busiest of 8 machines


def test_workload_sketches_without_events(spark, users, tmp_path):
    spark.read.parquet(f"{users}/events.parquet").limit(0).write.parquet(f"{tmp_path}/events.parquet")
    got = QUERIES["workload_sketches"](spark, str(tmp_path)).collect()
    assert len(got) == 4 and all(r["success"] == 0.0 for r in got)


def test_ledger_dense_on_more_vertices(spark, users):
    got = QUERIES["ledger_dense"](spark, users).collect()
    first = next(r for r in got if r["superstep"] == 1 and r["stage"] == "part to proxy")
    homes = MachineGraph.build(GRAPHS["user_prop"](spark, users), k=8).vertices.groupBy("home").count()
    most = max(r["count"] for r in homes.collect())
    assert first["local_ops"] >= most * 720 * 719 // 2  # a whole vector for each vertex of the busiest machine
    assert first["max_link_bits"] >= 720 * 719 - 10  # a whole sketch on a link, down to a word


def test_speed_up_runs_methods_at_the_same_time(spark, smoke, monkeypatch):
    together = Barrier(2, timeout=60)

    def method(steps):
        def run(g):
            together.wait()  # breaks if one method waits for the other's end
            ledger = g.ledger("test")
            ledger.add(0, "test", ops=steps)
            return SimpleNamespace(ledger=ledger)

        return run

    monkeypatch.setattr(queries, "METHODS", {"a": method(10), "b": method(20)})
    assert [(r["method"], r["local_ops"]) for r in QUERIES["speed_up"](spark, smoke).collect()] == [("a", 10), ("b", 20)]


def test_tracked_flooding_writes_no_message(spark, monkeypatch):
    n, k, written = 40, 2, []
    pairs = [(a, b, 1) for a in range(n) for b in range(a + 1, n)]
    g = MachineGraph.build(spark.createDataFrame(pairs, "src bigint, dst bigint, w bigint"), k=k, track=True)
    kept = flooding.cut
    monkeypatch.setattr(flooding, "cut", lambda df, *by: written.append(df.count()) or kept(df, *by))
    total = flooding.flood_components(g).ledger.total()
    lists = n * (n - 1)
    assert [x for x in written if x > n * k] == [lists]  # the neighbour lists once, no superstep's messages
    assert total["supersteps"] == 2 and total["messages"] > lists // 2
