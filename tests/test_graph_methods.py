"""All methods agree with one-machine answers on graphs of known shape, for several placements."""

import pytest
from pyspark.sql import functions as F

from kgraph.functions import bounds
from kgraph.operators import apps, contraction, filtering, flooding, localforest, matching, pagerank, profile, randomized, simulate, sketch, verify
from kgraph.operators.components import contracted_components
from kgraph.operators.contract import collapse, lightest, merge_moe
from kgraph.operators.model import MachineGraph
from kgraph.queries import relational_seen
from kgraph.sources import generators

E = "src bigint, dst bigint, w bigint"


def rows(df):
    return sorted(map(tuple, df.collect()))


def kruskal(edges):
    up, out = {}, []

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for w, a, b in sorted((w, a, b) for a, b, w in edges):
        x, y = root(a), root(b)
        if x != y:
            up[max(x, y)] = min(x, y)
            out.append((a, b, w))
    return sorted(out), {v: root(v) for v in {x for a, b, _ in edges for x in (a, b)}}


def shapes(spark):
    ties = generators.gnm(spark, 20, 40).withColumn("w", F.lit(1).cast("bigint"))
    return {"gnm": generators.gnm(spark, 40, 50, 3), "ties": ties}


FORESTS = {
    "filtering": lambda g: filtering.filtered_forest(g).answer,
    "filtering4": lambda g: filtering.filtered_forest(g, fan_in=4).answer,
    "simple": lambda g: contraction.contract_simple(g).answer,
    "improved": lambda g: contraction.contract_improved(g).answer,
    "literal": lambda g: contraction.contract_improved(g, merge="single_matched", keep="any").answer,
    "full": lambda g: contraction.contract_improved(g, merge="full", filter=False).answer,
    "finish": lambda g: contraction.contract_improved(g, finish_below=1000).answer,
}


@pytest.mark.parametrize("method", FORESTS)
def test_forests(spark, method):
    for name, e in shapes(spark).items():
        want, _ = kruskal(rows(e))
        for k in (1, 3) if method == "filtering" else (3,):
            assert rows(FORESTS[method](MachineGraph.build(e, k=k))) == want, (name, k)


def test_forest_with_colours_and_by_sketches(spark):
    e = generators.gnm(spark, 40, 60, 3)
    want, _ = kruskal(rows(e))
    assert rows(contraction.contract_improved(MachineGraph.build(e, k=2), matching="cole_vishkin").answer) == want
    assert rows(randomized.sketch_forest(MachineGraph.build(e, k=2)).answer) == want
    assert rows(localforest.sequential_forest(e)) == want


COMPONENTS = {
    "flooding": lambda g: flooding.flood_components(g).answer,
    "bucketed": lambda g: flooding.flood_components(g, layout="bucketed", buckets=3).answer,
    "hybrid": lambda g: flooding.flood_components(g, local_fixpoint=True).answer,
    "propagation": lambda g: flooding.label_propagation(g).answer,
    "odd64": lambda g: randomized.sketch_components(g).answer,
    "threshold": lambda g: randomized.sketch_components(g, sketch="threshold").answer,
    "sparse_l0": lambda g: randomized.sketch_components(g, sketch="sparse_l0", repeats=4).answer,
    "contracted": lambda g: contracted_components(g.edges, g.vertices),
}


@pytest.mark.parametrize("method", COMPONENTS)
def test_components(spark, method):
    e = generators.gnm(spark, 40, 30, 3)
    _, labels = kruskal(rows(e))
    alone = spark.createDataFrame([(1000,), (1001,)], "v bigint")
    g = MachineGraph.build(e, alone, k=3, seed=7)
    assert dict(rows(COMPONENTS[method](g))) == labels | {1000: 1000, 1001: 1001}


def test_dense_sketch_and_leafwise_merging(spark):
    e = generators.gnm(spark, 20, 18, 5)
    _, labels = kruskal(rows(e))
    g = MachineGraph.build(e, k=2)
    assert dict(rows(randomized.sketch_components(g, sketch="dense").answer)) == labels
    assert dict(rows(randomized.sketch_components(g, collapse_mode="leafwise").answer)) == labels
    with pytest.raises(ValueError):
        sketch.dense(relational_seen(e), spark.range(1000).withColumnRenamed("id", "v"))


def test_one_edge_for_each_pair_of_fragments(spark):
    e = generators.gnm(spark, 30, 90, 5).select("src", "dst", "w")
    labels = kruskal(rows(e))[1]
    # three blocks of vertices as fragments, many edges between each two
    blocks = e.selectExpr("src % 3 AS a", "dst % 3 AS b", "src", "dst", "w").where("a <> b")
    one = randomized._single(blocks)
    least = {}
    for r in blocks.collect():
        pair = tuple(sorted((r["a"], r["b"])))
        least[pair] = min(least.get(pair, (r["src"], r["dst"])), (r["src"], r["dst"]))
    assert {tuple(sorted((r["a"], r["b"]))): (r["src"], r["dst"]) for r in one.collect()} == least
    assert all(r["a"] == r["src"] % 3 and r["b"] == r["dst"] % 3 for r in one.collect())
    for parallel in (True, False):
        got = randomized.sketch_components(MachineGraph.build(e, k=4), finish_below=0, certify=False, parallel=parallel)
        assert dict(rows(got.answer)) == labels


def test_edge_cases(spark):
    none = spark.createDataFrame([], E)
    alone = spark.createDataFrame([(1,), (2,)], "v bigint")
    g = MachineGraph.build(none, alone, k=5)
    assert rows(flooding.flood_components(g).answer) == [(1, 1), (2, 2)] == rows(randomized.sketch_components(g).answer)
    assert filtering.filtered_forest(g).answer.count() == 0 == contraction.contract_improved(g).answer.count()
    assert flooding.count_components(g, flooding.flood_components(g).answer).first()[0] == 2
    big = MachineGraph.build(spark.createDataFrame([(2**62, 2**62 + 1, -5)], E), k=7)
    assert rows(contraction.contract_simple(big).answer) == [(2**62, 2**62 + 1, -5)]
    with pytest.raises(ValueError):
        MachineGraph.build(none, k=0)


def test_merge_rules_on_a_chain(spark):
    """Fragments in a path whose lightest edges point one way: matched groups stay small, the literal rule may chain."""
    links = spark.range(60).select((F.col("id") + 1).alias("child"), F.col("id").alias("parent"), F.col("id").alias("w"), F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    for rule in ("own_moe", "single_matched"):
        for match in ("greedy_rank", "cole_vishkin"):
            chosen = contraction._merges(links, rule, match, 3)
            roots, depth = collapse(chosen.select("child", "parent"))
            size = roots.groupBy("root").count().agg(F.max("count")).first()[0] + 1
            if rule == "own_moe":
                assert size <= 4 and depth <= 4
            assert roots.count() >= 30  # fragments at least halve


def test_matchings_are_valid_and_maximal(spark):
    for e in (generators.gnm(spark, 80, 120, 9), generators.star(spark, 30), generators.path(spark, 40)):
        links = merge_moe(lightest(relational_seen(e))).select("child", "parent")
        for match in (matching.match_cole_vishkin, matching.match_greedy):
            assert tuple(matching.matching_checks(links, match(links)).first())[1:] == (True, True)
        colours = matching.three_colours(links)
        assert {r["colour"] for r in colours.select("colour").distinct().collect()} <= {0, 1, 2}
        a, b = colours.toDF("child", "x"), colours.toDF("parent", "y")
        assert links.join(a, "child").join(b, "parent").where("x = y").count() == 0


def test_sketches_have_no_false_alarms_and_are_linear(spark):
    e = generators.gnm(spark, 40, 100, 2)
    inc = relational_seen(e).select("label", "src", "dst", "w")
    whole = inc.withColumn("label", F.lit(0))
    for form in ("odd64", "threshold"):
        assert sketch.cut_parity(whole, form).first()["parity"] == 0
    halves = {r["label"]: r["parity"] for r in sketch.cut_parity(inc.withColumn("label", F.col("label") % 2)).collect()}
    assert halves[0] == halves[1] != 0  # the cut between the halves, seen from both
    got = {tuple(r) for r in sketch.find_any(inc).select("label", "src", "dst").collect()}
    real = {(r["label"], r["src"], r["dst"]) for r in inc.collect()}
    assert got <= real and len(got) > 20
    want = {r["label"]: (r["w"], r["src"], r["dst"]) for r in lightest(relational_seen(e)).collect()}
    assert {r["label"]: (r["w"], r["src"], r["dst"]) for r in sketch.search_moe(inc).collect()} == want


def test_prefilter_keeps_the_forest_and_obeys_its_bound(spark):
    e = generators.gnm(spark, 30, 300, 4)
    g = MachineGraph.build(e, k=3)
    want = {(a, b, w) for a, b, w in kruskal(rows(e))[0]}
    any_, both = ({tuple(r) for r in contraction.prefilter_forest(g, rule).collect()} for rule in ("any", "both"))
    assert want <= both <= any_ and len(any_) <= g.k * (g.n - 1)


def test_ledgers(spark):
    e = generators.gnm(spark, 40, 90, 6)
    totals = {}
    for k in (2, 6):
        g = MachineGraph.build(e, k=k, track=True)
        runs = {"flooding": flooding.flood_components(g), "all": flooding.label_propagation(g), "filtering": filtering.filtered_forest(g), "simple": contraction.contract_simple(g), "improved": contraction.contract_improved(g, merge="full"), "sketch": randomized.sketch_components(g)}
        totals[k] = {m: r.ledger.total() for m, r in runs.items()}
        for m, t in totals[k].items():
            assert t["rounds"] >= bounds.round_floor(g.n, k) and t["local_ops"] > 0, (m, k)
        assert runs["filtering"].ledger.total()["supersteps"] == bounds.filtering_levels(k) + 1
        assert runs["flooding"].ledger.frame(spark).columns[:2] == ["method", "superstep"]
    assert totals[6]["flooding"]["rounds"] < totals[2]["flooding"]["rounds"]
    assert totals[6]["flooding"]["messages"] <= totals[6]["all"]["messages"]


def test_local_work_is_the_busiest_machines_total():
    from kgraph.plans.ledger import Ledger

    ledger = Ledger("by hand", 8, 0, 3, 3)
    ledger.add(0, "a", ops={0: 10, 1: 1, 2: 1})
    ledger.add(1, "b", ops={0: 1, 1: 7, 2: 1}, link_bits=7)
    ledger.add(2, "c", ops=2)
    assert ledger.by_machine() == {0: 13, 1: 10, 2: 4}
    assert ledger.total()["local_ops"] == 13 and ledger.total()["rounds"] == 3 and abs(ledger.balance() - 13 / 9) < 1e-9


def test_ledger_of_flooding_counted_by_hand(spark):
    """A path of three: vertices speak once at first, then after each improvement; every message is a step at both its ends."""
    g = MachineGraph.build(generators.path(spark, 3), k=2, track=True)
    run = flooding.flood_components(g, ids="ordered", certify=False)
    home = {r["v"]: r["home"] for r in g.vertices.collect()}
    said = [(v, u) for v, u in ((0, 1), (1, 0), (1, 2), (2, 1))]  # first superstep: all speak
    said += [(0, 1), (1, 0), (1, 2)]  # 0 heard 1, and 1 heard 2
    said += [(0, 1)]  # 0 heard 2
    want = {0: 0, 1: 0}
    for a, b in said:
        want[home[a]] += 2  # it goes through the edge, and sends
        want[home[b]] += 1
    assert run.ledger.by_machine() == want and run.ledger.total()["messages"] == sum(home[a] != home[b] for a, b in said)


def test_scan_order_and_replicated_contraction(spark):
    e = generators.gnm(spark, 30, 40, 3)
    forest, labels = kruskal(rows(e))
    g = MachineGraph.build(e, k=3, track=True)
    assert rows(contraction.contract_replicated(g).answer) == forest
    runs = {order: flooding.flood_components(g, local_order=order) for order in ("desc", "asc")}
    assert all(dict(rows(r.answer)) == labels for r in runs.values())
    assert sum(r["times"] for r in flooding.flood_components(g).improvements.collect()) > 0


def test_random_ids_keep_improvements_few(spark):
    g = MachineGraph.build(generators.path(spark, 40), k=2)
    few, many = (flooding.flood_components(g, ids=i).improvements.agg(F.max("times"), F.avg("times")).first() for i in ("random", "ordered"))
    assert many[0] == 39 and few[1] < many[1] / 2
    assert few[0] <= 24 * bounds.log2n(40)


def test_bounds_hold_for_placements(spark):
    g = MachineGraph.build(generators.gnm(spark, 400, 1500, 8), k=8)
    got = {r["measure"]: (r["largest"], r["bound"]) for r in profile.mapping_check(g).collect()}
    assert got["vertices"][0] <= got["vertices"][1] and got["edges"][0] <= 4 * got["edges"][1] and got["link"][0] <= 12 * got["link"][1]
    w = g.vertices.select("v", (F.col("v") % 50).alias("weight"))
    assert profile.weight_check(w, 8).where("weight > bound").count() == 0
    assert profile.weight_buckets(w, 8).where("weight > bound").count() == 0
    assert bounds.relay_rounds(10, 3) == 10 and bounds.filtering_levels(9) == 4 and bounds.log2n(1024) == 10
    assert bounds.fit_exponent([1, 2, 4], [8, 8 / 2**0.8, 8 / 4**0.8]) == pytest.approx(0.8)


def test_pagerank_forms_agree(spark):
    arcs = spark.createDataFrame([(a, b) for a in range(12) for b in range(12) if a != b and (a * 7 + b * 3) % 5 == 0] + [(a, 0) for a in range(1, 12)], "src bigint, dst bigint")
    exact = dict(rows(pagerank.pagerank_power(arcs, iters=40)))
    assert sum(exact.values()) == pytest.approx(1)
    for combine in ("none", "machine"):
        got, ledger = pagerank.pagerank_walks(arcs, k=3, combine=combine, hub_split=combine == "machine", walks=2000, steps=40)
        mass = dict(rows(got))
        assert max(mass, key=mass.get) == max(exact, key=exact.get) and max(abs(mass[v] - exact[v]) for v in exact) < 0.05
        assert ledger.total()["rounds"] > 0


def test_simulator_equals_flooding(spark):
    from kgraph.functions.placement import random_ids

    g = MachineGraph.build(generators.gnm(spark, 30, 25, 2), k=3, track=True)
    run = simulate.simulate(g, simulate.flooding_program(random_ids(F.col("v"), g.seed)))
    a = {frozenset(r["v"] for r in grp) for grp in _groups(run.answer, "state")}
    b = {frozenset(r["v"] for r in grp) for grp in _groups(flooding.flood_components(g).answer, "label")}
    assert a == b and run.ledger.total()["messages"] == flooding.flood_components(g).ledger.total()["messages"]
    hops = dict(rows(simulate.simulate(MachineGraph.build(generators.grid(spark, 3, 3)), simulate.distance_program(0)).answer))
    assert hops[8] == 4


def _groups(df, by):
    out = {}
    for r in df.collect():
        out.setdefault(str(r[by]), []).append(r)
    return out.values()


def test_apps(spark):
    two = generators.clique(spark, 6)
    far = two.select((F.col("src") + 10).alias("src"), (F.col("dst") + 10).alias("dst"), "w")
    bridge = spark.createDataFrame([(0, 10, 2_000_000)], E)
    g = MachineGraph.build(two.unionByName(far).unionByName(bridge), k=2)
    forest = filtering.filtered_forest(g).answer
    assert tuple(verify.verify_forest(g.edges, forest, g.vertices, contracted_components).first()) == (True, True, True)
    assert verify.is_cut(g.edges, bridge, g.vertices, contracted_components).first()[0]
    assert not verify.is_cut(g.edges, two.limit(1), g.vertices, contracted_components).first()[0]
    assert verify.spans(g.edges, forest, g.vertices, contracted_components).first()[0]
    assert apps.component_sizes(apps.single_linkage(forest, g.vertices, clusters=2)).count() == 2
    low, high = apps.approx_min_cut(apps.min_cut_levels(g.edges, g.vertices, 3)).first()
    assert low <= 1 <= high
    assert {r["bipartite"] for r in apps.is_bipartite(g.edges, g.vertices).collect()} == {False}
    pairs = spark.createDataFrame([(0, 10), (1, 12), (3, 3), (1, 99)], "s bigint, t bigint")
    got = {(r["s"], r["t"]): r["w"] for r in apps.bottleneck(forest, pairs, g.vertices).collect()}
    assert got[0, 10] == got[1, 12] == 2_000_000 and got[3, 3] is None and got[1, 99] is None
    assert {(r["s"], r["t"]): r["connected"] for r in apps.same_component(contracted_components(g.edges, g.vertices), pairs).collect()}[1, 99] is False
