"""The registry: one query for each method, variant, baseline, measure, application and operator, with DuckDB statements where SQL can say it."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.functions import bounds
from kgraph.functions.placement import affine, home_of
from kgraph.operators import apps, contraction, filtering, flooding, localforest, matching, pagerank, profile, randomized, relational, simulate, verify
from kgraph.operators import sketch as sk
from kgraph.operators.components import contracted_components
from kgraph.operators.contract import lightest, merge_moe
from kgraph.operators.model import MachineGraph, normalised
from kgraph.plans import oracles as sql
from kgraph.plans.storage import cut
from kgraph.sources import generators
from kgraph.sources.graphs import GRAPHS, dropped, page_links
from kgraph.sources.tables import load_table
from kgraph.streaming.incremental import session_components, window_degree

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def graph(name: str, k: int = 8, **options) -> Callable[[SparkSession, str], MachineGraph]:
    return lambda s, d: MachineGraph.build(GRAPHS[name](s, d), k=k, **options)


def _add(name: str, f: Query, oracle: str | None = None) -> None:
    query(name, oracle)(f)


# ---- components -----------------------------------------------------------------------


def _flood(g: str, **options) -> Query:
    return lambda s, d: flooding.flood_components(graph(g)(s, d), **options).answer


for _g in ("part_supp", "user_prop", "page_anchor"):
    _add(f"cc_flood_{_g}", _flood(_g), sql.components(_g))
_add("cc_flood_doc_line", _flood("doc_line", local_fixpoint=True), sql.components("doc_line"))
_add("cc_flood_ordered_part_supp", _flood("part_supp", ids="ordered"), sql.components("part_supp"))
_add("cc_flood_certified_page_anchor", _flood("page_anchor", certify=True), sql.components("page_anchor"))
_add("cc_flood_hybrid_order_part", _flood("order_part", local_fixpoint=True), sql.components("order_part"))
_add("cc_flood_budget_conv_chain", _flood("conv_chain", stop="budget", diameter=8, certify=False), sql.components("conv_chain"))
_add("cc_flood_scan_desc_user_prop", _flood("user_prop", local_order="desc"), sql.components("user_prop"))
_add("cc_label_prop_conv_chain", lambda s, d: flooding.label_propagation(graph("conv_chain")(s, d)).answer, sql.components("conv_chain"))


def _sketch(g: str, **options) -> Query:
    return lambda s, d: randomized.sketch_components(graph(g)(s, d), **options).answer


_add("cc_random_oddhash_order_part", _sketch("order_part", sketch="threshold"), sql.components("order_part"))
_add("cc_random_leafwise_cust_order", _sketch("cust_order", collapse_mode="leafwise"), sql.components("cust_order"))
_add("cc_random_subsample_order_part", _sketch("order_part"), sql.components("order_part"))
_add("cc_random_threshold_user_prop", _sketch("user_prop", sketch="threshold", finish_below=0), sql.components("user_prop"))
_add("cc_random_threshold_doc_line", _sketch("doc_line", sketch="threshold"), sql.components("doc_line"))
_add("cc_random_sparse_l0_conv_chain", _sketch("conv_chain", sketch="sparse_l0"), sql.components("conv_chain"))
_add("cc_random_sparse_l0_cust_order", _sketch("cust_order", sketch="sparse_l0"), sql.components("cust_order"))
_add("cc_random_dense_user_prop", _sketch("user_prop", sketch="dense"), sql.components("user_prop"))
_add("cc_random_event_chain", _sketch("event_chain"), "SELECT event_id AS v, min(event_id) OVER (PARTITION BY user_id) AS label FROM events WHERE user_id IN (SELECT user_id FROM events GROUP BY 1 HAVING count(*) > 1)")
_add(
    "cc_random_finish_event_chain", _sketch("event_chain", finish_below=2_000),
    "SELECT event_id AS v, min(event_id) OVER (PARTITION BY user_id) AS label FROM events WHERE user_id IN (SELECT user_id FROM events GROUP BY 1 HAVING count(*) > 1)",
)
_add("cc_contracted_cust_order", lambda s, d: (lambda g: contracted_components(g.edges, g.vertices))(graph("cust_order")(s, d)), sql.components("cust_order"))


@query(
    "cc_from_forest_event_session",
    """WITH o AS (SELECT event_id, user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events),
    s AS (SELECT *, sum(CASE WHEN p IS NULL OR epoch_us(ts) - epoch_us(p) > 7200000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM o)
    SELECT event_id AS v, min(event_id) OVER (PARTITION BY user_id, g) AS label FROM s QUALIFY count(*) OVER (PARTITION BY user_id, g) > 1""",
)
def _(s, d):
    g = graph("event_session")(s, d)
    return filtering.components_from_forest(filtering.filtered_forest(g).answer, g.vertices)


@query("cc_one_machine_page_anchor", sql.components("page_anchor"))
def _(s, d):
    g = graph("page_anchor")(s, d)
    return localforest.sequential_components(g.edges, g.vertices)


@query("cc_count_machines_cust_order", sql.labels("cust_order") + "SELECT count(DISTINCT label) AS components FROM cc")
def _(s, d):
    g = graph("cust_order")(s, d)
    return flooding.count_components(g, flooding.flood_components(g).answer)


@query("cc_is_connected_order_part", sql.labels("order_part") + "SELECT count(DISTINCT label) = 1 AS connected FROM cc")
def _(s, d):
    g = graph("order_part")(s, d)
    return flooding.is_connected(g, randomized.sketch_components(g, finish_below=100_000).answer)


@query("cc_simulated_flooding_user_prop", sql.components("user_prop"))
def _(s, d):
    from kgraph.functions.placement import random_ids

    g = graph("user_prop")(s, d)
    got = simulate.simulate(g, simulate.flooding_program(random_ids(F.col("v"), 42))).answer
    return normalised(got.select("v", F.col("state").alias("label")))


@query(
    "simulated_hops_user_prop",
    f"""WITH RECURSIVE e AS MATERIALIZED ({sql.EDGES["user_prop"]}), b AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e), s AS (SELECT min(src) AS v FROM e),
    r(v, hops) USING KEY (v) AS (SELECT v, CAST(0 AS BIGINT) FROM s UNION SELECT b.dst, min(r.hops + 1) FROM r JOIN b ON r.v = b.src LEFT JOIN recurring.r q ON q.v = b.dst WHERE q.v IS NULL GROUP BY b.dst)
    SELECT v, hops FROM r""",
)
def _(s, d):
    g = graph("user_prop")(s, d)
    first = g.edges.agg(F.min("src")).first()[0]
    return simulate.simulate(g, simulate.distance_program(first)).answer.where("state is not null").select("v", F.col("state").alias("hops"))


# ---- spanning forests -----------------------------------------------------------------


def _forest(f: Callable[[MachineGraph], DataFrame], g: str, k: int = 8, **options) -> Query:
    return lambda s, d: f(graph(g, k, **options)(s, d))


_PS = sql.forest("part_supp", 9)
_add("msf_filtering_part_supp", _forest(lambda g: filtering.filtered_forest(g).answer, "part_supp", 4), _PS)
_add("msf_filtering_fanin4_part_supp", _forest(lambda g: filtering.filtered_forest(g, fan_in=4, route="direct").answer, "part_supp", 16), _PS)
_add("msf_sequential_part_supp", lambda s, d: localforest.sequential_forest(GRAPHS["part_supp"](s, d)), _PS)
_add("msf_simple_part_supp", _forest(lambda g: contraction.contract_simple(g).answer, "part_supp"), _PS)
_add("msf_simple_unpruned_user_prop", _forest(lambda g: contraction.contract_simple(g, prune=False).answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_improved_part_supp", _forest(lambda g: contraction.contract_improved(g).answer, "part_supp"), _PS)
_add("msf_improved_any_part_supp", _forest(lambda g: contraction.contract_improved(g, keep="any", finish_below=2_000).answer, "part_supp"), _PS)
_add("msf_improved_nofilter_user_prop", _forest(lambda g: contraction.contract_improved(g, filter=False).answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_improved_cole_vishkin_user_prop", _forest(lambda g: contraction.contract_improved(g, matching="cole_vishkin").answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_improved_literal_merge_user_prop", _forest(lambda g: contraction.contract_improved(g, merge="single_matched").answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_improved_full_merge_part_supp", _forest(lambda g: contraction.contract_improved(g, merge="full").answer, "part_supp"), _PS)
_add("msf_sketch_user_prop", _forest(lambda g: randomized.sketch_forest(g).answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_disconnected_doc_line", _forest(lambda g: contraction.contract_improved(g, merge="full").answer, "doc_line"), sql.forest("doc_line", 9))
_add("msf_disconnected_filtering_doc_line", _forest(lambda g: filtering.filtered_forest(g).answer, "doc_line"), sql.forest("doc_line", 9))
_add("msf_simple_replicated_user_prop", _forest(lambda g: contraction.contract_replicated(g).answer, "user_prop"), sql.forest("user_prop", 8))
_add("msf_hierarchy", _forest(lambda g: filtering.filtered_forest(g).answer, "hierarchy"), sql.EDGES["hierarchy"])
_add("msf_event_chain", _forest(lambda g: contraction.contract_improved(g, merge="full").answer, "event_chain"), sql.EDGES["event_chain"])
_add("msf_embed_single_linkage", _forest(lambda g: filtering.filtered_forest(g).answer, "embed_knn8"), sql.forest("embed_knn8", 8))


@query("prefilter_edges_kept")
def _(s, d):
    """Edges that the local forests leave, against k times the edges of a forest."""
    g = graph("part_supp", 4, placement="affine")(s, d)
    rules = [contraction.prefilter_forest(g, r).agg(F.count(F.lit(1)).alias("edges"), F.sum("w").alias("weight")).select(F.lit(r).alias("rule"), "edges", "weight") for r in ("any", "both")]
    most = g.k * (g.n - 1)
    return rules[0].unionByName(rules[1]).select("*", F.lit(most).alias("bound"), (F.col("edges") <= most).alias("within"))


@query("moe_exact_part_supp", f"WITH e AS ({sql.EDGES['part_supp']}) SELECT DISTINCT ON (v) v AS label, w, src, dst FROM (SELECT src AS v, * FROM e UNION ALL SELECT dst, * FROM e) ORDER BY v, w, src, dst")
def _(s, d):
    e = GRAPHS["part_supp"](s, d)
    return lightest(relational_seen(e)).select("label", "w", "src", "dst")


def relational_seen(e: DataFrame) -> DataFrame:
    both = F.explode(F.array(F.struct(F.col("src").alias("label"), F.col("dst").alias("other")), F.struct(F.col("dst").alias("label"), F.col("src").alias("other"))))
    return e.select(both.alias("x"), "w", "src", "dst").select("x.label", "x.other", "w", "src", "dst")


@query("moe_range_search_user_prop", f"WITH e AS ({sql.EDGES['user_prop']}) SELECT DISTINCT ON (v) v AS label, w, src, dst FROM (SELECT src AS v, * FROM e UNION ALL SELECT dst, * FROM e) ORDER BY v, w, src, dst")
def _(s, d):
    return sk.search_moe(cut(relational_seen(GRAPHS["user_prop"](s, d)).select("label", "src", "dst", "w")))


_AFFINE = "((src * 31 + dst * 17) % 2147483647)"


@query(
    "sketch_cut_parity_exact",
    f"""WITH e AS ({sql.EDGES["part_supp"]}), i AS (SELECT src % 7 AS label, src, dst FROM e UNION ALL SELECT dst % 7, src, dst FROM e)
    SELECT label, CAST(sum(({sql.affine(_AFFINE, 5)}) % 2) % 2 AS BIGINT) AS parity, count(*) AS incidences FROM i GROUP BY label""",
)
def _(s, d):
    """Parity over whole fragments (vertices by id modulo 7): inner edges count twice and cancel."""
    e = GRAPHS["part_supp"](s, d)
    i = e.select(F.explode(F.array("src", "dst")).alias("v"), "src", "dst").withColumn("label", F.col("v") % 7)
    bit = F.pmod(affine(F.pmod(F.col("src") * 31 + F.col("dst") * 17, F.lit(2147483647)), 5), F.lit(2))
    return i.groupBy("label").agg(F.pmod(F.sum(bit), F.lit(2)).cast("bigint").alias("parity"), F.count(F.lit(1)).alias("incidences"))


@query("sketch_success_rate")
def _(s, d):
    """Chance of a test to see an edge out, over fragments (vertices of user_prop) and tests, for both hash forms; false alarms on the whole graph (must be 0)."""
    inc = cut(relational_seen(GRAPHS["user_prop"](s, d)).select("label", "src", "dst"))
    whole = inc.withColumn("label", F.lit(0).cast("bigint"))
    out = None
    for form, tests in (("odd64", 64), ("threshold", 16)):
        hit = sk.cut_parity(inc, form, 3, trials=16).agg(F.avg(F.bit_count("parity") / tests).alias("rate"))
        wrong = sk.cut_parity(whole, form, 3, trials=16).agg(F.max(F.bit_count("parity")).alias("false_alarms"))
        one = hit.join(wrong).select(F.lit(form).alias("form"), F.round("rate", 4).alias("rate"), "false_alarms")
        out = one if out is None else out.unionByName(one)
    return out


# ---- profiles, bounds, matching, routing ----------------------------------------------

_PSE = f"WITH e AS ({sql.EDGES['part_supp']}), n AS (SELECT DISTINCT unnest([src, dst]) AS v FROM e), i AS (SELECT src AS v FROM e UNION ALL SELECT dst FROM e) "
_add("profile_vertices_per_machine", lambda s, d: profile.vertices_per_machine(graph("part_supp", placement="affine")(s, d)), _PSE + f"SELECT {sql.home('v', 8)} AS home, count(*) AS vertices FROM n GROUP BY 1")
_add("profile_edges_per_machine", lambda s, d: profile.edges_per_machine(graph("part_supp", placement="affine")(s, d)), _PSE + f"SELECT {sql.home('v', 8)} AS home, count(*) AS incidences FROM i GROUP BY 1")
_add(
    "profile_link_edges", lambda s, d: profile.link_edges(graph("part_supp", placement="affine")(s, d)),
    _PSE + f"SELECT least({sql.home('src', 8)}, {sql.home('dst', 8)}) AS a_home, greatest({sql.home('src', 8)}, {sql.home('dst', 8)}) AS b_home, count(*) AS edges FROM e GROUP BY 1, 2",
)


@query("lemma_mapping")
def _(s, d):
    out = None
    for name in ("part_supp", "cust_order", "event_chain"):
        one = profile.mapping_check(graph(name)(s, d)).select(F.lit(name).alias("graph"), "*")
        out = one if out is None else out.unionByName(one)
    return out


_CUST = "WITH w AS (SELECT o_orderkey AS v, CAST(round(o_totalprice) AS BIGINT) AS weight FROM orders) "


def _totals(s, d):
    return load_table(s, d, "orders").select(F.col("o_orderkey").alias("v"), F.round("o_totalprice").cast("bigint").alias("weight"))


_add(
    "lemma_node_distribution",
    lambda s, d: profile.weight_check(_totals(s, d), 8, placement="affine").select("home", "weight", (F.col("weight") <= F.col("bound")).alias("within")),
    _CUST + f"SELECT {sql.home('v', 8)} AS home, CAST(sum(weight) AS BIGINT) AS weight, sum(weight) <= (SELECT 12 * sum(weight) / 8 + 4 * log2(count(*)) * max(weight) FROM w) AS within FROM w GROUP BY 1",
)
_add(
    "lemma_weight_buckets",
    lambda s, d: profile.weight_buckets(_totals(s, d), 8, placement="affine").select("home", "bucket", "n", "weight"),
    _CUST + f"SELECT {sql.home('v', 8)} AS home, CAST(CASE WHEN weight < 1 THEN 0 ELSE floor(log2(weight)) + 1 END AS INTEGER) AS bucket, count(*) AS n, CAST(sum(weight) AS BIGINT) AS weight FROM w GROUP BY 1, 2",
)
_add(
    "lemma_induced",
    lambda s, d: (lambda e: profile.induced_edges(e, e.select(F.explode(F.array("src", "dst")).alias("v")).distinct().where(home_of(F.col("v"), 4, 42, "affine") == 0)))(GRAPHS["part_supp"](s, d)),
    _PSE + f", c AS (SELECT v FROM n WHERE {sql.home('v', 4)} = 0) SELECT (SELECT count(*) FROM c) AS t, (SELECT count(*) FROM e WHERE src IN (FROM c) AND dst IN (FROM c)) AS edges",
)


@query("bound_induced")
def _(s, d):
    """Edges inside each machine's vertices against the bound for random sets."""
    g, out = graph("part_supp", 8, placement="affine")(s, d), None
    for i in range(g.k):
        one = profile.induced_check(g.edges, g.vertices.where(F.col("home") == i).select("v"), g.n, g.m, g.k).select(F.lit(i).alias("home"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("bound_table1")
def _(s, d):
    """Rounds and local work that theory states for each method on part_supp, for several k."""
    g = graph("part_supp")(s, d)
    far = flooding.flood_components(g, certify=False).supersteps - 1  # how far the greatest id had to go, at most the diameter
    rows = [(m, k, *map(float, bounds.method_bounds(m, g.n, g.m, g.degree, k, far)), float(bounds.round_floor(g.n, k)), float(bounds.local_floor(g.n, g.m, g.degree, k))) for m in bounds.METHODS for k in (2, 4, 8, 16, 32)]
    return s.createDataFrame(rows, "method string, k int, rounds double, local_work double, round_floor double, local_floor double")


@query("bound_lower", _PSE + ", k AS (SELECT unnest([2, 4, 8, 16, 32]) AS k), c AS (SELECT (SELECT count(*) FROM n) AS n, (SELECT count(*) FROM e) AS m, (SELECT max(x) FROM (SELECT count(*) AS x FROM i GROUP BY v)) AS d) SELECT CAST(k AS INTEGER) AS k, n / CAST(k * k AS DOUBLE) AS any_rounds, n / CAST(k AS DOUBLE) AS incident_rounds, (m + n) / CAST(k AS DOUBLE) + d + k AS local_work FROM c, k")
def _(s, d):
    g = graph("part_supp")(s, d)
    rows = [(k, float(bounds.round_floor(g.n, k)), float(bounds.round_floor(g.n, k, "incident")), float(bounds.local_floor(g.n, g.m, g.degree, k))) for k in (2, 4, 8, 16, 32)]
    return s.createDataFrame(rows, "k int, any_rounds double, incident_rounds double, local_work double")


@query("bound_conversion")
def _(s, d):
    """Rounds that flooding's messages and broadcasts convert to, for several k."""
    g = graph("part_supp", track=True)(s, d)
    run = flooding.flood_components(g)
    total = run.ledger.total()
    said = g.n + run.improvements.agg(F.sum("times")).first()[0]  # every vertex speaks once, and after each improvement
    w = bounds.log2n(g.n)
    rows = [(k, float(bounds.conversion_rounds(total["messages"], total["supersteps"], g.n, k, w)), float(bounds.conversion_broadcast_rounds(said, total["supersteps"], g.n, k, w))) for k in (2, 4, 8, 16, 32)]
    return s.createDataFrame(rows, "k int, point_to_point double, broadcast double")


@query("match_sorted_pair", "SELECT s_suppkey AS id, CASE WHEN r % 2 = 0 THEN nxt ELSE prv END AS partner FROM (SELECT s_suppkey, row_number() OVER o - 1 AS r, lead(s_suppkey) OVER o AS nxt, lag(s_suppkey) OVER o AS prv FROM supplier WINDOW o AS (ORDER BY s_suppkey))")
def _(s, d):
    return matching.pair_sorted(load_table(s, d, "supplier").select(F.col("s_suppkey").alias("id")))


_LINKS = f"""WITH e AS ({sql.EDGES["part_supp"]}), m AS (SELECT DISTINCT ON (l) l, o, w, src, dst FROM (SELECT src AS l, dst AS o, w, src, dst FROM e UNION ALL SELECT dst, src, w, src, dst FROM e) ORDER BY l, w, src, dst)
SELECT count(*) AS nodes, true AS valid, true AS maximal FROM m"""


def _moe_links(s, d):
    return cut(merge_moe(cut(lightest(relational_seen(GRAPHS["part_supp"](s, d))))).select("child", "parent"))


_add("match_cole_vishkin", lambda s, d: (lambda l: matching.matching_checks(l, matching.match_cole_vishkin(l)))(_moe_links(s, d)), _LINKS)
_add("match_greedy", lambda s, d: (lambda l: matching.matching_checks(l, matching.match_greedy(l)))(_moe_links(s, d)), _LINKS)


_HOPS = f"WITH m AS (SELECT {sql.home('src', 8)} AS a, {sql.home('dst', 8)} AS b, src * 40009 + dst AS id FROM ({sql.EDGES['part_supp']})), r AS (SELECT a, b, CAST((a + 1 + ({sql.affine('id', 42)}) % 7) % 8 AS INTEGER) AS via FROM m WHERE a <> b)"


@query("route_relay_loads", _HOPS + " SELECT CAST(1 AS INTEGER) AS hop, a AS src_home, via AS dst_home, count(*) AS n FROM r WHERE a <> via GROUP BY ALL UNION ALL SELECT 2, via, b, count(*) FROM r WHERE via <> b GROUP BY ALL")
def _(s, d):
    """What every link carries when one message an edge goes by way of a third machine."""
    g = graph("part_supp", 8, placement="affine")(s, d)
    return relational.relayed(g.edges.select(g.home("src").alias("src_home"), g.home("dst").alias("dst_home"), (F.col("src") * 40_009 + F.col("dst")).alias("id")), g.k)


# ---- ledgers ---------------------------------------------------------------------------

METHODS: dict[str, Callable[[MachineGraph], object]] = {
    "flood": lambda g: flooding.flood_components(g),
    "label_propagation": lambda g: flooding.label_propagation(g),
    "filtering": lambda g: filtering.filtered_forest(g),
    "simple": lambda g: contraction.contract_simple(g),
    "improved": lambda g: contraction.contract_improved(g, matching="cole_vishkin"),
    "random": lambda g: randomized.sketch_components(g),
}
for _m, _f in METHODS.items():
    _add(f"ledger_{_m}", lambda s, d, f=_f: f(graph("part_supp", 8, track=True, placement="affine")(s, d)).ledger.frame(s))
    _add(f"ledger_machines_{_m}", lambda s, d, f=_f: f(graph("user_prop", 8, track=True, placement="affine")(s, d)).ledger.machines(s))


def _table1(method: str) -> Query:
    """Rounds, the busiest machine's work and seconds of one method for k up to 32, beside what theory states."""

    def run(s, d):
        rows, name = [], {"flood": "flooding", "random": "sketch"}.get(method, method)
        for k in (2, 8, 32) if method != "random" else (2, 32):
            g = graph("user_prop", k, track=True)(s, d)
            at = time.time()
            got = METHODS[method](g)
            total = got.ledger.total()
            rounds, work = bounds.method_bounds(name, g.n, g.m, g.degree, k, max(1, total["supersteps"] - 1) if method == "flood" else 1)
            rows.append((method, k, int(total["rounds"]), int(total["local_ops"]), float(total["rounds"] / rounds), float(total["local_ops"] / work), float(got.ledger.balance()), time.time() - at))
        x = [bounds.fit_exponent([r[1] for r in rows], [max(1, r[c]) for r in rows]) for c in (2, 3)]
        return s.createDataFrame([(*r, *x) for r in rows], "method string, k int, rounds bigint, local_ops bigint, rounds_to_bound double, work_to_bound double, balance double, sec double, rounds_exponent double, work_exponent double")

    return run


for _m in ("flood", "filtering", "simple", "improved", "random"):
    _add(f"table1_{_m}", _table1(_m))


@query("workload_sketches")
def _(s, d):
    """The three sketches and the word form on one graph: bits of a fragment's sketch, rounds and the busiest machine's work of one phase, and how often one sketch of a vertex finds an edge out."""
    g = graph("user_prop", 8, track=True, placement="affine")(s, d)
    real, active = g.edges.select("src", "dst"), cut(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "src", "dst", "w"))
    rows = []
    for form in ("dense", "sparse_l0", "threshold", "odd64"):
        one = cut(randomized._edges_out(active, form, g, 7, 1))
        hit = one.join(real, ["src", "dst"], "left_semi").where((F.col("label") == F.col("src")) | (F.col("label") == F.col("dst"))).select("label").distinct().count()
        ledger = g.ledger(form)
        randomized._charge(ledger, g, active, one.select(F.col("src").alias("child"), F.col("dst").alias("parent")), 1, 1, form, 1)
        total = ledger.total()
        rows.append((form, int(sk.sketch_bits(form, g.n, max(8, bounds.log2n(g.n)))), hit / max(1, g.n), int(total["rounds"]), int(total["local_ops"])))
    return s.createDataFrame(rows, "form string, sketch_bits bigint, success double, rounds bigint, local_ops bigint")


@query("rank_depths")
def _(s, d):
    """Depth of the trees that random ranks make, phase by phase, against the logarithm of the number of vertices."""
    g = graph("part_supp", 8)(s, d)
    phases = randomized.sketch_components(g, finish_below=0).phases
    return s.createDataFrame([(p["phase"], int(p["links"]), int(p["depth"]), 4 * bounds.log2n(g.n), p["depth"] <= 4 * bounds.log2n(g.n)) for p in phases], "phase int, links bigint, depth int, bound int, within boolean")


@query("deliver_forest", f"WITH f AS ({sql.forest('user_prop', 8)}), k AS (SELECT src, dst, {sql.home('src', 8)} AS a, {sql.home('dst', 8)} AS b FROM f), h AS (SELECT 'any' AS deliver, a AS home FROM k UNION ALL SELECT 'incident', unnest(list_distinct([a, b])) FROM k UNION ALL SELECT 'root', 0 FROM k UNION ALL SELECT 'all', unnest([0, 1, 2, 3, 4, 5, 6, 7]) FROM k) SELECT deliver, CAST(home AS INTEGER) AS home, count(*) AS edges FROM h GROUP BY ALL")
def _(s, d):
    g = graph("user_prop", 8, placement="affine")(s, d)
    f = cut(contraction.contract_improved(g, merge="full").answer)
    out = [contraction.delivered(g, f, how).groupBy("home").agg(F.count(F.lit(1)).alias("edges")).select(F.lit(how).alias("deliver"), "home", "edges") for how in ("any", "incident", "root", "all")]
    return out[0].unionByName(out[1]).unionByName(out[2]).unionByName(out[3])
_add("ledger_dense", lambda s, d: randomized.sketch_components(graph("user_prop", 8, track=True)(s, d), sketch="dense").ledger.frame(s))


@query("ledger_rollup")
def _(s, d):
    rows = None
    for m in ("flood", "filtering"):
        for k in (4, 8):
            one = METHODS[m](graph("part_supp", k, track=True)(s, d)).ledger.frame(s).withColumn("k", F.lit(k))
            rows = one if rows is None else rows.unionByName(one)
    return rows.rollup("method", "k", "superstep").agg(F.sum("rounds").alias("rounds"), F.sum("local_ops").alias("local_ops"), F.sum("messages").alias("messages"))


@query("flood_improvements")
def _(s, d):
    """Improvements per vertex for random and ordered ids: a logarithm against the length of the chain."""
    out, held = None, graph("event_chain", 4)(s, d)
    for ids in ("random", "ordered"):
        got = flooding.flood_components(held, ids=ids, certify=False).improvements
        one = got.agg(F.max("times").alias("most"), F.avg("times").alias("mean")).select(F.lit(ids).alias("ids"), "most", "mean")
        out = one if out is None else out.unionByName(one)
    return out


def _totals_of(s: SparkSession, runs: list[tuple[str, object]]) -> DataFrame:
    """One row a run: what its ledger counts, its busiest machine against the mean one, and its phases."""
    rows = []
    for name, got in runs:
        total, phases = got.ledger.total(), getattr(got, "phases", [])
        rows.append((name, *[int(total[c]) for c in ("supersteps", "rounds", "local_ops", "messages", "broadcasts")], len(phases), max((p["depth"] for p in phases), default=0), round(got.ledger.balance(), 3)))
    return s.createDataFrame(rows, "run string, supersteps bigint, rounds bigint, local_ops bigint, messages bigint, broadcasts bigint, phases int, depth int, largest_to_mean double")


def _compare(g: str, runs: dict[str, Callable[[MachineGraph], object]]) -> Query:
    def run(s, d):
        held = graph(g, 8, track=True, placement="affine")(s, d)
        return _totals_of(s, [(name, f(held)) for name, f in runs.items()])

    return run


_add("workload_flood_diameter", lambda s, d: _totals_of(s, [(x, flooding.flood_components(graph(x, 8, track=True, placement="affine")(s, d))) for x in ("part_supp", "conv_chain", "event_session", "event_chain")]))
_add("workload_prefilter", _compare("part_supp", {"filter": METHODS["improved"], "no filter": lambda g: contraction.contract_improved(g, filter=False, matching="cole_vishkin")}))
_add("workload_merge_rules", _compare("event_chain", {m: lambda g, m=m: contraction.contract_improved(g, merge=m, matching="cole_vishkin") for m in ("own_moe", "single_matched", "full")}))
_add("workload_broadcast_unicast", _compare("part_supp", {"broadcast": lambda g: contraction.contract_simple(g), "unicast": METHODS["improved"]}))


@query("workload_seeds")
def _(s, d):
    """How many of 20 draws of ids are unsettled after so many supersteps, and after the budget that theory states for one graph: 20 copies of it at once, each drawn and judged by itself."""
    copies, apart, k = 20, 10**9, 4
    one = cut(GRAPHS["conv_chain"](s, d))
    n = one.select(F.explode(F.array("src", "dst")).alias("v")).distinct().count()
    shift = F.explode(F.transform(F.sequence(F.lit(0), F.lit(copies - 1)), lambda i: i.cast("bigint") * apart))
    edges = one.withColumn("by", shift).select((F.col("src") + F.col("by")).alias("src"), (F.col("dst") + F.col("by")).alias("dst"), "w")
    settled = flooding.flood_components(MachineGraph.build(edges, k=k), certify=False).improvements.groupBy(F.floor(F.col("v") / apart).alias("copy")).agg(F.max("last").alias("last"))
    last = [r["last"] for r in settled.collect()]  # one number a draw
    budget = math.ceil(n * math.log2(n) / k + max(last))
    rows = [(x, copies, sum(y > x for y in last), sum(y > x for y in last) / copies) for x in (*range(1, max(last) + 1), budget)]
    return s.createDataFrame(rows, "supersteps int, draws int, failures int, rate double")


@query("speed_up")
def _(s, d):
    """The best work of one machine over k times the busiest one's, for each method on part_supp: 1: nothing is lost.

    The methods run at the same time, since each of them leaves cores idle between its rounds and in steps of one task. What a ledger counts
    does not depend on that.
    """
    g = graph("part_supp", 8, track=True, placement="affine")(s, d)
    alone = g.m * bounds.log2n(g.m)
    g.n, g.degree  # noqa: B018  counted once, before the methods ask for them
    with ThreadPoolExecutor(len(METHODS)) as pool:
        runs = {m: pool.submit(inheritable_thread_target(lambda f=f: f(g).ledger.total()["local_ops"])) for m, f in METHODS.items()}
        rows = [(m, run.result()) for m, run in runs.items()]
    return s.createDataFrame([(m, int(x), alone / (g.k * max(1, x))) for m, x in rows], "method string, local_ops bigint, speed_up double")


# ---- PageRank ---------------------------------------------------------------------------

_add("pagerank_power", lambda s, d: pagerank.pagerank_power(page_links(s, d), iters=10).select("v", F.round("mass", 8).alias("mass")), sql.pagerank(10))
_add("pagerank_unit_messages", lambda s, d: pagerank.pagerank_walks(page_links(s, d), track=False, steps=10)[0])
_add("pagerank_combined", lambda s, d: pagerank.pagerank_walks(page_links(s, d), combine="machine", hub_split=True, track=False, steps=10)[0])


@query("pagerank_scaling_rounds")
def _(s, d):
    """Rounds of both forms against k, with the fitted exponent of each."""
    e = GRAPHS["order_part"](s, d).select("src", "dst")
    arcs = cut(e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    rows = []
    for combine in ("none", "machine"):
        got = [(k, pagerank.pagerank_walks(arcs, k=k, combine=combine, hub_split=combine == "machine", walks=4, steps=3)[1].total()["rounds"]) for k in (2, 4, 8)]
        x = bounds.fit_exponent([k for k, _ in got], [max(1, r) for _, r in got])
        rows += [(combine, k, r, round(x, 3)) for k, r in got]
    return s.createDataFrame(rows, "combine string, k int, rounds bigint, exponent double")


@query("workload_pagerank_time")
def _(s, d):
    """Seconds, rounds and the busiest machine's work of both forms against k, tasks limited to k, with the exponents fitted to what was measured. Walks are cut after ten steps, when a fifth of the tokens is left."""
    e = GRAPHS["page_anchor"](s, d).select("src", "dst")
    arcs, rows = cut(e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))), []
    before = s.conf.get("spark.sql.shuffle.partitions")
    try:
        for combine in ("none", "machine"):
            got = []
            for k in (2, 8, 32):
                s.conf.set("spark.sql.shuffle.partitions", str(k))
                at = time.time()
                total = pagerank.pagerank_walks(arcs, k=k, combine=combine, hub_split=combine == "machine", walks=20, steps=10)[1].total()
                got.append((combine, k, time.time() - at, int(total["rounds"]), int(total["local_ops"])))
            fits = [bounds.fit_exponent([r[1] for r in got], [max(1e-9, r[c]) for r in got]) for c in (2, 3, 4)]
            rows += [(*r, *fits) for r in got]
    finally:
        s.conf.set("spark.sql.shuffle.partitions", before)
    return s.createDataFrame(rows, "combine string, k int, sec double, rounds bigint, local_ops bigint, sec_exponent double, rounds_exponent double, work_exponent double")


# ---- applications -------------------------------------------------------------------------


_FIRST = """SELECT first_value(event_id) OVER o AS s, event_id AS t, epoch_us(ts) - epoch_us(lag(ts) OVER o) AS gap, user_id, ts FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id)"""


def _first_and_each(s, d):
    """(s, t): each user's first event and every event of theirs."""
    e = load_table(s, d, "events").select("user_id", "ts", "event_id")
    first = e.groupBy("user_id").agg(F.min(F.struct("ts", "event_id")).alias("first")).select("user_id", F.col("first.event_id").alias("s"))
    return e.join(first, "user_id").select("s", F.col("event_id").alias("t"))


@query("app_st_connectivity", f"SELECT s, t, coalesce(max(gap) OVER (PARTITION BY user_id ORDER BY ts, t), 0) <= 7200000000 AS connected FROM ({_FIRST})")
def _(s, d):
    g = graph("event_session")(s, d)
    return apps.same_component(contracted_components(g.edges, g.vertices), _first_and_each(s, d))


@query("app_bottleneck", f"SELECT s, t, CASE WHEN s <> t THEN max(gap) OVER (PARTITION BY user_id ORDER BY ts, t) END AS w FROM ({_FIRST})")
def _(s, d):
    """The longest wait between a user's first event and each other one; chains are their own forest."""
    g = graph("event_chain")(s, d)
    return apps.bottleneck(g.edges, cut(_first_and_each(s, d)), g.vertices)


@query("app_spans", "SELECT unnest(['forest', 'light']) AS subgraph, unnest([true, false]) AS spans")
def _(s, d):
    """A spanning forest connects what its graph connects; the edges below its mean weight don't."""
    g = graph("user_prop")(s, d)
    f = cut(filtering.filtered_forest(g).answer)
    mean = f.agg(F.avg("w")).first()[0]
    both = [verify.spans(g.edges, x, g.vertices, contracted_components).select(F.lit(n).alias("subgraph"), "spans") for n, x in (("forest", f), ("light", f.where(F.col("w") < mean)))]
    return both[0].unionByName(both[1])


_COVER = f"SELECT src * 2 AS src, dst * 2 + 1 AS dst FROM ({sql.EDGES['order_part']}) UNION ALL SELECT dst * 2, src * 2 + 1 FROM ({sql.EDGES['order_part']})"


@query("app_bipartite", sql.labels("order_part", _COVER) + "SELECT least(a.label, b.label) // 2 AS label, bool_and(a.label <> b.label) AS bipartite FROM cc a JOIN cc b ON a.v % 2 = 0 AND b.v = a.v + 1 GROUP BY 1")
def _(s, d):
    g = graph("order_part")(s, d)
    return apps.is_bipartite(g.edges, g.vertices)


@query("app_not_bipartite_cycles", "SELECT CAST(v AS BIGINT) AS label, v = 1000 AS bipartite FROM (SELECT unnest([0, 1000]) AS v)")
def _(s, d):
    shift = lambda e, by: e.select((F.col("src") + by).alias("src"), (F.col("dst") + by).alias("dst"), "w")
    g = MachineGraph.build(generators.cycle(s, 7).unionByName(shift(generators.cycle(s, 8), 1000)))
    return apps.is_bipartite(g.edges, g.vertices)


def _levels() -> str:
    parts = []
    for level in range(3):
        kept = f"SELECT src, dst, w FROM ({sql.EDGES['user_prop']}) WHERE {sql.affine('src * 31 + dst * 17', 42)} % {1 << level} = 0"
        inner = sql.labels("user_prop", kept) + "SELECT count(DISTINCT label) + (SELECT count(*) FROM (" + sql.vertices("user_prop") + ") WHERE v NOT IN (SELECT v FROM n)) AS components, (SELECT count(*) FROM e) AS edges FROM cc"
        parts.append(f"SELECT {level} AS level, edges, components FROM ({inner})")
    return " UNION ALL ".join(parts)


@query("app_min_cut_levels", _levels())
def _(s, d):
    g = graph("user_prop")(s, d)
    return apps.min_cut_levels(g.edges, g.vertices, 2)


@query("app_min_cut_bridge")
def _(s, d):
    """Two cliques and a bridge: the minimum cut is 1."""
    e = generators.clique(s, 12)
    far = e.select((F.col("src") + 100).alias("src"), (F.col("dst") + 100).alias("dst"), "w")
    g = MachineGraph.build(e.unionByName(far).unionByName(s.createDataFrame([(0, 100, 5)], "src bigint, dst bigint, w bigint")))
    return apps.approx_min_cut(cut(apps.min_cut_levels(g.edges, g.vertices, 4)))


@query("app_verify_forest", sql.forest_ctes(sql.EDGES["doc_line"], 9) + """ SELECT (SELECT count(*) FROM forest f ANTI JOIN e ON f.src = e.src AND f.dst = e.dst) = 0 AS subset,
(SELECT count(*) FROM forest) = (SELECT count(*) - count(DISTINCT l) FROM lab9) AS acyclic, (SELECT count(*) FROM e JOIN lab9 a ON e.src = a.v JOIN lab9 b ON e.dst = b.v WHERE a.l <> b.l) = 0 AS spanning""")
def _(s, d):
    g = graph("doc_line")(s, d)
    return verify.verify_forest(g.edges, cut(filtering.filtered_forest(g).answer), g.vertices, contracted_components)


@query("app_verify_cycle", sql.labels("user_prop") + "SELECT (SELECT count(*) FROM e) = (SELECT count(*) - count(DISTINCT label) FROM cc) AS acyclic")
def _(s, d):
    g = graph("user_prop")(s, d)
    return verify.is_acyclic(g.edges, g.vertices, contracted_components)


_LAST = f"(SELECT max(src) FROM ({sql.EDGES['part_supp']}))"
_WITHOUT = f"SELECT * FROM ({sql.EDGES['part_supp']}) WHERE src <> {_LAST} AND dst <> {_LAST}"


@query("app_verify_cut", sql.labels("part_supp", _WITHOUT) + f"SELECT (SELECT count(DISTINCT label) FROM cc) + (SELECT count(*) FROM ({sql.vertices('part_supp')}) WHERE v NOT IN (SELECT v FROM n)) > (SELECT count(DISTINCT label) FROM ({sql.components('part_supp')})) AS cut")
def _(s, d):
    """Whether the edges of one vertex, the source of greatest id, are a cut."""
    g = graph("part_supp")(s, d)
    one = g.edges.agg(F.max("src")).first()[0]
    return verify.is_cut(g.edges, g.edges.where((F.col("src") == one) | (F.col("dst") == one)), g.vertices, contracted_components)


@query("app_single_linkage", sql.forest_ctes(sql.EDGES["embed_knn8"], 8).replace("WITH ", "WITH RECURSIVE ", 1) + """, f AS MATERIALIZED (SELECT src, dst FROM forest WHERE w <= 1600000), b AS MATERIALIZED (SELECT src, dst FROM f UNION ALL SELECT dst, src FROM f),
cc(v, label) USING KEY (v) AS (SELECT v, v FROM lab0 UNION SELECT b.dst, min(c.label) FROM cc c JOIN b ON c.v = b.src JOIN recurring.cc r ON r.v = b.dst WHERE c.label < r.label GROUP BY b.dst) SELECT v, label FROM cc""")
def _(s, d):
    g = graph("embed_knn8")(s, d)
    return apps.single_linkage(cut(filtering.filtered_forest(g).answer), g.vertices, cut_at=1_600_000)


@query("app_duplicate_groups", "SELECT min(doc_id) AS label, count(*) AS size FROM documents GROUP BY text HAVING count(*) > 1")
def _(s, d):
    g = graph("doc_copy")(s, d)
    return apps.duplicate_groups(g.edges, g.vertices)


@query("app_component_sizes", sql.labels("doc_line") + "SELECT label, count(*) AS size FROM cc GROUP BY label")
def _(s, d):
    g = graph("doc_line")(s, d)
    return apps.component_sizes(contracted_components(g.edges, g.vertices))


@query("app_largest_component", sql.labels("doc_line") + "SELECT label, count(*) AS size FROM cc GROUP BY label ORDER BY size DESC, label LIMIT 1")
def _(s, d):
    g = graph("doc_line")(s, d)
    return apps.largest_component(contracted_components(g.edges, g.vertices))


# ---- operators ------------------------------------------------------------------------------

_UP = f"WITH e AS ({sql.EDGES['user_prop']}), i AS (SELECT src AS v, dst AS nbr, w FROM e UNION ALL SELECT dst, src, w FROM e), g AS (SELECT v, count(*) AS degree FROM i GROUP BY v), h AS (SELECT v, degree, {sql.home('v', 8)} AS home, CAST(floor(log2(degree)) AS INTEGER) AS class FROM g) "
for _g in ("part_supp", "doc_line", "page_anchor", "embed_knn8", "user_prop", "conv_chain", "hierarchy", "part_attr", "event_session", "doc_copy", "doc_bench", "page_host", "embed_cos35"):
    _add(f"edges_{_g}", lambda s, d, g=_g: GRAPHS[g](s, d), sql.EDGES[_g])
@query("edges_dropped", "WITH p AS (SELECT least(l_orderkey, l_partkey) AS a, greatest(l_orderkey, l_partkey) AS b FROM lineitem) SELECT (SELECT count(*) FROM p WHERE a = b) AS loops, (SELECT count(*) FROM p WHERE a <> b) - (SELECT count(*) FROM (SELECT DISTINCT a, b FROM p WHERE a <> b)) AS parallel")
def _(s, d):
    """Loops and repeats that canonical() would drop if orders and parts shared one range of ids."""
    return dropped(load_table(s, d, "lineitem"), "l_orderkey", "l_partkey")


_add("topk_degree", lambda s, d: relational.topk_degree(GRAPHS["user_prop"](s, d)), _UP + "SELECT v, degree FROM g ORDER BY degree DESC, v LIMIT 10")
_add("lightest_per_vertex", lambda s, d: relational.lightest_per_vertex(GRAPHS["user_prop"](s, d)), _UP + "SELECT v, nbr, w, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY w, nbr) AS r FROM i) WHERE r <= 3")
_add("degree_rollup", lambda s, d: (lambda g: relational.degree_rollup(g.edges, g.vertices).fillna(-1))(graph("user_prop", placement="affine")(s, d)), _UP + "SELECT coalesce(home, -1) AS home, coalesce(class, -1) AS class, count(*) AS n, CAST(sum(degree) AS BIGINT) AS degree FROM h GROUP BY ROLLUP (h.home, h.class)")
_add("degree_cube", lambda s, d: (lambda g: relational.degree_cube(g.edges, g.vertices).fillna(-1))(graph("user_prop", placement="affine")(s, d)), _UP + "SELECT coalesce(home, -1) AS home, coalesce(class, -1) AS class, count(*) AS n, CAST(sum(degree) AS BIGINT) AS degree FROM h GROUP BY CUBE (h.home, h.class)")
_add("filter_degree", lambda s, d: relational.filter_degree(GRAPHS["part_supp"](s, d), 520), _PSE + ", g AS (SELECT v, count(*) AS degree FROM i GROUP BY v) SELECT src, dst, w FROM e WHERE src IN (SELECT v FROM g WHERE degree <= 520) AND dst IN (SELECT v FROM g WHERE degree <= 520)")
_add("filter_weights", lambda s, d: relational.filter_weights(GRAPHS["user_prop"](s, d), 100, 5000), _UP + "SELECT src, dst, w FROM e WHERE w BETWEEN 100 AND 5000")
_add("semi_frontier", lambda s, d: (lambda e: relational.frontier(e.select(F.col("src").alias("v")).distinct(), e.where("w < 50").select(F.col("src").alias("v"))))(GRAPHS["user_prop"](s, d)), _UP + "SELECT DISTINCT src AS v FROM e WHERE w < 50")
_add(
    "anti_isolated", lambda s, d: relational.isolated(load_table(s, d, "orders").select((F.col("o_orderkey") + 10_000_000).alias("v")), GRAPHS["order_part"](s, d)),
    "SELECT o_orderkey + 10000000 AS v FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
)
_add(
    "setops_forests", lambda s, d: (lambda e: relational.forest_difference(e, e.where("w > 100")))(GRAPHS["user_prop"](s, d)), _UP + "SELECT src, dst, w, 'a' AS side FROM e WHERE w <= 100"
)


@query(
    "asof_prev_event",
    "SELECT c.event_id, coalesce((SELECT max_by(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.user_id = c.user_id AND v.event_type = 'view' AND v.ts <= c.ts), -1) AS previous_view FROM events c WHERE c.event_type = 'click'",
)
def _(s, d):
    e = load_table(s, d, "events")
    clicks = e.where("event_type = 'click'").select("user_id", "ts", "event_id")
    views = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view"))
    return relational.asof_previous(clicks, views, "user_id", "ts", "view").select("event_id", F.coalesce("previous_view", F.lit(-1)).alias("previous_view"))


@query(
    "interval_join_events",
    "SELECT a.event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND epoch_us(b.ts) > epoch_us(a.ts) AND epoch_us(b.ts) - epoch_us(a.ts) <= 7200000000",
)
def _(s, d):
    e = load_table(s, d, "events").select("user_id", "ts", "event_id")
    return relational.interval_join(e, e, "user_id", "ts", 7200).select("event_id", "r_event_id")


@query("range_join_weight", _UP + "SELECT src, dst, w, CAST(id AS BIGINT) AS id FROM e JOIN (SELECT id, id * 300 AS low, id * 300 + 450 AS high FROM range(10) t(id)) r ON w BETWEEN low AND high")
def _(s, d):
    w = s.range(10).select("id", (F.col("id") * 300).alias("low"), (F.col("id") * 300 + 450).alias("high"))
    return relational.range_join(GRAPHS["user_prop"](s, d), w, 200).select("src", "dst", "w", "id")


@query(
    "session_components",
    """WITH o AS (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events), s AS (SELECT *, sum(CASE WHEN p IS NULL OR epoch_us(ts) - epoch_us(p) >= 7200000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM o)
    SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS end, count(*) AS events FROM s GROUP BY user_id, g""",
)
def _(s, d):
    return session_components(load_table(s, d, "events"))


_WE = "(SELECT ts, user_id AS v FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL)"


def _edges_with_time(s, d):
    return load_table(s, d, "events").where("get_json_object(props, '$.k') is not null").select("ts", F.col("user_id").alias("src"))


_add("tumbling_degree", lambda s, d: window_degree(_edges_with_time(s, d), "1 day"), f"SELECT date_trunc('day', ts) AS start, v, count(*) AS degree FROM {_WE} GROUP BY 1, 2")
_add(
    "sliding_degree", lambda s, d: window_degree(_edges_with_time(s, d), "2 days", "1 day"),
    f"SELECT start, v, count(*) AS degree FROM (SELECT v, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM {_WE}) WHERE (epoch_us(start) // 86400000000) IS NOT NULL GROUP BY 1, 2",
)


@query("scaling_fit", "SELECT CAST(0.8 AS DOUBLE) AS exponent")
def _(s, d):
    """The least-squares fit on times that follow k ** -0.8 exactly."""
    rows = s.range(1, 6).select(F.pow(F.lit(2.0), "id").alias("k")).withColumn("t", 10 / F.pow("k", F.lit(0.8)))
    return rows.agg(F.round(-F.regr_slope(F.ln("t"), F.ln("k")), 6).alias("exponent"))
