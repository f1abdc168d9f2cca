"""Components and spanning forests with sketches: fragments find an edge out, link by random rank, and collapse."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions import bounds
from kgraph.operators import sketch as sk
from kgraph.operators.contract import FEW, collapse, contracted, merge_moe, named, small
from kgraph.operators.localforest import local_components
from kgraph.operators.model import MachineGraph, RunResult
from kgraph.operators.verify import labels_hold
from kgraph.plans.storage import cut, drop

EDGES = "src bigint, dst bigint, w bigint"


def _seen(active: DataFrame) -> DataFrame:
    """Incidences (label, v, src, dst, w) of the edges between fragments (a, b, src, dst, w)."""
    ends = F.explode(F.array(F.struct(F.col("a").alias("label"), F.col("src").alias("v")), F.struct(F.col("b").alias("label"), F.col("dst").alias("v"))))
    rest = [c for c in active.columns if c not in ("a", "b")]
    return active.select(ends.alias("e"), *rest).select("e.label", "e.v", *rest)


def _single(active: DataFrame) -> DataFrame:
    """One edge (a, b, src, dst, w) for each pair of fragments. It stands for the others at both ends, so parities still cancel."""
    pair = [F.least("a", "b"), F.greatest("a", "b")]
    rest = ["src", "dst", "a", "b", *(c for c in active.columns if c == "w")]
    return active.groupBy(*pair).agg(F.min(F.struct(*rest)).alias("e")).select(*(f"e.{c}" for c in active.columns))


def rank_links(found: DataFrame, seed: int, phase: int) -> DataFrame:
    """Links (child, parent) along the edges (label, other) that lead to a higher random rank."""
    rank = lambda c: F.struct(F.xxhash64(c, F.lit(seed), F.lit(phase)).alias("r"), F.col(c).alias("v"))
    return found.where(rank("other") > rank("label")).select(F.col("label").alias("child"), F.col("other").alias("parent"))


def merge_leaves(links: DataFrame, mode: str = "doubling") -> tuple[DataFrame, int]:
    """(child, root) and the rounds it took: by doubling, or leaf by leaf, a leaf taking its parent's name."""
    if mode == "doubling":
        return collapse(links)
    # leaves take their parent's name level by level; whoever took the leaf's name before takes that one, too
    left, roots, rounds = cut(links.select("child", "parent")), None, 0
    while left.limit(1).count():
        inner = left.select(F.col("parent").alias("child")).distinct()
        leaves = cut(left.join(inner, "child", "left_anti"))
        fresh = leaves.select("child", F.col("parent").alias("root"))
        if roots is not None:
            up = leaves.select(F.col("child").alias("__c"), F.col("parent").alias("__p"))
            fresh = roots.join(up, F.col("root") == F.col("__c"), "left").select("child", F.coalesce("__p", "root").alias("root")).unionByName(fresh)
        roots = cut(fresh)
        left = cut(left.join(leaves.select("child"), "child", "left_anti"))
        rounds += 1
    return (links.select("child", F.col("parent").alias("root")) if roots is None else roots), rounds


def _edges_out(active: DataFrame, form: str, g: MachineGraph, seed: int, repeats: int) -> DataFrame:
    """(label, src, dst): an edge out of (most) fragments."""
    inc = _seen(active)
    if form == "odd64":
        return sk.find_any(inc, seed, repeats)
    if form == "dense":
        return sk.dense(inc, g.vertices.select("v"), seed, zeros=g.n <= sk.DENSE_NODES)
    inc = cut(inc)
    if form == "threshold":
        return sk.oddhash_any(inc.withColumn("home", g.home("v")), g.k, seed, min(63, max(8, bounds.log2n(g.n))), seed)
    got = None
    for r in range(repeats):
        one = sk.sparse_l0(inc, seed + 101 * r).withColumn("r", F.lit(r))
        got = one if got is None else got.unionByName(one)
    return got.groupBy("label").agg(F.min(F.struct("r", "src", "dst")).alias("e")).select("label", "e.src", "e.dst")


def sketch_components(g: MachineGraph, sketch: str = "odd64", repeats: int = 1, collapse_mode: str = "doubling", finish_below: int | None = None, certify: bool = True, max_phases: int = 200, parallel: bool | None = None) -> RunResult:
    """Labels (v, label), label the least vertex of the component.

    sketch: odd64, threshold, sparse_l0 or dense. repeats: sketches of other seeds in one phase, so that few fragments
    miss. finish_below: once so few edges between fragments are left, one task ends it without sketches; None: a sixteenth of
    all edges, at most FEW; 0: never. parallel: keep all edges between two fragments, as the machines of the model do; None: only
    where a ledger counts, else the first one of each pair stays, which joins the same fragments.
    """
    if sketch not in sk.FORMS:
        raise ValueError(f"sketch must be one of {sk.FORMS}")
    ledger = g.ledger("dense" if sketch == "dense" else "sketch")
    active = cut(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "src", "dst"))
    if g.track:
        bits = -(-g.n // g.k) * ledger.word  # the first machine draws what all hash by, and tells it to all
        ledger.add(0, "shared bits", messages=g.k - 1, link_bits=bits, ops={0: g.k + bits / ledger.word} | {i: bits / ledger.word for i in range(1, g.k)}, broadcasts=1)
    maps: list[DataFrame] = []
    phases: list[dict] = []
    few = min(FEW, g.m // 16) if finish_below is None else finish_below
    keep_all = g.track if parallel is None else parallel
    for phase in range(1, max_phases + 1):
        left = active.limit(few + 1).count()
        if not left:
            break
        if left <= few:
            rest = active.select(F.lit(0).alias("home"), F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))
            maps.append(cut(local_components(rest).where("v <> piece").select(F.col("v").alias("child"), F.col("piece").alias("root"))))
            if g.track:
                held = active.select(g.home("src").alias("src_home"), F.lit(0).alias("dst_home"))
                ledger.sent(phase, "rest to one", held, 2, active=left)
            break
        found = small(cut(_edges_out(active, sketch, g, g.seed + 1000 * phase, repeats)))
        ends = active.select("src", "dst", "a", "b")
        far = ends.join(found, ["src", "dst"]).where((F.col("a") == F.col("label")) | (F.col("b") == F.col("label"))).select("label", F.when(F.col("a") == F.col("label"), F.col("b")).otherwise(F.col("a")).alias("other"))
        links = cut(rank_links(far, g.seed, phase))
        roots, depth = merge_leaves(links, collapse_mode)
        if g.track:
            _charge(ledger, g, active, links, phase, depth, sketch, repeats)
        now = contracted(active, roots)
        now = cut(now if keep_all else _single(now))
        phases.append({"phase": phase, "links": roots.count(), "depth": depth})
        drop(active)
        active = now
        maps.append(roots)
    answer = cut(named(g.vertices, maps))
    if certify and not labels_hold(g.edges, answer):
        raise RuntimeError("the answer does not hold")
    out = RunResult(answer, ledger)
    out.phases = phases  # type: ignore[attr-defined]
    return out


def _charge(ledger, g: MachineGraph, active: DataFrame, links: DataFrame, phase: int, depth: int, form: str, repeats: int) -> None:
    """One phase: parts to proxies and back, links told from proxy to proxy, and new names down to all parts."""
    held = _seen(active).groupBy("label", g.home("v").alias("src_home")).agg(F.count(F.lit(1)).alias("rows"))
    parts = cut(held.withColumn("dst_home", sk.proxy_of(F.col("label"), phase, g.k)))
    work = parts.groupBy(F.col("src_home").alias("home")).agg((F.sum("rows") * repeats).alias("ops"))
    if form == "dense":
        work = g.vertices.groupBy("home").agg((F.count(F.lit(1)) * (g.n * (g.n - 1) // 2)).alias("ops"))
    words = max(1, sk.sketch_bits(form, g.n) // ledger.word) if form == "dense" else 3 * repeats
    there, back = parts.select("src_home", "dst_home"), parts.select(F.col("dst_home").alias("src_home"), F.col("src_home").alias("dst_home"))
    passes = sk.PASSES if form == "threshold" else 1
    ledger.sent(phase, "part to proxy", there, words, work, times=passes)
    if passes > 1:
        ledger.sent(phase, "range to part", back, 1, times=passes - 1)
    hop = links.select(sk.proxy_of(F.col("child"), phase, g.k).alias("src_home"), sk.proxy_of(F.col("parent"), phase, g.k).alias("dst_home"))
    ledger.sent(phase, "leaf to parent", hop, 2, active=links.count(), times=max(1, depth))
    ledger.sent(phase, "name to part", back, 1)


def sketch_forest(g: MachineGraph, arity: int = 16, max_phases: int = 64) -> RunResult:
    """The minimum spanning forest (src, dst, w): each phase, parity tests over windows find all fragments' lightest edges out."""
    ledger = g.ledger("sketch")
    active = cut(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "src", "dst", "w"))
    answer = g.edges.sparkSession.createDataFrame([], EDGES)
    phases: list[dict] = []
    for phase in range(1, max_phases + 1):
        if not active.limit(1).count():
            break
        inc = cut(_seen(active))
        found = cut(sk.search_moe(inc, arity, g.seed + 1000 * phase))
        ends = active.select("src", "dst", "w", "a", "b")
        moe = cut(found.join(ends, ["src", "dst", "w"]).select("label", F.when(F.col("a") == F.col("label"), F.col("b")).otherwise(F.col("a")).alias("other"), "w", "src", "dst"))
        links = cut(merge_moe(moe))
        answer = answer.unionByName(links.select("src", "dst", "w"))
        roots, depth = collapse(links)
        phases.append({"phase": phase, "links": links.count(), "depth": depth})
        if g.track:
            parts = inc.select("label", g.home("v").alias("src_home")).distinct().withColumn("dst_home", sk.proxy_of(F.col("label"), phase, g.k))
            ledger.sent(phase, "part to proxy", parts.select("src_home", "dst_home"), arity, active=links.count())
        active = cut(contracted(active, roots))
    out = RunResult(cut(answer.distinct()), ledger)
    out.phases = phases  # type: ignore[attr-defined]
    return out
