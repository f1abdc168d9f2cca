"""Minimum spanning forests by fragment contraction: the simple and the improved local form."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.operators.contract import both_ways, collapse, contracted, lightest, merge_moe
from kgraph.operators.localforest import forests
from kgraph.operators.matching import COLOUR_ROUNDS, MATCH_ROUNDS, match_cole_vishkin, match_greedy
from kgraph.operators.model import MachineGraph, RunResult
from kgraph.plans.ledger import Ledger, sorting, steps
from kgraph.plans.storage import cut, drop

EDGES = "src bigint, dst bigint, w bigint"


def _start(edges: DataFrame) -> DataFrame:
    """Edges between fragments: at first every vertex is one."""
    return cut(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "w", "src", "dst"))


def _result(g: MachineGraph, parts: list[DataFrame], ledger: Ledger, phases: list[dict]) -> RunResult:
    answer = g.edges.sparkSession.createDataFrame([], EDGES)
    for p in parts:
        answer = answer.unionByName(p.select("src", "dst", "w"))
    out = RunResult(answer, ledger)
    out.phases = phases  # type: ignore[attr-defined]
    return out


def contract_simple(g: MachineGraph, prune: bool = True, max_nodes: int = 20_000_000, max_phases: int = 64) -> RunResult:
    """The forest (src, dst, w), every machine knowing all of it: each phase, every vertex names its lightest edge out
    of its fragment, candidates go to all, and all fragments' lightest edges are merged at once.

    prune: an edge once found inside a fragment is never looked at again. The model keeps a node list on every machine,
    so graphs of more than max_nodes vertices are refused; use contract_improved for them.
    """
    if g.n > max_nodes:
        raise ValueError(f"{g.n} vertices; every machine would hold them all")
    ledger = g.ledger("simple")
    if g.track:
        ledger.broadcast(0, "node list", g.vertices.groupBy("home").agg(F.count(F.lit(1)).alias("n")))
        presort = g.incidences.groupBy("v", "home").count().select("home", F.ceil(F.col("count") * F.log2(F.col("count") + 1)).alias("ops"))
        ledger.add(0, "presort", rounds=0, ops=steps(presort))
    active, parts, phases = _start(g.edges), [], []
    for phase in range(1, max_phases + 1):
        live = active if prune else active.where("a <> b")
        moe = cut(lightest(both_ways(live)))
        fragments = moe.count()
        if not fragments:
            break
        if g.track:
            by_vertex = live.select(F.explode(F.array("src", "dst")).alias("v")).distinct().withColumn("home", g.home("v"))
            ledger.broadcast(phase, "candidates", by_vertex.groupBy("home").agg(F.count(F.lit(1)).alias("n")), 3, active=fragments)
            ledger.add(phase, "union", rounds=0, ops=g.n + fragments)
        links = merge_moe(moe)
        parts.append(cut(links.select("src", "dst", "w").distinct()))
        roots, depth = collapse(links)
        now = cut(contracted(active, roots) if prune else _renamed(active, roots))
        phases.append({"phase": phase, "fragments": fragments, "merges": parts[-1].count(), "depth": depth})
        drop(active)
        active = now
    return _result(g, parts, ledger, phases)


def contract_replicated(g: MachineGraph, max_nodes: int = 20_000_000, max_phases: int = 64) -> RunResult:
    """contract_simple the literal way: every machine holds the fragment of every vertex and its own vertices' edges in the order of
    weights, with a cursor a vertex that never goes back; the candidates that cursors stop at go to all machines, and all unite the same.
    """
    if g.n > max_nodes:
        raise ValueError(f"{g.n} vertices; every machine would hold them all")
    ledger = g.ledger("simple")
    held = cut(g.incidences.select("home", "v", "nbr", "w", "src", "dst"))
    if g.track:
        ledger.broadcast(0, "node list", g.vertices.groupBy("home").agg(F.count(F.lit(1)).alias("n")))
        ledger.add(0, "presort", rounds=0, ops=sorting(held))
    labels = cut(g.vertices.select("v", F.col("v").alias("label")))
    cursors = cut(g.vertices.select("home", "v", F.lit(0).cast("bigint").alias("at")))
    machines = F.explode(F.sequence(F.lit(0), F.lit(g.k - 1))).alias("home")
    parts, phases = [], []

    def search(key, edges: pd.DataFrame, state: pd.DataFrame) -> pd.DataFrame:
        edges = edges.sort_values(["v", "w", "src", "dst"], ignore_index=True)
        names, of = state["v"].to_numpy(), state["label"].to_numpy()
        order = np.argsort(names)
        names, of, at = names[order], of[order], state["at"].to_numpy()[order]
        v, nbr = np.searchsorted(names, edges["v"].to_numpy()), np.searchsorted(names, edges["nbr"].to_numpy())
        nth = np.arange(len(v)) - np.searchsorted(v, v)
        open_ = np.flatnonzero((nth >= at[v]) & (of[v] != of[nbr]))
        own, first = np.unique(v[open_], return_index=True)
        stop = open_[first]
        looked = int((nth[stop] - at[own] + 1).sum())
        out = pd.DataFrame({"home": int(key[0]), "v": names[own], "at": nth[stop], "label": of[own], "other": of[nbr[stop]], "w": edges["w"].to_numpy()[stop], "src": edges["src"].to_numpy()[stop], "dst": edges["dst"].to_numpy()[stop]})
        return pd.concat([out, pd.DataFrame([(int(key[0]), -1, looked, -1, -1, 0, 0, 0)], columns=out.columns)])

    for phase in range(1, max_phases + 1):
        state = labels.select(machines, "v", "label").join(cursors, ["home", "v"], "left").select("home", "v", "label", F.coalesce("at", F.lit(0)).alias("at"))
        got = cut(held.groupBy("home").cogroup(state.groupBy("home")).applyInPandas(search, "home int, v bigint, at bigint, label bigint, other bigint, w bigint, src bigint, dst bigint"))
        found = got.where("label >= 0 or v >= 0").where("not (v = -1 and other = -1 and label = -1)")
        moe = cut(lightest(found.select("label", "other", "w", "src", "dst")))
        fragments = moe.count()
        if not fragments:
            break
        if g.track:
            ledger.add(phase, "cursors", rounds=0, ops=steps(got.where("v = -1 and other = -1 and label = -1").select("home", F.col("at").alias("ops"))))
            ledger.broadcast(phase, "candidates", found.groupBy("home").agg(F.count(F.lit(1)).alias("n")), 3, active=fragments)
            ledger.add(phase, "union", rounds=0, ops=g.n + found.count())
        links = merge_moe(moe)
        parts.append(cut(links.select("src", "dst", "w").distinct()))
        roots, depth = collapse(links)
        labels = cut(labels.join(roots.select(F.col("child").alias("__c"), "root"), F.col("label") == F.col("__c"), "left").select("v", F.coalesce("root", "label").alias("label")))
        cursors = cut(found.select("home", "v", "at"))
        phases.append({"phase": phase, "fragments": fragments, "merges": parts[-1].count(), "depth": depth})
    return _result(g, parts, ledger, phases)


def _renamed(active: DataFrame, roots: DataFrame) -> DataFrame:
    """contracted() that keeps inner edges: the ablation without pruning."""
    ra, rb = (roots.select(F.col("child").alias(f"__{x}"), F.col("root").alias(f"__r{x}")) for x in "ab")
    both = active.join(ra, F.col("a") == F.col("__a"), "left").join(rb, F.col("b") == F.col("__b"), "left")
    return both.withColumn("a", F.coalesce("__ra", "a")).withColumn("b", F.coalesce("__rb", "b")).select(*active.columns)


def prefilter_forest(g: MachineGraph, keep: str = "both") -> DataFrame:
    """Edges (src, dst, w) that survive in their machines' local forests: at any of their homes, or at all of them.

    An edge that a machine drops is the heaviest of a cycle, so either rule leaves the forest as it is.
    """
    local = forests(g.held, "home")
    if keep == "any":
        return local.select("src", "dst", "w").distinct()
    homes = F.size(F.array_distinct(F.array(g.home("src"), g.home("dst"))))
    return local.groupBy("src", "dst", "w").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == homes).select("src", "dst", "w")


def contract_improved(
    g: MachineGraph, filter: bool = True, keep: str = "both", merge: str = "own_moe", matching: str = "greedy_rank", finish_below: int = 0, max_phases: int = 128,
) -> RunResult:
    """The forest (src, dst, w), each edge known by some machine, without any broadcast of all vertices.

    filter: local forests first. merge: own_moe (matched pairs, and free fragments along their own lightest edge, whose
    other end is matched), single_matched (every edge with one end matched too: may chain), full (all lightest edges).
    matching: cole_vishkin or greedy_rank. finish_below: once so few edges are left, one task ends the job; 0: never.
    """
    ledger = g.ledger("improved")
    edges = prefilter_forest(g, keep) if filter else g.edges
    active, parts, phases = _start(edges), [], []
    if g.track:
        ledger.add(0, "filter", rounds=0, ops=sorting(g.incidences) if filter else 0, active=active.count())
    for phase in range(1, max_phases + 1):
        if finish_below and active.limit(finish_below + 1).count() <= finish_below:
            rest = active.select(F.lit(0).alias("home"), F.col("a").alias("src"), F.col("b").alias("dst"), "w", F.struct("src", "dst").alias("edge"))
            parts.append(_finished(rest))
            break
        seen = both_ways(active)
        moe = cut(lightest(seen))
        fragments = moe.count()
        if not fragments:
            break
        links = cut(merge_moe(moe))
        chosen = cut(_merges(links, merge, matching, g.seed + phase))
        if g.track:
            ends = active.select(g.home("src").alias("src_home"), g.home("dst").alias("dst_home"))
            ledger.sent(phase, "ask and answer", ends.unionByName(ends.select(F.col("dst_home").alias("src_home"), F.col("src_home").alias("dst_home"))), 5, active=fragments)
            at = both_ways(active).select("label", g.home(F.col("src")).alias("home")).distinct()
            ledger.broadcast(phase, "lightest", at.groupBy("home").agg(F.count(F.lit(1)).alias("n")), 4)
            hop = links.select(g.home("child").alias("src_home"), g.home("parent").alias("dst_home"))
            if merge != "full":
                ledger.sent(phase, "matching", hop, 1, times=COLOUR_ROUNDS + MATCH_ROUNDS)
        parts.append(cut(chosen.select("src", "dst", "w").distinct()))
        roots, depth = collapse(chosen.select("child", "parent"))
        if g.track:
            ledger.sent(phase, "merge", hop, 2, times=max(1, depth))  # a group's name goes down its tree, hop by hop
        now = cut(contracted(active, roots))
        phases.append({"phase": phase, "fragments": fragments, "merges": chosen.count(), "depth": depth})
        drop(active)
        active = now
    return _result(g, parts, ledger, phases)


def _merges(links: DataFrame, merge: str, matching: str, seed: int) -> DataFrame:
    """The links (child, parent, w, src, dst) that a phase merges along; their undirected union has no cycle."""
    if merge == "full":
        return links
    mates = match_cole_vishkin(links) if matching == "cole_vishkin" else match_greedy(links, seed)
    child = mates.select(F.col("node").alias("child"), F.col("mate").alias("cm"))
    parent = mates.select(F.col("node").alias("parent"), F.col("mate").alias("pm"))
    both = links.join(child, "child", "left").join(parent, "parent", "left")
    own = F.col("cm").isNull()  # a free child follows its own lightest edge
    matched = F.col("cm") == F.col("parent")
    if merge == "own_moe":
        # a free root has no link of its own; its child on the mutual lightest edge stands for it
        roots = links.select(F.col("parent").alias("r")).distinct().join(links.select(F.col("child").alias("r")), "r", "left_anti")
        free = roots.join(mates.select(F.col("node").alias("r")), "r", "left_anti")
        pick = links.join(free, F.col("parent") == F.col("r")).groupBy("parent").agg(F.min(F.struct("w", "src", "dst", "child")).alias("e")).select("parent", F.col("e.child").alias("pick"))
        both = both.join(pick, "parent", "left")
        return both.where(F.coalesce(matched, F.lit(False)) | own | (F.col("pick") == F.col("child"))).select("child", "parent", "w", "src", "dst")
    if merge == "single_matched":
        return both.where(F.coalesce(matched, F.lit(False)) | (F.col("cm").isNull() != F.col("pm").isNull())).select("child", "parent", "w", "src", "dst")
    raise ValueError(f"unknown merge rule {merge}")


def delivered(g: MachineGraph, forest: DataFrame, deliver: str = "any") -> DataFrame:
    """(home, src, dst, w): who knows which edge of a forest. any: one machine each; incident: the homes of both ends; root: the lowest machine all; all: everybody all."""
    homes = {"any": F.array(g.home("src")), "incident": F.array_distinct(F.array(g.home("src"), g.home("dst"))), "root": F.array(F.lit(0)), "all": F.sequence(F.lit(0), F.lit(g.k - 1))}
    if deliver not in homes:
        raise ValueError(f"deliver must be one of {sorted(homes)}")
    return forest.select(F.explode(homes[deliver]).alias("home"), "src", "dst", "w")


def _finished(rest: DataFrame) -> DataFrame:
    """The forest of what is left between fragments, by one task, in terms of the original edges."""
    best = rest.groupBy("home", "src", "dst").agg(F.min(F.struct("w", "edge")).alias("e"))
    order = best.select("home", F.col("src").alias("fa"), F.col("dst").alias("fb"), F.col("e.w").alias("w"), "e.edge.src", "e.edge.dst")
    import pyarrow as pa

    from kgraph.operators.localforest import roots_of

    def run(batches):
        parts = [[b.column(c).to_numpy() for c in ("fa", "fb", "w", "src", "dst")] for b in batches if b.num_rows]
        if not parts:
            return
        fa, fb, w, src, dst = (np.concatenate(x) for x in zip(*parts))
        rank = np.lexsort((dst, src, w))
        ids, ends = np.unique(np.concatenate([fa, fb]), return_inverse=True)
        a, b = ends[: len(fa)][rank], ends[len(fa) :][rank]
        label, left, taken = np.arange(len(ids)), np.arange(len(rank)), []
        while len(left):
            la, lb = label[a[left]], label[b[left]]
            left, la, lb = left[la != lb], la[la != lb], lb[la != lb]
            if not len(left):
                break
            best_ = np.full(len(ids), len(rank))
            np.minimum.at(best_, la, left)
            np.minimum.at(best_, lb, left)
            chosen = np.unique(best_[best_ < len(rank)])
            taken.append(chosen)
            label = roots_of(len(ids), label[a[chosen]], label[b[chosen]])[label]
        at = rank[np.concatenate(taken)]
        yield pa.RecordBatch.from_arrays([pa.array(src[at]), pa.array(dst[at]), pa.array(w[at])], ["src", "dst", "w"])

    return order.repartition(1).mapInArrow(run, EDGES)
