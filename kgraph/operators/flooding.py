"""Components by flooding: every vertex keeps the largest random id that it has heard and passes on improvements only."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions.placement import random_ids
from kgraph.operators.contract import FEW
from kgraph.operators.model import MachineGraph, RunResult, normalised
from kgraph.operators.verify import labels_hold
from kgraph.plans.storage import bucketed, cut, drop, drop_table


def _local_pieces(g: MachineGraph) -> DataFrame:
    """(v, piece): components of the edges inside each machine, found without any message."""
    from kgraph.operators.localforest import local_components

    inner = g.edges.withColumn("home", g.home("src")).where(F.col("home") == g.home("dst"))
    found = local_components(inner)
    return g.vertices.join(found, "v", "left").select("v", F.coalesce("piece", "v").alias("piece"))


def flood_components(
    g: MachineGraph, ids: str = "random", stop: str = "quiet", frontier: bool = True, certify: bool = True, local_fixpoint: bool = False,
    budget_c: float = 1.0, diameter: int | None = None, max_supersteps: int = 10_000, local_order: str | None = None, layout: str = "files", buckets: int = 200,
) -> RunResult:
    """Labels (v, label), label the least vertex of the component.

    ids: random, or ordered (by vertex id; the ablation). stop: quiet (no improvement left) or budget (a number of
    supersteps that theory says is enough, given the diameter). frontier=False: all vertices send in all supersteps.
    local_fixpoint: machines settle their inner edges before they send, so a superstep crosses machines.
    local_order: desc: within a superstep every machine goes through its vertices by descending id, so that what it passes on is heard by
    the vertices after it on the same machine at once; asc: the other way round, for comparison.
    layout: bucketed keeps the neighbour lists in `buckets` buckets by vertex, so that a superstep moves states and messages only.
    certify: redraws and repeats until no edge joins two labels, which makes the answer certain.
    """
    seed = g.seed
    while True:
        got = _scanned(g, seed, ids, local_order, max_supersteps) if local_order else _flood(g, seed, ids, stop, frontier, local_fixpoint, budget_c, diameter, max_supersteps, buckets if layout == "bucketed" else 0)
        if not certify or labels_hold(g.edges, got.answer):
            return got
        seed += 1


def _flood(g, seed, ids, stop, frontier, local_fixpoint, budget_c, diameter, max_supersteps, buckets) -> RunResult:
    ledger = g.ledger("flooding" if frontier else "label_propagation")
    own = random_ids(F.col("v"), seed) if ids == "random" else F.struct(F.lit(0).cast("bigint").alias("draw"), F.col("v").alias("v"))
    pieces = cut(_local_pieces(g)) if local_fixpoint else None
    few = g.n <= FEW  # states then go to all tasks, and lists lie by who hears, so that what is heard adds up before it moves
    if pieces is not None:
        nodes = g.vertices.select("v", "home").join(pieces, "v")
        state = nodes.groupBy(F.col("piece").alias("v"), "home").agg(F.max(own).alias("best"))
        near = g.incidences.where("home <> nbr_home").join(pieces.withColumnRenamed("piece", "p"), "v").join(pieces.select(F.col("v").alias("nbr"), F.col("piece").alias("q")), "nbr")
        near = cut(near.select(F.col("p").alias("v"), F.col("q").alias("nbr"), "home", "nbr_home").distinct())
    else:
        state = g.vertices.select("v", "home", own.alias("best"))
        lists = g.incidences.select("v", "nbr", "home", "nbr_home")
        near = bucketed(lists, "v", buckets) if buckets else cut(lists, "nbr" if few else "v")
    state = cut(state.withColumn("changed", F.lit(True)).withColumn("times", F.lit(0)).withColumn("last", F.lit(0)))
    most = max_supersteps
    if stop == "budget":
        n = g.n
        most = math.ceil(budget_c * (n * math.log2(max(2, n)) / g.k + (diameter if diameter is not None else n)))
    step = 0
    while step < most:
        senders = state.where("changed") if frontier else state
        told = senders.select(F.col("v").alias("__v"), "best")
        sent = near.join(F.broadcast(told) if few else told, F.col("v") == F.col("__v")).withColumnRenamed("best", "heard")
        if g.track:
            sent = cut(sent.groupBy("nbr", "home", "nbr_home").agg(F.max("heard").alias("heard"), F.count(F.lit(1)).alias("n")))
            ledger.sent(step, "flood", sent.select(F.col("home").alias("src_home"), F.col("nbr_home").alias("dst_home"), "n"), 2, sent.select("home", F.col("n").alias("ops")), active=senders.count())
        heard = sent.groupBy("nbr").agg(F.max("heard").alias("heard"))
        better = F.col("heard").isNotNull() & (F.col("heard") > F.col("best"))
        now = cut(
            state.drop("changed").join(heard, F.col("v") == F.col("nbr"), "left")
            .select("v", "home", F.when(better, F.col("heard")).otherwise(F.col("best")).alias("best"), F.coalesce(better, F.lit(False)).alias("changed"), (F.col("times") + F.coalesce(better, F.lit(False)).cast("int")).alias("times"), F.when(better, step + 1).otherwise(F.col("last")).alias("last"))
        )
        drop(state), drop(sent)
        state, step = now, step + 1
        if stop == "quiet" or step % 8 == 0:
            if state.where("changed").limit(1).count() == 0:
                break
    drop_table(near)
    result = state
    if pieces is not None:
        result = pieces.join(state.select(F.col("v").alias("piece"), "home", "best", "times", "last"), "piece").select("v", "home", "best", "times", "last")
    answer = cut(normalised(result.select("v", F.struct(F.col("best.draw"), F.col("best.v")).alias("label"))))
    out = RunResult(answer, ledger)
    out.supersteps = step  # type: ignore[attr-defined]
    out.improvements = result.select("v", "times", "last")  # type: ignore[attr-defined]
    return out


def _scanned(g: MachineGraph, seed: int, ids: str, order: str, max_supersteps: int) -> RunResult:
    """Supersteps in which every machine scans its own vertices in the order of their random ids, updating as it goes.

    A machine's vertices, their states and neighbour lists meet in one task a superstep, held as arrays.
    """
    ledger = g.ledger("flooding_" + order)
    own = F.xxhash64("v", F.lit(seed)) if ids == "random" else F.col("v")
    rank = g.vertices.select("v", "home", own.alias("draw"))
    near = cut(g.incidences.select("home", "v", "nbr", "nbr_home"))
    state = cut(rank.select("home", "v", "draw", F.col("draw").alias("best"), F.col("v").alias("top"), F.lit(True).alias("changed")))
    sign = -1 if order == "desc" else 1

    def scan(keys, nodes: pd.DataFrame, edges: pd.DataFrame) -> pd.DataFrame:
        nodes = nodes.sort_values(["draw", "v"], ascending=sign > 0).reset_index(drop=True)
        at = {v: i for i, v in enumerate(nodes["v"].tolist())}
        best, changed = list(zip(nodes["best"].tolist(), nodes["top"].tolist())), nodes["changed"].tolist()
        lists: dict[int, list[tuple[int, int]]] = {}
        for v, nbr, home in zip(edges["v"].tolist(), edges["nbr"].tolist(), edges["nbr_home"].tolist()):
            lists.setdefault(v, []).append((nbr, home))
        out, here, scanned = [], int(keys[0]), 0
        still = [False] * len(best)
        for i, v in enumerate(nodes["v"].tolist()):
            if not changed[i]:
                continue
            for nbr, home in lists.get(v, ()):
                scanned += 1
                if home != here:
                    out.append((here, home, nbr, *best[i], 0))
                elif best[at[nbr]] < best[i]:
                    j = at[nbr]
                    best[j] = best[i]
                    if j > i:
                        changed[j] = True  # it comes later in this scan
                    else:
                        still[j] = True
        rows = [(here, here, v, *best[i], 2 if still[i] else 1) for i, v in enumerate(nodes["v"].tolist())]
        return pd.DataFrame([*rows, *out, (here, here, -1, scanned, 0, 3)], columns=["src_home", "home", "v", "best", "top", "kind"])

    step = 0
    while step < max_supersteps:
        got = cut(state.groupBy("home").cogroup(near.groupBy("home")).applyInPandas(scan, "src_home int, home int, v bigint, best bigint, top bigint, kind int"))
        if g.track:
            ledger.sent(step, "scan", got.where("kind = 0").select("src_home", F.col("home").alias("dst_home")), 2, got.where("kind = 3").select("home", F.col("best").alias("ops")))
        heard = got.where("kind = 0").groupBy("v").agg(F.max(F.struct("best", "top")).alias("h"))
        held = got.where("kind in (1, 2)").select("home", "v", "best", "top", (F.col("kind") == 2).alias("still"))
        better = F.coalesce(F.col("h") > F.struct("best", "top"), F.lit(False))
        now = held.join(heard, "v", "left").select("home", "v", F.when(better, F.col("h.best")).otherwise(F.col("best")).alias("best"), F.when(better, F.col("h.top")).otherwise(F.col("top")).alias("top"), (better | F.col("still")).alias("changed"))
        now = cut(now.join(rank.select("v", "draw"), "v"))
        drop(state), drop(got)
        state, step = now, step + 1
        if not state.where("changed").limit(1).count():
            break
    out = RunResult(cut(normalised(state.select("v", F.struct("best", "top").alias("label")))), ledger)
    out.supersteps = step  # type: ignore[attr-defined]
    return out


def count_components(g: MachineGraph, labels: DataFrame, ledger=None) -> DataFrame:
    """(components): machines send their distinct labels to the lowest machine, which counts the distinct ones."""
    local = labels.join(g.vertices, "v").select("home", "label").distinct()
    if ledger is not None and g.track:
        ledger.sent(10**6, "count", local.select(F.col("home").alias("src_home"), F.lit(0).alias("dst_home")))
        ledger.add(10**6, "answer", messages=g.k - 1, link_bits=ledger.word, ops={0: g.k} | dict.fromkeys(range(1, g.k), 1), broadcasts=1)
    return local.agg(F.count_distinct("label").alias("components"))


def is_connected(g: MachineGraph, labels: DataFrame) -> DataFrame:
    return count_components(g, labels).select((F.col("components") == 1).alias("connected"))


def label_propagation(g: MachineGraph) -> RunResult:
    """The deterministic baseline: all vertices send their label in every superstep."""
    return flood_components(g, ids="ordered", frontier=False, certify=False)
