"""Node programs: synchronous rounds of send, combine and apply, given as columns, with messages charged to machines."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kgraph.operators.model import MachineGraph, RunResult
from kgraph.plans.ledger import ops
from kgraph.plans.storage import cut, drop


@dataclass
class Program:
    """init: state from v. send: the value that goes along an edge, from state and w; null: nothing. combine: an aggregate of value.

    apply: the new state, from state and got (null: nothing came). sends: who speaks in the next round, from old and state.
    """

    init: Column
    send: Column
    combine: Column
    apply: Column
    sends: Column
    words: int = 1


def simulate(g: MachineGraph, program: Program, max_steps: int = 1_000, clique: DataFrame | None = None, name: str = "program") -> RunResult:
    """Runs a program to silence: (v, state). clique: pairs (v, nbr, w) that may speak besides the edges, for k = n models."""
    ledger = g.ledger(name)
    near = g.incidences.select("v", "nbr", "w", "home", "nbr_home")
    if clique is not None:
        near = near.unionByName(clique.select("v", "nbr", "w", g.home("v").alias("home"), g.home("nbr").alias("nbr_home")))
    near = cut(near)
    state = cut(g.vertices.select("v", program.init.alias("state"), F.lit(True).alias("on")))
    for step in range(max_steps):
        sent = state.where("on").withColumnRenamed("v", "__v").join(near, F.col("v") == F.col("__v")).select("home", "nbr_home", "nbr", program.send.alias("value")).where(F.col("value").isNotNull())
        if g.track:
            sent = cut(sent)
            ledger.sent(step, "send", sent.select(F.col("home").alias("src_home"), F.col("nbr_home").alias("dst_home")), program.words, ops(sent))
        got = sent.groupBy("nbr").agg(program.combine.alias("got"))
        both = state.withColumnRenamed("state", "old").join(got, F.col("v") == F.col("nbr"), "left").withColumn("state", F.col("old"))
        now = both.withColumn("state", program.apply).select("v", "state", program.sends.alias("on"))
        now = cut(now)
        drop(state)
        state = now
        if not state.where("on").limit(1).count():
            break
    return RunResult(state.select("v", "state"), ledger)


def flooding_program(own: Column) -> Program:
    """Flooding as a node program: must equal flood_components."""
    return Program(
        init=own, send=F.col("state"), combine=F.max("value"),
        apply=F.when(F.col("got") > F.col("state"), F.col("got")).otherwise(F.col("state")),
        sends=F.coalesce(F.col("state") > F.col("old"), F.lit(False)), words=2,
    )


def distance_program(source: int) -> Program:
    """Hops from one vertex."""
    far = F.lit(None).cast("bigint")
    return Program(
        init=F.when(F.col("v") == source, F.lit(0).cast("bigint")).otherwise(far), send=F.col("state") + 1, combine=F.min("value"),
        apply=F.least("state", "got"), sends=~F.col("state").eqNullSafe(F.col("old")),
    )
