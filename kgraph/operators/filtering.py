"""Minimum spanning forest by filtering: machines' forests merge in a tree of known depth, down to the lowest machine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions.bounds import filtering_levels
from kgraph.operators.localforest import forests
from kgraph.operators.model import MachineGraph, RunResult
from kgraph.plans.ledger import sorting
from kgraph.plans.storage import cut


#: Vertices up to which the lowest machine may hold a whole forest, as the method wants it.
ROOT_HOLDS = 200_000_000


def filtered_forest(g: MachineGraph, fan_in: int = 2, route: str = "relay", max_nodes: int = ROOT_HOLDS) -> RunResult:
    """The forest (src, dst, w) at machine 0. At each level fan_in machines of neighbouring numbers become the lowest of them.

    The method ends with all of the forest, one edge less than vertices, in one task: graphs of more than max_nodes vertices are refused.

    The number of levels is known beforehand, so all of them are one plan and run without a word from the driver; with
    track each level is written, to be counted.
    """
    if fan_in < 2:
        raise ValueError("fan_in must be at least 2")
    if route not in ("relay", "direct"):
        raise ValueError("route must be relay or direct")
    if g.n > max_nodes:
        raise ValueError(f"{g.n} vertices; the lowest machine would hold a forest of them all")
    ledger = g.ledger("filtering")
    now = forests(g.held, "home")
    survivors = g.k
    if g.track:
        ledger.add(0, "local forest", rounds=0, ops=sorting(g.incidences), active=survivors)
    for level in range(1, filtering_levels(g.k, fan_in) + 1):
        if g.track:
            now = cut(now)
            moved = now.where(F.col("home") % fan_in != 0)
            scale = fan_in ** (level - 1)  # survivors are renumbered; this is what they are among the k machines
            ledger.sent(level, "ship", moved.select((F.col("home") * scale).cast("int").alias("src_home"), ((F.col("home") - F.col("home") % fan_in) * scale).cast("int").alias("dst_home")), 3, active=survivors, relay=route == "relay")
            ledger.add(level, "merge", rounds=0, ops=sorting(now.select((F.floor(F.col("home") / fan_in) * fan_in * scale).cast("int").alias("home"))))
        now = forests(now.withColumn("home", F.floor(F.col("home") / fan_in)), "home")
        survivors = -(-survivors // fan_in)
    return RunResult(now.select("src", "dst", "w"), ledger)


def components_from_forest(forest: DataFrame, vertices: DataFrame) -> DataFrame:
    """Labels (v, label) of a spanning forest, by contracting it: the least vertex of each tree."""
    from kgraph.operators.components import contracted_components

    return contracted_components(forest, vertices)
