"""The graph on k machines, and what a run returns."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kgraph.functions.placement import home_of
from kgraph.plans.ledger import Ledger
from kgraph.plans.storage import cut


@dataclass
class RunResult:
    answer: DataFrame
    ledger: Ledger


@dataclass
class MachineGraph:
    """Vertices (v, home) and edges (src, dst, w) of a graph whose vertices lie on k machines at random."""

    vertices: DataFrame
    edges: DataFrame
    k: int = 8
    seed: int = 42
    placement: str = "xx64"
    bandwidth: int | None = None
    track: bool = False

    @classmethod
    def build(cls, edges: DataFrame, vertices: DataFrame | None = None, k: int = 8, seed: int = 42, placement: str = "xx64", bandwidth: int | None = None, track: bool = False) -> MachineGraph:
        """From canonical edges; vertices (v) adds isolated ones. The edge table is written once, for all rounds."""
        if k < 1:
            raise ValueError("k must be at least 1")
        edges = cut(edges.select("src", "dst", "w"))
        ends = edges.select(F.explode(F.array("src", "dst")).alias("v"))
        if vertices is not None:
            ends = ends.unionByName(vertices.select(F.col("v").cast("bigint").alias("v")))
        nodes = ends.distinct().withColumn("home", home_of(F.col("v"), k, seed, placement))
        return cls(cut(nodes), edges, k, seed, placement, bandwidth, track)

    def home(self, v: str | object):
        return home_of(F.col(v) if isinstance(v, str) else v, self.k, self.seed, self.placement)

    @cached_property
    def incidences(self) -> DataFrame:
        """One row for each end of an edge (v, nbr, w, src, dst, home, nbr_home), from one scan of the edges."""
        both = F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("nbr")), F.struct(F.col("dst").alias("v"), F.col("src").alias("nbr")))
        e = self.edges.select("src", "dst", "w", F.explode(both).alias("e")).select("e.v", "e.nbr", "w", "src", "dst")
        return e.withColumn("home", self.home("v")).withColumn("nbr_home", self.home("nbr"))

    @cached_property
    def held(self) -> DataFrame:
        """(home, src, dst, w): the edges that each machine knows, one of them once."""
        homes = F.array_distinct(F.array(self.home("src"), self.home("dst")))
        return self.edges.select(F.explode(homes).alias("home"), "src", "dst", "w")

    @cached_property
    def n(self) -> int:
        return self.vertices.count()

    @cached_property
    def m(self) -> int:
        return self.edges.count()

    @cached_property
    def degree(self) -> int:
        """The largest degree."""
        return self.incidences.groupBy("v").count().agg(F.max("count")).first()[0] or 0

    def ledger(self, method: str) -> Ledger:
        if not self.track:
            return Ledger(method, 2, 0, self.k, 1, 0, False)
        width = self.bandwidth or max(1, math.ceil(math.log2(max(2, self.n))))
        return Ledger(method, self.n, self.m, self.k, width, self.degree, True)


def normalised(labels: DataFrame) -> DataFrame:
    """Labels (v, label) renamed to the least vertex of each component."""
    least = labels.groupBy("label").agg(F.min("v").alias("least"))
    return labels.join(least, "label").select("v", F.col("least").alias("label"))


def edge_key(w: str = "w", src: str = "src", dst: str = "dst"):
    """The total order on edges: weight, then ends. It makes the minimum spanning forest unique."""
    return F.struct(F.col(w).alias("w"), F.col(src).alias("src"), F.col(dst).alias("dst"))
