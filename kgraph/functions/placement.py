"""Placement of vertices and edges on k machines: pure functions of the id, so that anyone who knows an id knows its home."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the affine hash: a prime and a primitive root modulo it.
PRIME, ROOT = 2_147_483_647, 48_271
KINDS = ("xx64", "affine")


def affine(v: Column, seed: int) -> Column:
    """A bijection modulo PRIME; any SQL engine can repeat it in 63 bits. Needs 0 <= v < PRIME to be one to one."""
    return F.pmod(F.pmod(v, F.lit(PRIME)) * ROOT + seed, F.lit(PRIME)).cast("bigint")


def spread(v: Column, seed: int, kind: str = "xx64") -> Column:
    if kind not in KINDS:
        raise ValueError(f"placement must be one of {KINDS}")
    return F.xxhash64(v, F.lit(seed)) if kind == "xx64" else affine(v, seed)


def home_of(v: Column, k: int, seed: int = 42, kind: str = "xx64") -> Column:
    """The machine of a vertex."""
    if k < 1:
        raise ValueError("k must be at least 1")
    return F.pmod(spread(v, seed, kind), F.lit(k)).cast("int")


def place_vertices(vertices: DataFrame, k: int, seed: int = 42, kind: str = "xx64") -> DataFrame:
    """Random vertex partition: vertices (v, ...) with their home."""
    return vertices.withColumn("home", home_of(F.col("v"), k, seed, kind))


def place_edges(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """Random edge partition: edges with a home of their own, which spreads the edges of a hub."""
    return edges.withColumn("home", F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(k)).cast("int"))


def random_ids(v: Column, seed: int) -> Column:
    """Ids for flooding: random, and distinct for certain, since the vertex itself breaks ties."""
    return F.struct(F.xxhash64(v, F.lit(seed)).alias("draw"), v.alias("v"))


def sql_affine_home(v: str, k: int, seed: int) -> str:
    """home_of(kind='affine') as SQL text."""
    return f"((({v} % {PRIME}) * {ROOT} + {seed}) % {PRIME}) % {k}"
