"""Budget model of the fast tier: bytes of every structure, and the least number of chunks that fits.

Fast tier: executor storage memory.  Slow tier: columnar files.  A placement says which structures the fast tier must hold.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import partition
from ..operators.ordinals import with_prefix
from .storage import materialise

ID_BYTES, LABEL_BYTES, COUNTER_BYTES = 4, 4, 8


@dataclass(frozen=True)
class Placement:
    """What the fast tier holds by explicit decision, and how the rest is cached."""

    name: str
    mode: str = "flat"  # flat: only what is placed; cache: all of it is a cache; hybrid: half and half
    labels: bool = False
    counters: bool = False
    chunk_graph: bool = False
    halo: bool = False
    overlap: bool = False

    @staticmethod
    def cache() -> "Placement":
        return Placement("baseline_cache", "cache")

    @staticmethod
    def slow() -> "Placement":
        return Placement("slow_only", "flat")

    @staticmethod
    def hybrid_counters() -> "Placement":
        return Placement("hybrid_counters", "hybrid", counters=True)

    @staticmethod
    def hybrid_graph() -> "Placement":
        return Placement("hybrid_graph", "hybrid", labels=True, chunk_graph=True)

    @staticmethod
    def resident_labels(overlap: bool = False) -> "Placement":
        return Placement("resident_labels", "flat", labels=True, counters=True, chunk_graph=True, overlap=overlap)

    @staticmethod
    def ghost_labels(overlap: bool = False) -> "Placement":
        return Placement("ghost_labels", "flat", chunk_graph=True, halo=True, counters=True, overlap=overlap)

    @staticmethod
    def pin(labels: bool = False, counters: bool = False) -> "Placement":
        return Placement("pin" + "_labels" * labels + "_counters" * counters, "hybrid", labels=labels, counters=counters)


@dataclass(frozen=True)
class ChunkPlan:
    chunks: int
    heaviest: int
    fast_bytes: int
    fits: bool


def graph_bytes(n: int, edge_ends: int) -> int:
    """Row-compressed adjacency: one offset per vertex and one id per edge end."""
    return 8 * (n + 1) + ID_BYTES * edge_ends


def fast_bytes(p: Placement, n: int, heaviest_ends: int, heaviest_vertices: int, max_degree: int, workers: int, halo: int = 0) -> int:
    """Bytes that placement p puts into the fast tier for its heaviest chunk."""
    total = 0
    if p.labels:
        total += LABEL_BYTES * n
    if p.counters:
        total += COUNTER_BYTES * workers * max_degree
    if p.chunk_graph:
        total += graph_bytes(heaviest_vertices, heaviest_ends) * (2 if p.overlap else 1)
    if p.halo:
        total += (LABEL_BYTES * heaviest_vertices + (LABEL_BYTES + ID_BYTES) * 2 * halo) * (2 if p.overlap else 1)
    return total


def plan(edges: DataFrame, vertices: DataFrame, budget_bytes: int, placement: Placement, strategy: str = "edge_block", workers: int = 8, most: int = 4096) -> ChunkPlan:
    """The least number of chunks whose heaviest one fits the budget (half of it in hybrid mode).

    Doubles until it fits, then halves the interval, then looks at its neighbourhood below, since block loads need not fall steadily.
    """
    stats = vertices.agg(F.count(F.lit(1)), F.max("deg")).first()
    n, d_max = int(stats[0]), int(stats[1] or 0)
    budget = budget_bytes // 2 if placement.mode == "hybrid" else budget_bytes
    known: dict[int, ChunkPlan] = {}
    blocks = strategy in ("vertex_block", "edge_block")
    # block strategies only divide prefix sums, which are taken once for all numbers of chunks
    prefix = materialise(with_prefix(vertices, ["v"], "deg" if strategy == "edge_block" else None, "before").select("deg", "before"), "prefix") if blocks else None
    whole = int(vertices.agg(F.sum("deg")).first()[0] or 1) if strategy == "edge_block" else max(1, n)

    def at(c: int) -> ChunkPlan:
        if c not in known:
            if blocks:
                placed = prefix.withColumn("chunk", F.least(F.floor(F.col("before") * c / whole), F.lit(c - 1)))
            else:
                placed = partition.assign(edges, vertices, c, strategy)
            loads = placed.groupBy("chunk").agg(F.count(F.lit(1)).alias("nv"), F.sum("deg").alias("load")).orderBy(F.desc("load"), F.desc("nv")).first()
            heavy, many = (int(loads["load"]), int(loads["nv"])) if loads else (0, 0)
            need = fast_bytes(placement, n, heavy, many, d_max, workers, halo=heavy)
            known[c] = ChunkPlan(c, heavy, need, need <= budget)
        return known[c]

    high = 1
    while not at(high).fits and high < most:
        high = min(most, high * 2)
    low = high // 2 + 1 if high > 1 else 1
    while low < high:
        mid = (low + high) // 2
        if at(mid).fits:
            high = mid
        else:
            low = mid + 1
    for c in range(max(1, high - 3), high):
        if at(c).fits:
            return at(c)
    return at(high)
