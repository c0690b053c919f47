"""Vertex programs on the chunked engine: only start value, message, combination and update differ between them.

A program's values live in a table (v, value).  One pass joins the values to the edges' far ends, combines the messages per vertex and
updates.  Chunked runs restrict passes to one chunk's vertices, several passes at a time, later chunks seeing earlier chunks' values.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.chunktables import ChunkTables
from ..plans.overlap import Pipeline
from ..plans.storage import discard, materialise
from . import partition


class VertexProgram:
    """Defaults: messages are the neighbours' values, combined by minimum."""

    value_type = "long"
    tolerance = 0.0
    extra = ()

    def start(self, vertices: DataFrame) -> Column:
        return F.col("v")

    def message(self) -> Column:
        return F.col("value")

    def combine(self, messages: DataFrame) -> DataFrame:
        """(v, combined) from (v, m, w)."""
        return messages.groupBy("v").agg(F.min("m").alias("combined"))

    def update(self, n: int, loose: float) -> Column:
        """New value from value, combined and deg; ``n`` vertices, ``loose`` the program's global scalar."""
        return F.least("value", "combined")

    def loose(self) -> Column:
        """Aggregate over all vertices that ``update`` gets as its global scalar; it is observed while values are written."""
        return F.sum(F.lit(0.0))


class Components(VertexProgram):
    """Smallest vertex id of the component."""


@dataclass
class Bfs(VertexProgram):
    source: int = 0

    def start(self, vertices):
        return F.when(F.col("v") == self.source, F.lit(0)).cast("long")

    def message(self):
        return F.col("value") + 1

    def update(self, n, loose):
        return F.least("value", "combined")


@dataclass
class Sssp(Bfs):
    """Shortest paths by edge weight."""

    value_type = "double"

    def start(self, vertices):
        return F.when(F.col("v") == self.source, F.lit(0.0))

    def message(self):
        return F.col("value") + F.col("w")


@dataclass
class PageRank(VertexProgram):
    """Ranks that sum to one; what vertices without edges hold is spread over all."""

    damping: float = 0.85
    limit: float = 0.0
    value_type = "double"

    @property
    def tolerance(self):
        return self.limit

    def start(self, vertices):
        return F.lit(1.0) / F.lit(float(vertices.count()))

    def message(self):
        return F.col("value") / F.col("deg")

    def combine(self, messages):
        return messages.groupBy("v").agg(F.sum("m").alias("combined"))

    def update(self, n, loose):
        return F.lit((1 - self.damping) / n) + F.lit(self.damping) * (F.coalesce("combined", F.lit(0.0)) + F.lit(loose / n))

    def loose(self):
        return F.sum(F.when(F.col("deg") == 0, F.col("value")))


class KCore(VertexProgram):
    """Coreness: from the degrees, every vertex takes the H-index of its neighbours' estimates until nothing changes."""

    def start(self, vertices):
        return F.col("deg").cast("long")

    def combine(self, messages):
        # counts of neighbours with each estimate, from above: the H-index is the largest h with h of them at least h
        histogram = messages.groupBy("v", "m").agg(F.count(F.lit(1)).alias("n"))
        above = Window.partitionBy("v").orderBy(F.desc("m")).rowsBetween(Window.unboundedPreceding, 0)
        return histogram.withColumn("least", F.least("m", F.sum("n").over(above))).groupBy("v").agg(F.max("least").alias("combined"))

    def update(self, n, loose):
        return F.least("value", F.coalesce("combined", F.lit(0)))


@dataclass
class Outcome:
    values: DataFrame
    status: str
    ledger: list[dict]


def run(
    program: VertexProgram, edges: DataFrame, vertices: DataFrame, chunks: int = 1, local_cap: int = 1, max_iter: int = 100, strategy: str = "edge_block", seed: int = 0, overlap: bool = False,
    placed: DataFrame | None = None,
) -> Outcome:
    """Values (v, value); with one chunk and one local pass this is the unchunked algorithm.

    A pass writes the values of its chunk only, and observes what changed meanwhile.  With ``overlap`` the next chunk's edges are
    brought to executor memory while one chunk is worked on.
    """
    if placed is None:
        placed = partition.assign(edges, vertices, chunks, strategy, seed)
    placed = materialise(placed.select("v", "deg", "chunk"), "placed")
    ends = edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src")
    stored = materialise(ends.repartition("chunk", "src").sortWithinPartitions("src"), "program-graph", ["chunk"])
    start = placed.select("v", "deg", "chunk", program.start(vertices).cast(program.value_type).alias("value"), F.lit(False).alias("moved"))
    tables = ChunkTables(start, "program", loose=program.loose(), updates=F.sum(F.col("moved").cast("long")))
    n = sum(r["n"] for r in tables.seen.values())

    def work(sweep: int, c: int, rows: DataFrame) -> dict:
        updates, passes = 0, 0
        for _ in range(local_cap):
            loose = float(tables.total("loose"))
            m = rows.join(tables.read().select(F.col("v").alias("dst"), "value", "deg"), "dst").select(F.col("src").alias("v"), program.message().alias("m"), "w")
            joined = tables.read([c]).join(program.combine(m), "v", "left")
            new = program.update(n, loose).cast(program.value_type)
            moved = F.abs(new - F.coalesce(F.col("value"), new + 1)) > program.tolerance
            count = int(tables.write(c, joined.select("v", "deg", "chunk", new.alias("value"), F.coalesce(moved, F.lit(False)).alias("moved")))["updates"] or 0)
            updates, passes = updates + count, passes + 1
            if not count:
                break
        return {"sweep": sweep, "chunk": c, "updates": updates, "local_iters": passes}

    fetch = lambda c: stored.where(F.col("chunk") == c).select("src", "dst", "w")
    pipe = Pipeline(edges.sparkSession, fetch, None, 0) if overlap else None
    ledger, status, order = [], "max_iter", tables.chunks
    try:
        for sweep in range(max_iter):
            began = time.time()
            if pipe is not None:
                pipe.order, pipe.work = order, lambda at, held, sweep=sweep: work(sweep, order[at], held)
                rows = pipe.sweep(sweep + 1 < max_iter)
            else:
                rows = [work(sweep, c, fetch(c)) for c in order]
            ledger.append({"sweep": sweep, "updates": sum(r["updates"] for r in rows), "local_iters": sum(r["local_iters"] for r in rows), "work_s": time.time() - began})
            if not ledger[-1]["updates"]:
                status = "converged"
                break
    finally:
        if pipe is not None:
            pipe.close()
    discard(stored)
    return Outcome(tables.read().select("v", "value"), status, ledger)


def history_votes(edges: DataFrame, memory: DataFrame) -> DataFrame:
    """(v, label, cnt): votes over the labels that neighbours remember; memory is (v, labels array)."""
    held = memory.select(F.col("v").alias("dst"), F.explode("labels").alias("label"))
    return edges.join(held, "dst").groupBy(F.col("src").alias("v"), "label").agg(F.sum("w").alias("cnt"))


def history_propagation(edges: DataFrame, vertices: DataFrame, memory: int = 3, passes: int = 5, tie: str = "keep_hash", seed: int = 0) -> DataFrame:
    """(v, label, labels): each vertex remembers its last ``memory`` labels, and all of them vote."""
    from . import vote

    state = materialise(vertices.select("v", F.col("v").alias("label"), F.array("v").alias("labels")), "history")
    for step in range(passes):
        winners = vote.pick(history_votes(edges, state), state, tie, seed, step)
        new = F.coalesce("new", "label")
        longer = F.concat("labels", F.array(new))
        kept = F.slice(longer, F.greatest(F.lit(1), F.size(longer) - memory + 1), F.lit(memory))
        nxt = materialise(state.join(winners, "v", "left").select("v", new.alias("label"), kept.alias("labels")), "history")
        discard(state)
        state = nxt
    return state


def overlapping_propagation(edges: DataFrame, vertices: DataFrame, max_labels: int = 2, threshold: float | None = None, passes: int = 5) -> DataFrame:
    """(v, beliefs map label -> share): a vertex belongs to up to ``max_labels`` communities.

    Neighbours' shares add up and are normalised; shares below ``threshold`` (default 1 / max_labels) go, the largest always stays.
    """
    least = threshold if threshold is not None else 1.0 / max_labels
    state = materialise(vertices.select("v", F.col("v").alias("label"), F.lit(1.0).alias("share")), "overlap")
    by = Window.partitionBy("v")
    for _ in range(passes):
        votes = edges.join(state.select(F.col("v").alias("dst"), "label", "share"), "dst").groupBy(F.col("src").alias("v"), "label").agg(F.sum(F.col("w") * F.col("share")).alias("s"))
        shared = votes.withColumn("share", F.round(F.col("s") / F.sum("s").over(by), 9)).withColumn("k", F.row_number().over(by.orderBy(F.desc("share"), "label")))
        kept = shared.where((F.col("k") == 1) | ((F.col("k") <= max_labels) & (F.col("share") >= least)))
        nxt = kept.select("v", "label", (F.col("share") / F.sum("share").over(by)).alias("share"))
        lone = state.join(nxt.select("v").distinct(), "v", "left_anti")
        out = materialise(nxt.unionByName(lone), "overlap")
        discard(state)
        state = out
    return state.groupBy("v").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("label", "share")))).alias("beliefs"))
