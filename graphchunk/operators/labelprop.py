"""Label propagation over DataFrames: unchunked baseline, chunked with sequential sweeps, and chunked with concurrent chunks.

*Sequential*: chunks are visited in turn; a chunk's edges are one partition of the stored graph, so that only they are read, and up to
``local_cap`` passes run before the next chunk.  Labels are stored by chunk too, and a pass rewrites those of its chunk only; what it
counts is observed while it writes.  A placement says what executor memory holds during a visit, and whether the next chunk is
brought there meanwhile; it never changes a label.

*Concurrent*: half of the chunks, drawn anew in every sweep, run their passes in one job against labels frozen at its start; the other
half follows.  If all chunks ran at once, neighbours in different chunks would keep swapping labels.  Adjacency stays where it is; each
half sweep moves only the labels that its chunks read.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.mix import mix, mix_np
from ..plans import memory, overlap
from ..plans.chunktables import ChunkTables
from ..plans.storage import discard, materialise
from . import kernels, partition, quality, vote


@dataclass
class Config:
    chunks: int = 1
    local_cap: int | None = 1
    strategy: str = "edge_block"
    schedule: str = "sequential"
    order: str = "batches"
    batches: int = 4
    tie: str = "keep_hash"
    seed: int = 0
    max_iter: int = 100
    measure: bool = False
    chunk_order: str = "fixed"  # or shuffled: another order of the chunks in every sweep
    placement: memory.Placement = field(default_factory=memory.Placement.slow)


@dataclass
class Result:
    labels: DataFrame
    status: str
    ledger: list[dict] = field(default_factory=list)
    visits: list[dict] = field(default_factory=list)


def init(vertices: DataFrame, seeds: DataFrame | None = None) -> DataFrame:
    """Every vertex starts with its own id, or with its seed label (v, label)."""
    own = vertices.select("v", "chunk", F.col("v").alias("label"))
    if seeds is None:
        return own.select("v", "chunk", "label", F.lit(False).alias("seeded"))
    given = seeds.select("v", F.col("label").alias("given"))
    return own.join(given, "v", "left").select("v", "chunk", F.coalesce("given", "label").alias("label"), F.col("given").isNotNull().alias("seeded"))


def measures() -> dict:
    """What every write of labels observes: a checksum of the labels and the number of changed ones."""
    return {"sum": F.sum(mix(F.col("v"), F.col("label") % F.lit(1 << 30)).cast("decimal(38,0)")), "updates": F.sum(F.when(F.col("label") != F.col("was"), 1).otherwise(0))}


#: The chunk of vertices that vote in every visit.
HUBS = -1

#: A pass looks for the vertices that need to vote if less than this part of all labels has changed since the chunk's last one.
FEW = 16


def turn(chunks: list[int], how: str, sweep: int, seed: int) -> list[int]:
    """The order in which a sweep visits the chunks."""
    return chunks if how == "fixed" else [c for _, c in sorted((int(mix_np(c, sweep + seed)), c) for c in chunks)]


def run(
    edges: DataFrame, config: Config = Config(), placed: DataFrame | None = None, seeds: DataFrame | None = None, clamp: bool = False, hubs: DataFrame | None = None,
    stop: Callable[[list[dict]], bool] | None = None, damp: Callable[[DataFrame], DataFrame] | None = None, start: DataFrame | None = None,
) -> Result:
    """Labels (v, label), why the run ended, a ledger row per sweep and one per visit of a chunk.

    ``hubs`` (v) are central vertices that vote in every chunk's pass.  ``damp(state)`` gives factors (label, factor).  ``clamp`` fixes
    seeded vertices.  The baseline is one chunk with one local pass.  Chunks without vertices are not visited.
    """
    c = config
    if placed is None:
        from ..sources.graphs import vertices

        placed = partition.assign(edges, vertices(edges), c.chunks, c.strategy, c.seed)
    placed = materialise(placed.select("v", "chunk"), "placed")
    if c.schedule == "concurrent":
        if hubs is not None or damp is not None:
            raise ValueError("the concurrent schedule has neither hubs nor damping")
        return concurrent(edges, placed, c, seeds, clamp, stop, start)
    if hubs is not None:
        marked = hubs.select("v", F.lit(HUBS).alias("hub")).distinct()
        placed = materialise(placed.join(marked, "v", "left").select("v", F.coalesce("hub", "chunk").alias("chunk")), "placed")
    stored = materialise(edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src").repartition("chunk", "src").sortWithinPartitions("src"), "graph", ["chunk"])
    state = init(placed, seeds if seeds is not None else start)
    if start is not None and seeds is None:
        state = state.withColumn("seeded", F.lit(False))
    tables = ChunkTables(state.withColumns({"was": F.col("label"), "since": F.lit(0)}), "labels", **measures())
    visit = _Visits(tables, stored, edges, placed, c, F.col("seeded") if clamp else None, damp, hubs is not None)
    out = Result(placed, "max_iter")
    seen: set = set()
    order = [x for x in tables.chunks if x != HUBS] or tables.chunks
    try:
        for sweep in range(c.max_iter):
            rows = visit.sweep(sweep, turn(order, c.chunk_order, sweep, c.seed), sweep + 1 < c.max_iter)
            out.visits += rows
            row = {"sweep": sweep, "updates": sum(r["updates"] for r in rows), "local_iters": sum(r["local_iters"] for r in rows)}
            row |= {"copy_s": sum(r["copy_s"] for r in rows), "work_s": sum(r["work_s"] for r in rows)}
            if c.measure or stop is not None:
                q = quality.modularity(edges, tables.read().select("v", "label")).first()
                row |= {"q": float(q["q"]), "labels": int(q["communities"])}
            out.ledger.append(row)
            total = tables.total("sum")
            if not row["updates"]:
                out.status = "converged"
            elif total in seen:
                out.status = "cycled"
            elif stop is not None and stop(out.ledger):
                out.status = "stopped"
            else:
                seen.add(total)
                continue
            break
    finally:
        visit.close()
    discard(stored)
    out.labels = tables.read().select("v", "label")
    return out


class _Visits:
    """Visits of chunks under a placement."""

    def __init__(self, tables: ChunkTables, stored: DataFrame, edges: DataFrame, placed: DataFrame, c: Config, clamp, damp, hubs: bool):
        self.tables, self.c, self.clamp, self.damp, self.hubs, self.place = tables, c, clamp, damp, hubs, c.placement
        self.stored = stored.persist(StorageLevel.MEMORY_AND_DISK) if self.place.mode == "cache" else stored
        self.cached = self.place.mode == "cache"
        self.reads = materialise(routes(edges, placed), "routes", ["chunk"]) if self.place.halo else None
        self.pipe = None
        self.now, self.last, self.moved = 0, {}, []  # number of the pass, of each chunk's last pass; how many labels each pass changed
        self.n = sum(r["n"] for r in tables.seen.values())

    def recent(self, chunk: int) -> vote.Recent | None:
        """What has changed since the chunk's last pass began, if few vertices need to vote for that and all others would keep their labels."""
        if chunk not in self.last or self.hubs or self.damp is not None or self.c.tie == "redraw":
            return None
        bound = sum(self.moved[self.last[chunk] - 1 :])
        return vote.Recent(self.last[chunk], bound) if bound * FEW < self.n else None

    def fetch(self, chunk: int) -> DataFrame:
        """A chunk's edges, those of the hubs included."""
        return self.stored.where(F.col("chunk").isin([chunk, HUBS]) if self.hubs else F.col("chunk") == chunk).select("src", "dst", "w")

    def sweep(self, sweep: int, order: list[int], more: bool) -> list[dict]:
        spark = self.tables.spark
        if self.place.overlap:
            if self.pipe is None:
                self.pipe = overlap.Pipeline(spark, self.fetch, None, len(order))
            self.pipe.order, self.pipe.work = order, lambda at, held: self.work(sweep, order[at], held)
            rows = self.pipe.sweep(more)
            for r, t in zip(rows, self.pipe.times):
                r |= t
            return rows
        out = []
        for chunk in order:
            held, began = self.fetch(chunk), time.time()
            if self.place.chunk_graph and not self.cached:
                held = held.persist(StorageLevel.MEMORY_AND_DISK)
                held.count()
            copy_s, began = time.time() - began, time.time()
            out.append(self.work(sweep, chunk, held) | {"copy_s": copy_s, "work_s": time.time() - began})
            out[-1]["work_s"] = time.time() - began
            if self.place.chunk_graph and not self.cached:
                held.unpersist()
        return out

    def work(self, sweep: int, chunk: int, rows: DataFrame) -> dict:
        """Up to ``local_cap`` passes over one chunk."""
        c, cap = self.c, self.c.local_cap or 10_000
        mine = [chunk, HUBS] if self.hubs and HUBS in self.tables.paths and chunk != HUBS else [chunk]
        others = self.tables.read([x for x in self.tables.paths if x not in mine]).select("v", "label", "since") if len(self.tables.paths) > len(mine) else None
        if others is not None and self.reads is not None:
            others = others.join(self.reads.where(F.col("chunk").isin(mine)).select(F.col("u").alias("v")).distinct(), "v", "left_semi")
        if others is not None and self.place.labels:
            others = others.persist(StorageLevel.MEMORY_AND_DISK)
        updates, passes = 0, 0
        for k in range(cap):
            step = (sweep * c.chunks + max(chunk, 0)) * cap + k
            own = self.tables.read(mine).withColumn("was", F.col("label"))
            if self.place.labels:
                own = own.persist(StorageLevel.MEMORY_AND_DISK)
            pinned, kept = [] if self.place.counters else None, []
            factors = self.damp(self.tables.read()) if self.damp else None
            recent = self.recent(chunk)
            self.now += 1
            self.last[chunk] = self.now
            if recent is not None and not recent.bound:  # no label that the chunk reads has changed: its pass would change none
                self.moved.append(0)
                passes += 1
                if self.place.labels:
                    own.unpersist()
                break
            new = vote.one_pass(rows, own, others, c.order, c.batches, c.tie, c.seed, step, factors, self.clamp, pinned, recent, self.now, kept)
            if len(mine) > 1:
                new = materialise(new, "labels-hubs")  # written before either of its two tables is replaced
            moved = sum(int(self.tables.write(x, new.where(F.col("chunk") == x) if len(mine) > 1 else new)["updates"] or 0) for x in mine)
            self.moved.append(moved)
            for held in [*(pinned or []), *kept, *([own] if self.place.labels else [])]:
                held.unpersist()
            if len(mine) > 1:
                discard(new)
            updates, passes = updates + moved, passes + 1
            if not moved:
                break
        if others is not None and self.place.labels:
            others.unpersist()
        return {"sweep": sweep, "chunk": chunk, "updates": updates, "local_iters": passes, "copy_s": 0.0, "work_s": 0.0}

    def close(self) -> None:
        if self.pipe is not None:
            self.pipe.close()
        if self.cached:
            self.stored.unpersist()


def baseline(edges: DataFrame, max_iter: int = 100, **options) -> Result:
    """Unchunked label propagation: one chunk that holds every vertex, one pass per sweep."""
    return run(edges, Config(chunks=1, local_cap=1, strategy="random", max_iter=max_iter, **options))


def routes(edges: DataFrame, placed: DataFrame) -> DataFrame:
    """(chunk, u): vertices whose labels a chunk reads, its own included.  Its size is the communication volume."""
    return edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src").select("chunk", F.col("dst").alias("u")).union(placed.select("chunk", F.col("v").alias("u"))).distinct()


def slots(spark: SparkSession, chunks: int) -> list[int]:
    """For each chunk a number whose hash sends it to the partition with the chunk's number, so that every task gets one chunk."""
    drawn = spark.range(40 * chunks + 200).select("id", F.pmod(F.hash(F.col("id").cast("int")), F.lit(chunks)).alias("part"))
    found = {r["part"]: r["id"] for r in drawn.groupBy("part").agg(F.min("id").alias("id")).collect()}  # one row per chunk
    return [int(found.get(c, c)) for c in range(chunks)]


def half(chunk: np.ndarray | int, sweep: int) -> np.ndarray | int:
    """The half of a sweep (0 or 1) in which a chunk works."""
    return mix_np(chunk, sweep + 1) % 2


def _chunk_work(c: Config, sweep: int, clamp: bool):
    """One chunk's local passes: a cogroup function of (its adjacency, the labels that it reads)."""
    cap = c.local_cap or 10_000

    def work(key: tuple, rows: pa.Table, halo: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return pa.table({"v": pa.array([], pa.int64()), "label": pa.array([], pa.int64()), "was": pa.array([], pa.int64()), "passes": pa.array([], pa.int32())})
        chunk = rows.column("chunk")[0].as_py()
        ids, labels, fixed = halo.column("u").to_numpy(), halo.column("label").to_numpy(), halo.column("seeded").to_numpy()
        order = np.argsort(ids)
        ids, labels, fixed = ids[order], labels[order], fixed[order]
        src = rows.column("src").to_numpy()
        g = kernels.Csr.of(src, rows.column("dst").to_numpy(), rows.column("w").to_numpy(), ids)
        at, was, passes = np.flatnonzero(g.degree()), labels.copy(), 0
        at = at[~fixed[at]] if clamp else at
        for k in range(cap):
            passes += 1
            if not kernels.local_pass(g, labels, at, c.order, c.batches, c.tie, c.seed, (sweep * c.chunks + chunk) * cap + k):
                break
        return pa.table({"v": ids[at], "label": labels[at], "was": was[at], "passes": np.full(len(at), passes, np.int32)})

    return work


def concurrent(edges: DataFrame, placed: DataFrame, c: Config, seeds: DataFrame | None = None, clamp: bool = False, stop=None, start: DataFrame | None = None) -> Result:
    """Half of the chunks at once, then the others; a chunk's adjacency must fit one task (choose ``chunks`` so).

    Vertices without edges keep their label.  The run has converged when neither half changes a label.
    """
    spark = edges.sparkSession
    slot_of = F.element_at(F.array(*[F.lit(x) for x in slots(spark, c.chunks)]), F.col("chunk") + 1)
    with_slot = placed.withColumn("slot", slot_of)
    own = edges.join(with_slot.select(F.col("v").alias("src"), "chunk", "slot"), "src").select("slot", "chunk", "src", "dst", "w")
    adjacency = own.repartition(c.chunks, "slot").sortWithinPartitions("slot", "src", "dst").persist(StorageLevel.MEMORY_AND_DISK)
    reads = routes(edges, placed).withColumn("slot", slot_of).repartition("u").persist(StorageLevel.MEMORY_AND_DISK)
    given = init(placed, seeds if seeds is not None else start)
    given = given if seeds is not None else given.withColumn("seeded", F.lit(False))
    state = materialise(given.withColumns({"was": F.col("label"), "passes": F.lit(0)}), "labels")
    out = Result(state, "max_iter")
    chunks = np.arange(c.chunks)
    try:
        for sweep in range(c.max_iter):
            updates, passes, ghosts = 0, 0, 0
            for side in (0, 1):
                now = chunks[half(chunks, sweep) == side].tolist()
                if not now:
                    continue
                active = F.col("chunk").isin(now)
                sent = reads.where(active).join(state.select(F.col("v").alias("u"), "label", "seeded"), "u").select("slot", "u", "label", "seeded").repartition(c.chunks, "slot")
                moved = adjacency.where(active).groupBy("slot").cogroup(sent.groupBy("slot")).applyInArrow(_chunk_work(c, sweep, clamp), "v long, label long, was long, passes int")
                moved = moved.select("v", F.col("label").alias("new"), F.col("passes").alias("done"))
                new = F.coalesce("new", "label")
                joined = state.select("v", "chunk", "label", "seeded").join(moved, "v", "left").select("v", "chunk", new.alias("label"), "seeded", F.col("label").alias("was"), F.coalesce("done", F.lit(0)).alias("passes"))
                seen = Observation()
                nxt = materialise(joined.observe(seen, F.sum((F.col("label") != F.col("was")).cast("long")).alias("updates"), F.max("passes").alias("passes")), "labels")
                updates, passes = updates + int(seen.get["updates"] or 0), max(passes, int(seen.get["passes"] or 0))
                if c.measure:
                    ghosts += reads.join(nxt.where("label <> was").select(F.col("v").alias("u"), F.col("chunk").alias("home")), "u").where("chunk <> home").count()
                discard(state)
                state = nxt
            row = {"sweep": sweep, "updates": updates, "local_iters": passes}
            if c.measure:
                row["ghosts"] = ghosts
            if c.measure or stop is not None:
                q = quality.modularity(edges, state).first()
                row |= {"q": float(q["q"]), "labels": int(q["communities"])}
            out.ledger.append(row)
            if not updates:
                out.status = "converged"
                break
            if stop is not None and stop(out.ledger):
                out.status = "stopped"
                break
    finally:
        adjacency.unpersist()
        reads.unpersist()
    out.labels = state.select("v", "label")
    return out


def certificate(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """(violations): vertices whose label is not among their neighbours' most frequent ones; 0 for a converged labelling."""
    counts = vote.count_labels(edges, labels)
    best = counts.groupBy("v").agg(F.max("cnt").alias("most"))
    own = labels.join(counts, ["v", "label"], "left").join(best, "v")
    return own.agg(F.sum(F.when(F.coalesce("cnt", F.lit(0.0)) < F.col("most"), 1).otherwise(0)).cast("long").alias("violations"))
