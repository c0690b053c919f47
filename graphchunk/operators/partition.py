"""Chunk assignment: every vertex gets one of C chunks.  Input vertices (v, deg); output (v, deg, chunk)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mix import mix
from ..plans.storage import discard, materialise
from .ordinals import with_prefix


def _long(x: int):
    return F.lit(x).cast("long")


def vertex_block(vertices: DataFrame, chunks: int) -> DataFrame:
    """Equal numbers of vertices, in id order."""
    n = vertices.agg(F.count(F.lit(1)).alias("_n"))
    placed = with_prefix(vertices, ["v"]).crossJoin(F.broadcast(n))
    return placed.select("v", "deg", F.floor(F.col("ord") * _long(chunks) / F.col("_n")).cast("int").alias("chunk"))


def edge_block(vertices: DataFrame, chunks: int) -> DataFrame:
    """Near-equal sums of degrees, in id order: the prefix sum of degrees decides.

    A chunk's load exceeds the mean by one vertex's degree at most.
    """
    total = vertices.agg(F.sum("deg").alias("_m"))
    placed = with_prefix(vertices, ["v"], "deg", "before").crossJoin(F.broadcast(total))
    share = F.floor(F.col("before") * _long(chunks) / F.col("_m")).cast("int")
    return placed.select("v", "deg", F.least(share, F.lit(chunks - 1)).alias("chunk"))


def random(vertices: DataFrame, chunks: int, seed: int = 0) -> DataFrame:
    """A hash of the vertex decides."""
    return vertices.select("v", "deg", (mix(F.col("v"), _long(seed)) % chunks).cast("int").alias("chunk"))


def from_table(vertices: DataFrame, assignment: DataFrame) -> DataFrame:
    """A given assignment (v, chunk), kept from an earlier run."""
    return vertices.join(assignment.select("v", F.col("chunk").cast("int").alias("chunk")), "v")


def volume(edges: DataFrame, placed: DataFrame) -> int:
    """Communication volume: over all vertices, the foreign chunks that hold a neighbour of theirs and so need their label."""
    ends = edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src").join(placed.select(F.col("v").alias("dst"), F.col("chunk").alias("home")), "dst")
    return ends.where("chunk <> home").select("chunk", "dst").distinct().count()


def volume_gains(edges: DataFrame, placed: DataFrame) -> DataFrame:
    """(v, there, n): by how much the communication volume falls if v alone moves to ``there``, a chunk of a neighbour of its.

    The volume has two parts that a move touches.  v's own label goes to every foreign chunk with a neighbour of v.  A neighbour's
    label goes to v's chunk: a copy is saved where v is the neighbour's only reader there, and one is added where none has read it yet.
    """
    home = placed.select(F.col("v").alias("u"), F.col("chunk").alias("home"))
    near = edges.join(placed.select(F.col("v").alias("dst"), F.col("chunk").alias("there")), "dst").groupBy(F.col("src").alias("v"), "there").agg(F.count(F.lit(1)).alias("k"))
    readers = near.select(F.col("v").alias("u"), "there", "k").unionByName(home.select("u", F.col("home").alias("there"), F.lit(0).cast("long").alias("k")))
    readers = materialise(readers.groupBy("u", "there").agg(F.sum("k").alias("k")).join(home, "u"), "readers")
    ends = edges.select(F.col("src").alias("v"), F.col("dst").alias("u")).join(placed.select("v", "chunk", "deg"), "v")
    at = ends.join(readers, "u")
    saved = at.where((F.col("there") == F.col("chunk")) & (F.col("k") == 1) & (F.col("home") != F.col("chunk"))).groupBy("v").agg(F.count(F.lit(1)).alias("saved"))
    known = at.groupBy("v", "there", "chunk", "deg").agg(F.count(F.lit(1)).alias("known"))
    own = near.join(placed.select("v", "chunk"), "v").where("there = chunk").select("v", F.lit(1).alias("inside"))
    wanted = known.join(near.select("v", "there"), ["v", "there"], "left_semi").where("there <> chunk").join(saved, "v", "left").join(own, "v", "left")
    # a neighbour's chunk becomes home (one copy less), the old one foreign if a neighbour stays there (one more)
    gain = F.coalesce("saved", F.lit(0)) - (F.col("deg") - F.col("known")) + 1 - F.coalesce("inside", F.lit(0))
    return wanted.select("v", "there", gain.cast("double").alias("n"))


def explicit(edges: DataFrame, vertices: DataFrame, chunks: int, tolerance: float = 0.05, rounds: int = 4, seed: int = 0, objective: str = "cut") -> DataFrame:
    """Balanced partition with few cut edges: label propagation over chunk numbers under limits for vertices and edges.

    Starts from edge blocks.  In each round half of the vertices (by hash) propose to move to the chunk that holds most of their
    neighbours (``objective="cut"``) or that saves most label copies (``"comm_volume"``, see :func:`volume_gains`); each chunk admits
    proposals in order of gain while its vertex and degree limits allow.
    """
    now = materialise(edge_block(vertices, chunks), "explicit")
    sums = vertices.agg(F.count(F.lit(1)), F.sum("deg")).first()
    most_v, most_e = (1 + tolerance) * sums[0] / chunks, (1 + tolerance) * (sums[1] or 0) / chunks
    for r in range(rounds):
        near = edges.join(now.select(F.col("v").alias("dst"), F.col("chunk").alias("there")), "dst").groupBy(F.col("src").alias("v"), "there").agg(F.sum("w").alias("n"))
        best = near.join(now, "v")
        here = F.max(F.when(F.col("there") == F.col("chunk"), F.col("n"))).alias("stay")
        if objective == "comm_volume":
            best = volume_gains(edges, now).join(now, "v")
            here = F.lit(0.0).alias("stay")
        best = best.groupBy("v").agg(F.max(F.struct("n", F.negate("there").alias("t"))).alias("b"), here, F.first("chunk").alias("chunk"), F.first("deg").alias("deg"))
        moves = best.select("v", "deg", "chunk", F.negate("b.t").alias("to"), (F.col("b.n") - F.coalesce("stay", F.lit(0.0))).alias("gain"))
        moves = moves.where((F.col("gain") > 0) & (F.col("to") != F.col("chunk")) & (mix(F.col("v"), _long(seed + 31 * r)) % 2 == r % 2))
        loads = now.groupBy(F.col("chunk").alias("to")).agg(F.count(F.lit(1)).alias("lv"), F.sum("deg").alias("le"))
        # proposals are ranked within buckets of their target, each bucket having its share of the spare room
        slices = 16
        rank = Window.partitionBy("to", "slice").orderBy(F.desc("gain"), "v")
        ranked = moves.withColumn("slice", mix(F.col("v"), _long(seed + 77 + r)) % slices).withColumn("av", F.row_number().over(rank)).withColumn("ae", F.sum("deg").over(rank))
        ok = ranked.join(F.broadcast(loads), "to").where((F.col("av") <= (F.lit(most_v) - F.col("lv")) / slices) & (F.col("ae") <= (F.lit(most_e) - F.col("le")) / slices))
        nxt = materialise(now.join(ok.select("v", "to"), "v", "left").select("v", "deg", F.coalesce("to", "chunk").cast("int").alias("chunk")), f"explicit-{r}")
        discard(now)
        now = nxt
    return now


def report(edges: DataFrame, placed: DataFrame) -> DataFrame:
    """(chunk, n_vertices, load, cut, halo) per chunk: its vertices, degree sum, edges that leave it, foreign neighbours."""
    ends = edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src").join(placed.select(F.col("v").alias("dst"), F.col("chunk").alias("other")), "dst")
    out = ends.where("chunk <> other").groupBy("chunk").agg(F.count(F.lit(1)).alias("cut"))
    halo = ends.where("chunk <> other").select("chunk", "dst").distinct().groupBy("chunk").agg(F.count(F.lit(1)).alias("halo"))
    sizes = placed.groupBy("chunk").agg(F.count(F.lit(1)).alias("n_vertices"), F.sum("deg").alias("load"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return sizes.join(out, "chunk", "left").join(halo, "chunk", "left").select("chunk", "n_vertices", "load", zero("cut"), zero("halo"))


STRATEGIES = {"vertex_block": vertex_block, "edge_block": edge_block, "random": random}


def assign(edges: DataFrame, vertices: DataFrame, chunks: int, strategy: str, seed: int = 0) -> DataFrame:
    if strategy == "explicit":
        return explicit(edges, vertices, chunks, seed=seed)
    return random(vertices, chunks, seed) if strategy == "random" else STRATEGIES[strategy](vertices, chunks)
