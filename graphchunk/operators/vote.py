"""One vote: count the neighbours' labels, choose the winner, apply it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.mix import mix


def _long(x: int) -> Column:
    return F.lit(x).cast("long")


def count_labels(edges: DataFrame, state: DataFrame, damp: DataFrame | None = None) -> DataFrame:
    """(v, label, cnt): weight of each label among a vertex's neighbours.  ``damp`` (label, factor) scales labels' votes."""
    votes = edges.join(state.select(F.col("v").alias("dst"), "label"), "dst")
    if damp is not None:
        votes = votes.join(damp, "label", "left").withColumn("w", F.col("w") * F.coalesce("factor", F.lit(1.0)))
    return votes.groupBy(F.col("src").alias("v"), "label").agg(F.sum("w").alias("cnt"))


def pick(counts: DataFrame, state: DataFrame, tie: str, seed: int, step: int) -> DataFrame:
    """(v, new): the label of largest weight.

    Ties: ``keep_hash`` keeps the present label if it is among the largest, else takes the one of least hash; ``redraw`` draws by
    hash every time; ``keep_min`` and ``keep_max`` take the smallest or largest label after the present one.
    """
    cur = counts.join(state.select("v", F.col("label").alias("cur")), "v")
    draw = _long(step * 7919 + seed)
    rank = {"keep_hash": -mix(F.col("label"), mix(F.col("v"), draw)), "redraw": -mix(F.col("label"), mix(F.col("v"), draw)), "keep_min": -F.col("label"), "keep_max": F.col("label")}[tie]
    keeps = F.lit(0) if tie == "redraw" else (F.col("label") == F.col("cur")).cast("int")
    key = F.struct("cnt", keeps.alias("k"), rank.alias("r"), (-F.col("label")).alias("l"))
    return cur.groupBy("v").agg(F.max(key).alias("best")).select("v", (-F.col("best.l")).alias("new"))


def apply(state: DataFrame, winners: DataFrame, clamp: Column | None = None, now: int = 0) -> DataFrame:
    """The state with the winners' labels; ``clamp`` marks vertices that keep theirs, ``since`` becomes ``now`` where a label changes."""
    new = F.coalesce("new", "label") if clamp is None else F.when(clamp, F.col("label")).otherwise(F.coalesce("new", "label"))
    changed = F.when(new != F.col("label"), F.lit(now)).otherwise(F.col("since")).alias("since") if "since" in state.columns else None
    names = [changed if c == "since" else c for c in state.columns if c != "label"]
    return state.join(winners, "v", "left").select(*names, new.alias("label"))


#: Most rows of a counted set of vertices that is broadcast.
SMALL = 131_072


@dataclass
class Recent:
    """Labels that have changed in pass ``first`` or later, ``bound`` at most; vertices without such a neighbour need not vote."""

    first: int
    bound: int

    def voters(self, voting: DataFrame, state: DataFrame, held: list[DataFrame]) -> DataFrame:
        """The edges of the vertices whose neighbours' labels have changed."""
        moved = state.where(F.col("since") >= self.first).select(F.col("v").alias("dst"))
        moved = F.broadcast(moved) if self.bound <= SMALL else moved
        active = voting.join(moved, "dst", "left_semi").select("src").distinct().persist(StorageLevel.MEMORY_AND_DISK)
        held.append(active)
        n = active.count()
        self.bound += n  # these can change in this sub-round
        return voting.join(F.broadcast(active) if n <= SMALL else active, "src", "left_semi")


def batch(v: Column, batches: int, seed: int, step: int) -> Column:
    """Sub-round of a vertex in local pass ``step``."""
    return mix(v, _long(step * 1009 + seed)) % batches


def one_pass(
    edges: DataFrame, own: DataFrame, others: DataFrame | None, order: str, batches: int, tie: str, seed: int, step: int, damp: DataFrame | None = None, clamp: Column | None = None,
    pinned: list[DataFrame] | None = None, recent: Recent | None = None, now: int = 0, held: list[DataFrame] | None = None,
) -> DataFrame:
    """The new rows of ``own`` after each of its vertices has voted once, in sub-rounds that see the labels of those before.

    ``edges`` are the rows of own's vertices; ``others`` has the labels of vertices that do not vote.  ``order``: ``sync`` (one
    sub-round), ``batches`` (by hash) or ``sides`` (even, then odd vertices).  Counters are held in memory if ``pinned`` is a list.
    Winners of a sub-round are computed once and put into ``held``, for the caller to release after it has written the rows.  With
    ``recent`` (``own`` and ``others`` then have ``since``) only vertices vote whose neighbours' labels have changed; this is for ties that
    keep the present label, where all others would keep theirs.
    """
    rounds = 1 if order == "sync" else (2 if order == "sides" else batches)
    for b in range(rounds):
        part = {"sync": F.lit(True), "sides": F.col("src") % 2 == b, "batches": batch(F.col("src"), batches, seed, step) == b}[order]
        voting = edges if rounds == 1 else edges.where(part)
        names = ["v", "label"] + (["since"] if recent is not None else [])
        seen = own.select(*names) if others is None else own.select(*names).unionByName(others.select(*names))
        if recent is not None:
            voting = recent.voters(voting, seen, held)
        counts = count_labels(voting, seen, damp)
        if pinned is not None:
            counts = counts.persist(StorageLevel.MEMORY_AND_DISK)
            pinned.append(counts)
        winners = pick(counts, own, tie, seed, step)
        if held is not None and (rounds > 1 or recent is not None):
            winners = winners.persist(StorageLevel.MEMORY_AND_DISK)
            held.append(winners)
        own = apply(own, winners, clamp, now)
    return own
