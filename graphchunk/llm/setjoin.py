"""Exact similarity join of sets of 64-bit hashes: which pairs have a Jaccard similarity of 4/5 at least.

Two sets of n and m elements are that similar if they share 4 (n + m) / 9 of them.  All sets are put into one order, rare elements
first; of two similar sets the first element that they share stands in both of their *prefixes*, and from there on both have enough
elements left.  Sets are therefore filed under the elements of their prefixes, and only sets that meet under a key are candidates.

A set's *signature* holds the parity of its elements in each of ``PARITIES`` cells.  Signatures differ in no more cells than the sets
differ in elements, so two sets that may differ in 1/9 (n + m) elements only are no candidates if their signatures differ in more.

Classes (components of all links) are what is asked for, so pairs that a class already unites are not formed.  First each set is paired
with the smallest one under its key that it may be linked to.  Where the classes of the links found so leave a key's sets apart, the
sets with candidates across classes are sent to one task per group of them, which compares them there: what leaves the task is a forest of the
links, never more rows than came in.  Keys with the same group are one.  Keys with more than ``MOST`` sets, or ``HELD`` elements, are cut
into blocks: at first each block has the key's smallest set too, then blocks are compared with each other.  Every candidate is decided by
counting the two sets' common elements.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from ..plans.skew import LEAST, salted_join
from ..plans.storage import discard, materialise
from .substring_dedup import bitset, marked
from .wordbytes import joined

U = np.uint64
#: Cells in which elements are counted to put rare ones first; bounds what is collected and sent, not what is found.
CELLS = 1 << 21
#: Sets of a key that one task compares with each other.
MOST = 20_000
#: Elements of a key's sets that one task holds.
HELD = 1 << 21
#: Cells of a signature, and of the wider one of sets that the first leaves in doubt (mostly large ones).
PARITIES, WIDE = 1 << 11, 1 << 14
SLICES = 2
KEYS = "key long, n long, node long, rest long"
LABELLED = KEYS + ", label long"


def _cell(hashes: np.ndarray) -> np.ndarray:
    return (hashes & (CELLS - 1)).astype(np.int64)


def _sets(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    lists = batch.column("shingles")
    flat, ends = lists.values.to_numpy(), lists.offsets.to_numpy()
    for i, node in enumerate(batch.column("node").to_pylist()):
        yield node, flat[ends[i] : ends[i + 1]]


class Crowd:
    """Counts elements by cell within a task."""

    def __init__(self):
        self.counts = np.zeros(CELLS, np.int64)

    def add(self, hashes: np.ndarray) -> None:
        np.add.at(self.counts, _cell(hashes.view(np.int64)), 1)

    def crowded(self) -> tuple[np.ndarray, np.ndarray]:
        """(cells, counts) of the cells well above the task's mean."""
        found = np.flatnonzero(self.counts >= 4 + 2 * self.counts.mean())
        return found.astype(np.int32), self.counts[found]


def ranks_of(reports: DataFrame) -> np.ndarray:
    """Per cell four times the binary logarithm of the number of elements that fall into it, 0 for cells that are not crowded.

    ``reports`` has cells and counts, a row per task.  The order of elements need only be the same for all sets to find every pair.
    """
    each = reports.select(F.explode(F.arrays_zip("cells", "counts")).alias("x")).groupBy(F.col("x.cells").alias("cell")).agg(F.sum("x.counts").alias("n"))
    table = each.select("cell", F.round(4 * F.log2("n")).cast("short").alias("rank")).toArrow()  # at most CELLS rows
    out = np.zeros(CELLS, np.uint8)
    out[table.column("cell").to_numpy()] = table.column("rank").to_numpy()
    return out


def prefixes(texts: DataFrame, sets: Callable[[pa.RecordBatch], Iterator[tuple[int, np.ndarray]]], ranks: np.ndarray) -> DataFrame:
    """(key, n, node, rest): the elements of each set's prefix; ``rest`` counts the elements from this one on.

    ``sets`` makes a batch of (node, text) into nodes and sets, so that whole sets never leave a worker.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, ns, nodes, rests = [], [], [], []
            for node, hashes in sets(batch):
                n = len(hashes)
                if n:
                    first = hashes[np.lexsort((hashes, ranks[_cell(hashes)]))[: n - -(-4 * n // 5) + 1]]
                    keys.append(first)
                    ns.append(np.full(len(first), n))
                    nodes.append(np.full(len(first), node))
                    rests.append(n - np.arange(len(first)))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (keys, ns, nodes, rests)], names=["key", "n", "node", "rest"])

    return texts.select("node", "text").mapInArrow(run, KEYS)


def signature(hashes: np.ndarray, cells: int = PARITIES) -> bytes:
    """Parity of the number of elements in each of ``cells`` cells, a power of two."""
    at = (hashes.view(U) >> U(65 - cells.bit_length())).astype(np.int64)
    return np.packbits((np.bincount(at, minlength=cells) & 1).astype(np.uint8)).tobytes()


def wide_signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array([signature(hashes, WIDE) for _, hashes in _sets(batch)], pa.binary())], names=["node", "sig"])


def _whole_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
    """Rows sorted by their first column as tables that break between keys only: (numbers, and signatures or sets where there are any)."""
    held: list[tuple[np.ndarray, ...]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        numbers, more = [c for c in batch.columns if pa.types.is_integer(c.type)], ()
        if "sig" in batch.schema.names:
            more = (np.frombuffer(b"".join(batch.column("sig").to_pylist()), U).reshape(batch.num_rows, -1),)
        elif "shingles" in batch.schema.names:
            sets = np.empty(batch.num_rows, object)
            sets[:] = [hashes for _, hashes in _sets(batch)]
            more = (sets,)
        parts = (np.stack([c.to_numpy() for c in numbers], axis=1), *more)
        table = parts[0]
        cut = np.searchsorted(table[:, 0], table[-1, 0])
        if cut or (held and held[-1][0][-1, 0] != table[0, 0]):
            yield tuple(map(np.concatenate, zip(*held, tuple(x[:cut] for x in parts))))
            held = []
        held.append(tuple(x[cut:] for x in parts))
    if held:
        yield tuple(map(np.concatenate, zip(*held)))


def _several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by key and node, those whose key has another node; one row is held back, however many a key has."""
    last, met = None, False
    for batch in batches:
        table = np.stack([c.to_numpy() for c in batch.columns], axis=1)
        table = table if last is None else np.concatenate([last, table])
        if not len(table):
            continue
        new = np.append(True, (table[1:, [0, 2]] != table[:-1, [0, 2]]).any(1))
        table = table[new]
        same = table[1:, 0] == table[:-1, 0]
        with_next, with_previous = np.append(same, False), np.append(met, same)
        last, met = table[-1:], bool(with_previous[-1])
        out = table[:-1][(with_next | with_previous)[:-1]]
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in out.T], names=["key", "n", "node", "rest"])
    if last is not None and met:
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in last.T], names=["key", "n", "node", "rest"])


def _may_link(t: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Can rows a and b still be similar if this is the first element that they share?  Columns: key, n, node, rest, label."""
    return 9 * np.minimum(t[a, 3], t[b, 3]) >= 4 * (t[a, 1] + t[b, 1])


def _pairs(a: list[np.ndarray], b: list[np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], names=["a", "b"])


def _alike(t: np.ndarray, sigs: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Are the signatures of rows a and b near enough for their sets to be similar?"""
    return 9 * np.bitwise_count(sigs[a] ^ sigs[b]).sum(1, dtype=np.int64) <= t[a, 1] + t[b, 1]


def _order(table: np.ndarray) -> np.ndarray:
    """Positions by key, size and node, without repeated rows and without keys whose rows have one label."""
    at = np.lexsort((table[:, 2], table[:, 1], table[:, 0]))
    t = table[at]
    new = np.append(True, (t[1:, [0, 2]] != t[:-1, [0, 2]]).any(1))
    at, t = at[new], t[new]
    first = np.flatnonzero(np.append(True, t[1:, 0] != t[:-1, 0]))
    apart = np.minimum.reduceat(t[:, 4], first) != np.maximum.reduceat(t[:, 4], first)
    return at[np.repeat(apart, np.diff(np.append(first, len(t))))]


def _least_partners(batches: Iterator[pa.RecordBatch], rounds: int = 32) -> Iterator[pa.RecordBatch]:
    """Pairs of sets with the smallest set of their key that they may be linked to; a set leaves its key with its first partner."""
    for table, sigs in _whole_keys(batches):
        at = _order(table)
        t, sigs = table[at], sigs[at]
        alive = np.arange(len(t))
        for _ in range(rounds):
            if len(alive) < 2:
                break
            head = np.append(True, t[alive[1:], 0] != t[alive[:-1], 0])
            first = np.flatnonzero(head)
            pivot = np.repeat(alive[first], np.diff(np.append(first, len(alive))))
            same = t[pivot, 4] == t[alive, 4]
            near = ~head & ~same & _may_link(t, pivot, alive)
            near[near] = _alike(t, sigs, pivot[near], alive[near])
            if near.any():
                yield _pairs([t[pivot[near], 2]], [t[alive[near], 2]])
            alive = alive[~head & ~same & ~near]


def _across(t: np.ndarray, sigs: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions (a, b) of all of a key's ordered rows that may be linked and have different labels."""
    if not len(t):
        return
    size = np.diff(np.append(np.flatnonzero(np.append(True, t[1:, 0] != t[:-1, 0])), len(t)))
    after = np.repeat(size, size) - 1 - (np.arange(len(t)) - np.repeat(np.cumsum(size) - size, size))
    at, step = np.arange(len(t)), 1
    while True:
        at = at[after[at] >= step]
        # sizes rise within a key: whoever is out of reach now stays so
        at = at[5 * t[at, 1] >= 4 * t[at + step, 1]]
        if not len(at):
            return
        near = at[(t[at, 4] != t[at + step, 4]) & _may_link(t, at, at + step)]
        if sigs is not None:
            near = near[_alike(t, sigs, near, near + step)]
        yield near, near + step
        step += 1


def _cross_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The nodes of all pairs of :func:`_across`."""
    for (table,) in _whole_keys(batches):
        t = table[_order(table)]
        for a, b in _across(t):
            yield _pairs([t[a, 2]], [t[b, 2]])


def _meeting(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows of sets that have a candidate with another label under their key."""
    for (table,) in _whole_keys(batches):
        t = table[_order(table)]
        met = np.zeros(len(t), bool)
        for a, b in _across(t):
            met[a] = met[b] = True
        yield _rows(t[met])


def _rows(t: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in t.T], names=["key", "n", "node", "rest", "label"])


def _roots(n: int, pairs: Iterator[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """The smallest position that each of n positions reaches over the pairs."""
    root = np.arange(n)
    for a, b in pairs:
        while (apart := root[a] != root[b]).any():
            lo, hi = np.minimum(root[a], root[b])[apart], np.maximum(root[a], root[b])[apart]
            np.minimum.at(root, hi, lo)
            while not np.array_equal(up := root[root], root):
                root = up
    return root


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows of sets that have a candidate by signature, under a hash of the nodes that candidates join to one group.

    A group's sets are compared with each other wherever they have met, so rest is n.
    """
    for table, sigs in _whole_keys(batches):
        at = _order(table)
        t = table[at]
        root = _roots(len(t), _across(t, sigs[at]))
        at = np.lexsort((t[:, 2], root))
        many = np.bincount(root, minlength=len(t))[root[at]] > 1
        t, root = t[at][many], root[at][many]
        if not len(t):
            continue
        first = np.flatnonzero(np.append(True, root[1:] != root[:-1]))
        size = np.diff(np.append(first, len(t)))
        name = np.zeros(len(first), U)
        for step in range(size.max()):
            longer = np.flatnonzero(size > step)
            name[longer] = joined(name[longer], t[first[longer] + step, 2].view(U))
        t[:, 0], t[:, 3] = np.repeat(name, size).view(np.int64), t[:, 1]
        yield _rows(t)


def _similar(x: np.ndarray, y: np.ndarray) -> bool:
    return 9 * len(np.intersect1d(x, y, assume_unique=True)) >= 4 * (len(x) + len(y))


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links (a, b) between a group's sets, decided on the sets, that join the labels which all links join; a pair that is joined by then is left out."""
    root: dict[int, int] = {}

    def find(label: int) -> int:
        while (up := root.setdefault(label, label)) != label:
            root[label] = root.setdefault(up, up)
            label = up
        return label

    for table, sets in _whole_keys(batches):
        at = _order(table)
        t, sets = table[at], sets[at]
        sigs = np.frombuffer(b"".join(signature(x, WIDE) for x in sets), U).reshape(len(t), -1)
        a_out, b_out = [], []
        for a, b in _across(t, sigs):
            for i, j in zip(a.tolist(), b.tolist()):
                x, y = find(int(t[i, 4])), find(int(t[j, 4]))
                if x != y and _similar(sets[i], sets[j]):
                    root[y] = x
                    a_out.append(t[i, 2])
                    b_out.append(t[j, 2])
        if a_out:
            yield _pairs([np.array(a_out, np.int64)], [np.array(b_out, np.int64)])


def sets_of(nodes: DataFrame, texts: DataFrame, first: DataFrame, hashed: Callable[[DataFrame], DataFrame], label: str) -> DataFrame:
    """(node, shingles) of ``nodes``: only their texts are hashed and sent.

    ``texts`` has uid, node and text, ``first`` (node, uid) the row that stands for a node; ``hashed`` turns (node, text) into
    (node, shingles).
    """
    wanted = nodes.distinct().join(first, "node").select(F.col("uid").alias("doc"), F.lit(0).cast("long").alias("th"))
    wanted = materialise(wanted, f"{label}-wanted")
    rows = texts.select(F.col("uid").alias("doc"), F.lit(0).cast("long").alias("th"), "node", "text")
    chosen = marked(rows, bitset(wanted), True).join(wanted, ["doc", "th"], "left_semi").select("node", "text")
    sets = materialise(hashed(chosen), f"{label}-sets")
    discard(wanted)
    return sets


def similar_pairs(pairs: DataFrame, texts: DataFrame, first: DataFrame, hashed: Callable[[DataFrame], DataFrame], label: str) -> DataFrame:
    """The pairs (a, b) of nodes whose sets have a Jaccard similarity of 4/5 at least, counted on the sets.

    ``pairs`` are distinct; the others as in :func:`sets_of`.  The pairs are decided in SLICES parts by b, so that the sets on their way
    take a part of the disk only.
    """
    sets = sets_of(pairs.select(F.explode(F.array("a", "b")).alias("node")), texts, first, hashed, label)
    slice_of = F.pmod(F.xxhash64("b"), F.lit(SLICES))
    # a set may stand in very many pairs of a slice (the smallest one of a large class): only then are its rows dealt out
    ends = pairs.select(slice_of.alias("part"), F.explode(F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("a", "b"))).alias("side", "node"))
    heavy = materialise(ends.groupBy("part", "side", "node").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") >= LEAST), f"{label}-heavy")
    none = heavy.isEmpty()
    out = None
    for part in range(SLICES):
        of = lambda side, name: sets.select(F.col("node").alias(side), F.col("shingles").alias(name))
        weights = lambda side: heavy.where((F.col("part") == part) & (F.col("side") == side)).select(F.col("node").alias(side), "_n")
        both = pairs.where(slice_of == part)
        for side, name, other in (("a", "x", "b"), ("b", "y", "a")):
            table = of(side, name) if side == "a" else of(side, name).where(slice_of == part)
            both = both.join(table, side) if none else salted_join(both, table, [side], "_n", [other], weights=weights(side))
        found = materialise(both.where(9 * F.size(F.array_intersect("x", "y")) >= 4 * (F.size("x") + F.size("y"))).select("a", "b"), label)
        out = found if out is None else out.unionByName(found)
    discard(sets, heavy)
    return out


def distinct_pairs(pairs: DataFrame, label: str) -> DataFrame:
    return materialise(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), f"{label}-pairs")


def _dealt(rows: DataFrame, hot: DataFrame, across: bool) -> DataFrame:
    """Rows of the keys in ``hot`` (key, _n, pivot) under keys of their blocks; with ``across`` under those of all pairs of blocks."""
    if hot.isEmpty():
        return rows
    columns = rows.columns
    j = salted_join(rows, hot, ["key"], "_n", ["node"], "left")
    own = F.pmod(F.xxhash64("node"), F.col("blocks"))
    if across:
        other = F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)
        parts = F.transform(other, lambda o: F.xxhash64("key", F.least(own, o), F.greatest(own, o)))
    else:
        parts = F.array(F.xxhash64("key", own))
    split = j.withColumn("key", F.explode(F.when(F.col("blocks").isNull(), F.array("key")).otherwise(parts))).select(*columns)
    if across:
        return split
    pivots = hot.select("key", "pivot", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("own"))
    return split.unionByName(pivots.select(F.xxhash64("key", "own").alias("key"), "pivot.*"))


def classes(texts: DataFrame, first: DataFrame, hashed: Callable[[DataFrame], DataFrame], sets: Callable, sigs: DataFrame, ranks: np.ndarray, candidates: DataFrame) -> DataFrame:
    """(node, label) of the nodes that are linked to others: the classes of all similar pairs.

    ``texts``, ``first`` and ``hashed`` as in :func:`sets_of`, ``sets`` as in :func:`prefixes`; equal sets are one node.  ``sigs`` has node and sig, ``candidates`` pairs
    (a, b) that are likely to be links.
    """

    def components(found: DataFrame) -> DataFrame:
        return materialise(connected_components(found.select(F.col("a").alias("src"), F.col("b").alias("dst"))).withColumnsRenamed({"v": "node"}), "similar-classes")

    def by_key(rows: DataFrame) -> DataFrame:
        return rows.repartition("key").sortWithinPartitions("key")

    keyed = prefixes(texts, sets, ranks).repartition("key").sortWithinPartitions("key", "node")
    several = materialise(keyed.mapInArrow(_several, KEYS), "similar-keys")

    def signed(rows: DataFrame, across: bool) -> DataFrame:
        """Rows with a candidate, each with its signature, by the keys of their blocks."""
        least = F.min(F.struct("n", "node", "rest", "label")).alias("pivot")
        sizes = rows.groupBy("key").agg(F.count(F.lit(1)).alias("_n"), F.sum("n").alias("_held"), least, F.min("label").alias("_lo"), F.max("label").alias("_hi"))
        blocks = F.ceil(F.greatest(F.col("_n") / MOST, F.least(F.col("_held") / HELD, F.col("_n")))).alias("blocks")
        hot = materialise(sizes.where(F.col("_lo") != F.col("_hi")).select("key", "_n", "pivot", blocks).where("blocks > 1"), "similar-hot")
        met = materialise(by_key(_dealt(rows, hot, across)).mapInArrow(_meeting, LABELLED), "similar-meeting")
        discard(hot)
        return by_key(met.join(sigs, "node").select(*met.columns, "sig"))

    likely = signed(several.withColumn("label", F.col("node")), False).mapInArrow(_least_partners, "a long, b long")
    found = similar_pairs(distinct_pairs(likely.unionByName(candidates), "similar-links"), texts, first, hashed, "similar-links")
    groups = components(found)
    rows = materialise(several.join(groups, "node", "left").select("key", "n", "node", "rest", F.coalesce("label", "node").alias("label")), "similar-labelled")
    discard(several)
    apart = materialise(signed(rows, True).mapInArrow(_groups, LABELLED).distinct(), "similar-apart")
    discard(rows)
    if apart.isEmpty():
        return groups
    compared = sets_of(apart.select("node"), texts, first, hashed, "similar-apart")
    wide = compared.mapInArrow(wide_signatures, "node long, sig binary")
    doubted = materialise(by_key(apart.join(wide, "node").select(*apart.columns, "sig")).mapInArrow(_groups, LABELLED).distinct(), "similar-doubted")
    more = None
    for part in range(SLICES):
        mine = doubted.where(F.pmod(F.xxhash64("key"), F.lit(SLICES)) == part)
        links = materialise(by_key(mine.join(compared, "node").select(*apart.columns, "shingles")).mapInArrow(_forest, "a long, b long"), "similar-more")
        more = links if more is None else more.unionByName(links)
    discard(compared, apart, doubted)
    return groups if more.isEmpty() else components(found.select("a", "b").unionByName(more))
