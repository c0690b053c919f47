"""SimHash near-duplicates by BK-trees over shards of fingerprints, then connected components.

1. One Arrow pass gives every text its 64-bit fingerprint; equal fingerprints are one node from there on.
2. Two fingerprints that differ in at most r bits agree on at least one of r + 1 bit blocks (pigeonhole).  Each distinct
   fingerprint is therefore filed under its r + 1 (block, value) keys, and all links lie within keys.  A key that holds
   more than ``shard`` fingerprints is split by the same rule on the bits outside the block, until none is larger: no
   tree grows with the corpus and no link is lost.
3. For each key a BK-tree is built: children hang at the integer Hamming distance to their parent.  The whole shard is
   sent down its tree at once; below a node only edges within r of the query's distance are followed.
4. Of the links found in a shard a spanning forest leaves the task (at most one link per fingerprint), which joins the same
   fingerprints as all links do.  Components of all forests come from the distributed label exchange of the library.

Trees live with the shard's queries, so nothing that grows with the corpus is broadcast or collected.

Defined results.  Null, empty and blank texts have fingerprint 0, which is linked like any other.  Repeated rows keep their
rows.  A null doc_id takes part but never is a component's smallest unless all of its documents are null.  Empty tables give
empty results.  Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.components import connected_components
from ..plans.skew import salted_join
from ..plans.storage import discard, materialise, staged, tidy
from . import setjoin
from .substring_dedup import bitset, marked
from .wordbytes import run_hashes, texts_of, word_keys

U = np.uint64
BITS = 64


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of ``width`` words of a text that is ASCII-lower-cased here."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, U)
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), 42)], U)
    joined = memoryview(b" ".join(words))
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.append(0, ends[:-1] + 1)
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], 42) for a, b in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())), U, len(words) - width + 1)


def majority(hashes: np.ndarray) -> int:
    """Bit i is set if it is set in over half of the hashes."""
    if not len(hashes):
        return 0
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 14):  # bounded memory for very long texts
        part = np.ascontiguousarray(hashes[at : at + (1 << 14)])
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(U)[0])


def fingerprints(docs: DataFrame, width: int, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and the fingerprint ``fp`` (its 64 bits as a long)."""
    plain = docs.select(*keep, F.col("text").alias("_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("_text")
            found = np.fromiter((majority(shingle_hashes(t.as_py().encode() if t.is_valid else b"", width)) for t in texts), U, len(texts))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keep), pa.array(found.view(np.int64))], names=[*keep, "fp"])

    return plain.mapInArrow(run, plain.select(*keep).schema.add("fp", "long"))


class BKTree:
    """A BK-tree over distinct fingerprints whose leaves hold up to ``leaf`` of them, searched by many queries at once."""

    def __init__(self, fps: np.ndarray, leaf: int = 48):
        self.fps, self.leaf = fps.reshape(len(fps), fps.shape[1] if fps.ndim > 1 else 1), leaf  # one row of 64-bit words per fingerprint

    def distance(self, many: np.ndarray, one: np.ndarray) -> np.ndarray:
        """Hamming distances, as numbers that can be subtracted."""
        return np.bitwise_count(self.fps[many] ^ self.fps[one]).sum(-1, dtype=np.int16)

    def links(self, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (positions of pivots, positions of queries) within ``radius``; every linked pair occurs at least once."""
        everything = np.arange(len(self.fps))
        todo = [(everything, everything)]
        while todo:
            nodes, queries = todo.pop()
            if len(nodes) <= self.leaf:
                for at in range(0, len(queries), 1 << 14):
                    q = queries[at : at + (1 << 14)]
                    near = self.distance(nodes[:, None], q[None, :]) <= radius
                    a, b = np.nonzero(near)
                    yield nodes[a], q[b]
                continue
            pivot, rest = nodes[0], nodes[1:]
            to_query = self.distance(queries, pivot)
            hit = queries[to_query <= radius]
            yield np.full(len(hit), pivot), hit
            edge = self.distance(rest, pivot)
            order = np.argsort(edge, kind="stable")
            cuts = np.flatnonzero(np.diff(edge[order])) + 1
            for child in np.split(rest[order], cuts):
                length = int(self.distance(child[0], pivot))
                follow = queries[np.abs(to_query - length) <= radius]
                if len(follow):
                    todo.append((child, follow))


def forest(fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (positions, positions) of a spanning forest of the graph in which fingerprints within ``radius`` are linked."""
    root = np.arange(len(fps))

    def settle() -> None:
        while True:
            up = root[root]
            if np.array_equal(up, root):
                return
            root[:] = up

    for a, b in BKTree(fps).links(radius):
        while True:  # hook larger roots on smaller ones until the links of this step are inside trees
            ra, rb = root[a], root[b]
            apart = ra != rb
            if not apart.any():
                break
            lo, hi = np.minimum(ra, rb)[apart], np.maximum(ra, rb)[apart]
            np.minimum.at(root, hi, lo)
            settle()
    other = np.flatnonzero(root != np.arange(len(fps)))
    return root[other], other


def filed(distinct: DataFrame, radius: int, shard: int) -> DataFrame:
    """(key, fp): every pair within ``radius`` shares a key, and no key holds more than ``shard`` fingerprints.

    A row carries the bits outside its key so far, moved together, and their number.  A key that is too large is filed again under
    blocks of those.  It ends by itself: with m bits left a key has at most 2^m distinct fingerprints.
    """
    done, now = None, distinct.select("fp", F.lit(0).cast("long").alias("key"), F.col("fp").alias("rest"), F.lit(BITS).alias("m"))
    parts = radius + 1
    while True:
        spread = now.select("fp", "key", "rest", "m", F.explode(F.array(*[F.lit(i) for i in range(parts)])).alias("i"))
        spread = spread.withColumns({"lo": F.floor(F.col("i") * F.col("m") / parts).cast("int"), "hi": F.floor((F.col("i") + 1) * F.col("m") / parts).cast("int")})
        one, shift = F.lit(1).cast("long"), lambda how, x, by: F.call_function(how, x, by)
        below = shift("shiftleft", one, F.col("lo")) - 1
        value = shift("shiftrightunsigned", F.col("rest"), F.col("lo")).bitwiseAND(shift("shiftleft", one, F.col("hi") - F.col("lo")) - 1)
        above = F.when(F.col("hi") < 64, shift("shiftleft", shift("shiftrightunsigned", F.col("rest"), F.col("hi")), F.col("lo"))).otherwise(F.lit(0).cast("long"))
        spread = spread.select("fp", F.xxhash64("key", "i", value).alias("key"), F.col("rest").bitwiseAND(below).bitwiseOR(above).alias("rest"), (F.col("m") - F.col("hi") + F.col("lo")).alias("m"))
        sizes = spread.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.max("m").alias("most"))
        large = materialise(sizes.where((F.col("n") > shard) & (F.col("most") >= parts)).select("key", F.col("n")), "large-keys")
        if large.isEmpty():
            discard(large)
            out = spread.select("key", "fp")
            return out if done is None else done.unionByName(out)
        # a key with many fingerprints is a hot one: both sides are dealt out
        split = materialise(salted_join(spread, large.withColumn("large", F.lit(True)), ["key"], "n", ["fp"], "left"), "filed")
        small = split.where("large is null").select("key", "fp")
        done = small if done is None else done.unionByName(small)
        now = split.where("large").select("fp", "key", "rest", "m")


def links(distinct: DataFrame, radius: int, shard: int = 20_000) -> DataFrame:
    """Forest links (a, b) between distinct fingerprints that differ in at most ``radius`` bits."""

    return _by_sorted_key(filed(distinct, radius, shard), radius).distinct()


def _by_sorted_key(keyed: DataFrame, radius: int, words: tuple[str, ...] = ("fp",), node: str = "fp") -> DataFrame:
    """Runs the trees shard by shard over partitions sorted by key: one Arrow stream, not one call per key.

    Columns: key, the fingerprint's words, and the long that names the fingerprint in the links (a, b).
    """

    def emit(held: list[np.ndarray]) -> pa.RecordBatch:
        shard = np.unique(np.concatenate(held), axis=0)
        a, b = forest(shard[:, 1:].view(U), radius)
        return pa.RecordBatch.from_arrays([pa.array(shard[a, 0]), pa.array(shard[b, 0])], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, held = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            table = np.stack([c.to_numpy() for c in batch.columns], axis=1)
            cuts = np.flatnonzero(np.diff(table[:, 0])) + 1
            for part in np.split(table, cuts):
                if current != part[0, 0]:
                    if sum(map(len, held)) > 1:
                        yield emit(held)
                    current, held = part[0, 0], []
                held.append(part[:, 1:])
        if sum(map(len, held)) > 1:
            yield emit(held)

    # keys that meet in one hash only widen a shard; links are tested on the fingerprints themselves
    hashed = keyed.select(F.xxhash64("key").alias("h"), F.col(node).alias("node"), *[F.col(w).alias(f"w{i}") for i, w in enumerate(words)])
    return hashed.repartition("h").sortWithinPartitions("h").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, width: int = 4, radius: int = 4, shard: int = 20_000) -> DataFrame:
    """Per document: doc_id, fp, component_id (smallest doc_id reachable over links of at most ``radius`` bits)."""
    prints = materialise(fingerprints(docs, width, ["doc_id"]), "fingerprints")
    nodes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n")), "fingerprint-nodes")
    found = materialise(links(prints.select("fp").distinct(), radius, shard), "links")
    groups = connected_components(found.select(F.col("a").alias("src"), F.col("b").alias("dst")))
    # a group's number is its smallest document: groups hold fingerprints, so the first ids decide
    grouped = materialise(nodes.join(groups.select(F.col("v").alias("fp"), "label"), "fp", "left"), "fingerprint-groups")
    of_group = grouped.where("label is not null").groupBy("label").agg(F.min("first_id").alias("smallest"), F.count(F.lit(1)).alias("k"))
    named = salted_join(grouped, of_group, ["label"], "k", ["fp"], "left").select("fp", "n", F.coalesce("smallest", "first_id").alias("component_id"))
    return salted_join(prints, named, ["fp"], "n", ["doc_id"]).select("doc_id", "fp", "component_id")


@tidy
def op3_simhash_bktree(spark, sf_dir):
    """Query: fingerprints and components of all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = near_duplicates(docs)
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def word_shingles(text: bytes, width: int) -> np.ndarray:
    """Hashes of the runs of ``width`` words (all words, if fewer) of a text that is ASCII-lower-cased here."""
    keys = word_keys(text.lower())
    return run_hashes(keys, max(1, min(width, len(keys))))


def _hashed_rows(docs: DataFrame, width: int) -> DataFrame:
    """uid, _row, node (hash of the set of shingles), fp and sig of every document; and a row per task with cells and counts, no uid.

    The sets themselves are not kept: they are larger than the texts.
    """
    rows = docs.select(F.monotonically_increasing_id().alias("uid"), F.struct(*[F.col(c) for c in docs.columns]).alias("_row"))
    row_type = rows.schema["_row"].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, crowd, like = ["uid", "_row", "node", "fp", "sig", "cells", "counts"], setjoin.Crowd(), None
        for batch in batches:
            like, n = batch.column(1).type, batch.num_rows
            nodes, prints, sigs = np.zeros(n, U), np.zeros(n, U), []
            for i, text in enumerate(texts_of(pc.struct_field(batch.column(1), "text"))):
                hashes = word_shingles(text, width)
                prints[i], distinct = majority(hashes), np.unique(hashes)
                nodes[i] = xxhash.xxh64_intdigest(distinct.tobytes(), 42)
                sigs.append(setjoin.signature(distinct))
                crowd.add(distinct)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(nodes.view(np.int64)), pa.array(prints.view(np.int64)), pa.array(sigs, pa.binary()), pa.nulls(n, pa.list_(pa.int32())), pa.nulls(n, pa.list_(pa.int64()))], names=names)
        if like is not None:
            cells, counts = crowd.crowded()
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, like), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([cells], pa.list_(pa.int32())), pa.array([counts], pa.list_(pa.int64()))], names=names)

    numbers = [*(T.StructField(n, T.LongType()) for n in ("node", "fp")), T.StructField("sig", T.BinaryType())]
    reports = [T.StructField("cells", T.ArrayType(T.IntegerType())), T.StructField("counts", T.ArrayType(T.LongType()))]
    return rows.mapInArrow(run, T.StructType([T.StructField("uid", T.LongType()), T.StructField("_row", row_type), *numbers, *reports]))


def text_sets(batch: pa.RecordBatch, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """Node and sorted set of each row (node, text)."""
    for node, text in zip(batch.column(0).to_pylist(), texts_of(batch.column(1))):
        yield node, np.unique(word_shingles(text, width)).view(np.int64)


def _sets(rows: DataFrame, width: int) -> DataFrame:
    """(node, shingles): the sorted set of each row (node, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [hashes for _, hashes in text_sets(batch, width)]
            ends = np.cumsum([0, *map(len, sets)], dtype=np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int64), *sets])))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], names=["node", "shingles"])

    return rows.mapInArrow(run, "node long, shingles array<long>")


def similar_groups(docs: DataFrame, width: int = 5, radius: int = 4) -> tuple[DataFrame, DataFrame]:
    """Whole rows (uid, _row), and the group of similar texts of each (uid, group).

    Two texts are linked if their sets of shingles have a Jaccard similarity of 0.8 at least; groups are the components of all
    links, and no link is missed or taken on trust.  The BK-trees bring the bulk of the candidates (equal fingerprints, and
    fingerprints within ``radius``); :mod:`setjoin` adds those that they leave apart.  All are decided on the sets.
    """
    every = materialise(_hashed_rows(docs, width), "similar-rows")
    kept = every.where("uid is not null")
    first = materialise(kept.groupBy("node").agg(F.min("uid").alias("uid"), F.count(F.lit(1)).alias("n")), "similar-nodes")
    prints = materialise(kept.select("fp", "node").distinct(), "similar-prints")
    least = materialise(prints.groupBy("fp").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("n")), "similar-least")
    alike = salted_join(prints, least, ["fp"], "n", ["node"]).select(F.col("least").alias("a"), F.col("node").alias("b"))
    of = lambda side: least.select(F.col("fp").alias(f"fp_{side}"), F.col("least").alias(side))
    found = links(least.select("fp"), radius).withColumnsRenamed({"a": "fp_a", "b": "fp_b"})
    near = found.join(of("a"), "fp_a").join(of("b"), "fp_b").select("a", "b")
    texts, nodes = kept.select("uid", "node", F.col("_row.text").alias("text")), first.select("node", "uid")
    hashed = lambda rows: _sets(rows, width)
    sigs = kept.select("node", "sig").dropDuplicates(["node"])
    candidates = materialise(alike.unionByName(near).where("a <> b"), "similar-candidates")
    groups = setjoin.classes(texts, nodes, hashed, lambda batch: text_sets(batch, width), sigs, setjoin.ranks_of(every.where("uid is null").select("cells", "counts")), candidates)
    discard(prints, least, candidates)
    named = first.join(groups, "node", "left").select("node", "n", F.coalesce("label", "node").alias("group"))
    return kept.select("uid", "_row"), salted_join(kept.select("uid", "node"), named, ["node"], "n", ["uid"]).select("uid", "group")


@staged
def near_dup_stage(spark, docs, sf_dir):
    """Pipeline stage: of each group of similar texts the document with the smallest doc_id stays."""
    rows, groups = similar_groups(docs)
    numbered = materialise(groups.join(rows.select("uid", F.col("_row.doc_id").alias("id")), "uid"), "similar-numbered")
    place = F.struct(F.col("id").isNull().alias("none"), "id", "uid")
    stays = materialise(numbered.groupBy("group").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1"), "similar-stays")
    gone = salted_join(numbered, stays, ["group"], "n", ["uid"]).where(F.col("uid") != F.col("first.uid"))
    gone = materialise(gone.select(F.col("uid").alias("doc"), F.lit(0).cast("long").alias("th")), "similar-gone")
    bits = materialise(bitset(gone), "similar-bits")
    keyed = rows.select(F.col("uid").alias("doc"), F.lit(0).cast("long").alias("th"), "_row")
    kept = marked(keyed, bits, False).unionByName(marked(keyed, bits, True).join(gone, ["doc", "th"], "left_anti").select("doc", "th", "_row"))
    return kept.select("_row.*")
