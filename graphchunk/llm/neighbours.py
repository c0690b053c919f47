"""Approximate nearest neighbours by a forest of random-projection trees with one priority queue.

Vectors are dealt to shards by a hash of their id; a shard holds about ``shard_rows`` of them, whatever the size of the table.
Every shard gets a forest: each tree halves its rows again and again at the middle of their projections on the difference of two random
rows, down to leaves of about ``leaf`` rows.  A leaf's priority for a query is the sum of its squared distances from the planes that it
would have to cross to get there; one queue over all trees of the shard opens the leaves of least priority, and the rows in them
are ranked by their exact distance in double precision.  The shards' best are merged per query.

How many leaves are opened is measured, not guessed: in every shard ``pilots`` of the queries are also compared with all of its rows, and
as many leaves are opened for all queries as reach the share ``target`` of the pilots' true neighbours in the shard.  Neighbours over
all shards are nearer than those in one, and so are reached sooner.  The rule is the same for shards of every size.

Every valid row is indexed.  Queries go to all shards, so that work grows with queries times shards; in data without structure (random
directions in 64 dimensions) a third of the rows or so must be ranked for a recall of 0.9, and fewer where there are clusters.

Defined results.  Rows without an id, and vectors that are null, zero, of another length than the most common one, or hold null or
non-finite components take no part, neither as query nor as candidate.  A query never meets rows with its own id.  Ties go to the smaller id; repeated candidate ids
count once each row.  An empty table gives an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

HITS = "query_id long, vec_id long, score double"


class Forest:
    """Random-projection trees over the rows of one shard, all of one shape: level l halves 2^l segments of each tree's row order."""

    def __init__(self, rows: np.ndarray, trees: int, leaf: int, seed: int):
        self.rows, n = rows, len(rows)
        self.levels = max(0, int(np.ceil(np.log2(max(1, n / leaf)))))
        rng = np.random.default_rng(seed)
        self.trees, self.planes, self.cuts = trees, [], []
        bounds = np.array([0, n])
        order = np.tile(np.arange(n), (trees, 1))
        for _ in range(self.levels):
            middle = (bounds[:-1] + bounds[1:]) // 2
            segment = np.repeat(np.arange(len(middle)), np.diff(bounds))
            planes, cuts = np.zeros((trees, len(middle), rows.shape[1]), np.float32), np.zeros((trees, len(middle)), np.float32)
            for t in range(trees):
                size = np.maximum(np.diff(bounds), 1)
                a, b = ((bounds[:-1] + (rng.random(len(size)) * size).astype(int)).clip(0, n - 1) for _ in range(2))
                plane = rows[order[t][a]] - rows[order[t][b]]
                plane /= np.maximum(np.linalg.norm(plane, axis=1, keepdims=True), 1e-30)  # alike rows: no plane, any halving will do
                at = np.einsum("ij,ij->i", rows[order[t]], plane[segment])
                by = np.lexsort((at, segment))
                order[t], at = order[t][by], at[by]
                planes[t], cuts[t] = plane, at[middle.clip(0, n - 1)]
            self.planes.append(planes)
            self.cuts.append(cuts)
            bounds = np.sort(np.append(bounds, middle))
        self.bounds, self.order = bounds, order
        self.leaves = len(bounds) - 1
        self.width = int(np.diff(bounds).max()) if n else 0

    def priorities(self, queries: np.ndarray) -> np.ndarray:
        """(query, tree * leaf): sums of squared distances from the planes between a query and a leaf."""
        q = queries.astype(np.float32)
        out = np.zeros((len(q), self.trees, 1), np.float32)
        for planes, cuts in zip(self.planes, self.cuts):
            t, k, d = planes.shape
            side = (q @ planes.reshape(t * k, d).T).reshape(len(q), t, k) - cuts
            nxt = np.repeat(out, 2, axis=2)
            nxt[:, :, 0::2] += np.square(np.maximum(side, 0))
            nxt[:, :, 1::2] += np.square(np.minimum(side, 0))
            out = nxt
        return out.reshape(len(q), self.trees * self.leaves)

    def members(self, leaves: np.ndarray) -> np.ndarray:
        """Rows of the given leaves (numbered through all trees), each once, in row order."""
        tree, leaf = leaves // self.leaves, leaves % self.leaves
        begin, end = self.bounds[leaf], self.bounds[leaf + 1]
        found = np.zeros(len(self.rows), bool)
        for step in range(self.width):
            on = begin + step < end
            found[self.order[tree[on], begin[on] + step]] = True
        return np.flatnonzero(found)

    def reach(self, queries: np.ndarray, wanted: list[np.ndarray]) -> np.ndarray:
        """For each wanted row of each query, how many leaves are opened until it is found."""
        leaf_of = np.empty((self.trees, len(self.rows)), int)
        for t in range(self.trees):
            leaf_of[t][self.order[t]] = np.repeat(np.arange(self.leaves), np.diff(self.bounds)) + t * self.leaves
        out = []
        for q, rows in zip(queries, wanted):
            rank = np.empty(self.trees * self.leaves, int)
            rank[np.argsort(self.priorities(q[None])[0], kind="stable")] = np.arange(len(rank))
            out.append(rank[leaf_of[:, rows]].min(0) + 1)
        return np.concatenate(out) if out else np.zeros(0, int)


def _best(rows: np.ndarray, ids: np.ndarray, at: np.ndarray, q_id: int, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, exact distances) of the k nearest among the rows ``at``, ties to the smaller id."""
    at = at[ids[at] != q_id]
    d = np.sqrt(np.square(rows[at] - q).sum(1))
    if len(d) > k:
        kept = np.flatnonzero(d <= np.partition(d, k - 1)[k - 1])
        at, d = at[kept], d[kept]
    by = np.lexsort((ids[at], d))[:k]
    return at[by], d[by]


def search(rows: np.ndarray, ids: np.ndarray, queries: np.ndarray, q_ids: np.ndarray, k: int, trees: int, leaf: int, target: float, pilots: int, seed: int) -> tuple[list, list, list, float]:
    """(query ids, row ids, distances, mean share of the rows that was ranked) of one shard."""
    forest = Forest(rows, trees, leaf, seed)
    everything = np.arange(len(rows))
    sample = np.linspace(0, len(queries) - 1, min(pilots, len(queries))).astype(int)
    truth = [_best(rows, ids, everything, q_ids[i], queries[i], k)[0] for i in sample]
    found = forest.reach(queries[sample], truth)
    opened = int(np.ceil(np.quantile(found, target))) if len(found) else 1
    total = forest.trees * forest.leaves
    # every tree has a leaf of priority 0, and these tie; leaves enough for k rows are opened too
    opened = min(total, max(opened, trees, -(-(k + 1) * forest.leaves // max(1, len(rows))) + 1))
    out: tuple[list, list, list] = ([], [], [])
    ranked = 0
    for block in range(0, len(queries), 16):
        wanted = forest.priorities(queries[block : block + 16])
        for i, priority in enumerate(wanted, block):
            at = forest.members(np.argpartition(priority, opened - 1)[:opened] if opened < total else np.arange(total))
            ranked += len(at)
            best, d = _best(rows, ids, at, q_ids[i], queries[i], k)
            out[0].append(np.full(len(best), q_ids[i]))
            out[1].append(ids[best])
            out[2].append(d)
    return *out, ranked / max(1, len(queries) * len(rows))


def _clean(vectors: DataFrame) -> DataFrame:
    """(vec_id, v): the rows that take part."""
    v = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.select("vec_id", v.alias("v")).where(
        F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    )
    usual = rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").limit(1)
    return rows.join(F.broadcast(usual.select("d")), F.size("v") == F.col("d")).drop("d")


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks()
    return flat.flatten().to_numpy().reshape(len(flat), -1)


def nearest(
    vectors: DataFrame, queries: DataFrame, k: int = 10, shard_rows: int = 8192, trees: int = 64, leaf: int = 8, target: float = 0.94, pilots: int = 64, query_block: int = 16384, seed: int = 5
) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k nearest rows; both inputs have vec_id and embedding.

    Queries meet every shard once, in blocks of about ``query_block``: the work for a block and a shard is one call whose memory is
    bounded, and a shard's forest is grown once for a whole block.
    """
    rows, asked = _clean(vectors), _clean(queries)
    shards, blocks = max(1, -(-rows.count() // shard_rows)), max(1, -(-asked.count() // query_block))
    each = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    dealt = rows.select(F.pmod(F.xxhash64("vec_id", "v"), F.lit(shards)).alias("shard"), each(blocks).alias("block"), "vec_id", "v")
    everywhere = asked.select(each(shards).alias("q_shard"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("q_block"), F.col("vec_id").alias("q_id"), F.col("v").alias("q"))

    def run(key: tuple, held: pa.Table, asks: pa.Table) -> pa.Table:
        out: tuple = ([], [], [])
        if held.num_rows and asks.num_rows:
            held, asks = held.sort_by("vec_id"), asks.sort_by("q_id")
            out = search(_matrix(held["v"]), held["vec_id"].to_numpy(), _matrix(asks["q"]), asks["q_id"].to_numpy(), k, trees, leaf, target, pilots, seed)[:3]
        ids = [np.concatenate([np.zeros(0, np.int64), *x]).astype(np.int64) for x in out[:2]]
        return pa.table({"query_id": ids[0], "vec_id": ids[1], "score": np.concatenate([np.zeros(0), *out[2]])})

    hits = dealt.groupBy("shard", "block").cogroup(everywhere.groupBy("q_shard", "q_block")).applyInArrow(run, HITS)
    best = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return hits.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def recall(found: DataFrame, exact: DataFrame) -> float:
    """Share of the exact result's (query_id, vec_id) pairs that were found."""
    n = exact.count()
    return found.select("query_id", "vec_id").join(exact.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").count() / n if n else 1.0


def op9_projection_forest(spark, sf_dir):
    """Query: the ten nearest of every row whose vec_id is divisible by 100."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return nearest(vectors, vectors.where("vec_id % 100 = 0"))
