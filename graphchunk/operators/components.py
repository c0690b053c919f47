"""Connected components by alternating star contraction.

Each round rewrites the edges so that every vertex points to the smallest vertex it sees; the number of rounds grows
with the logarithm of the longest path, not with its length.  All steps are aggregations and joins on vertex keys.

A graph that has been counted to have few edges is settled by one task instead: a round's tables and plans cost the
driver as much for ten edges as for ten million.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.storage import discard, materialise

#: Edges of a graph that one task settles (2 MB of them).
LOCAL = 1 << 17


def _large_star(edges: DataFrame) -> DataFrame:
    """Neighbours above a vertex are joined to the smallest vertex of its neighbourhood."""
    both = edges.union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    least = both.groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("low"))
    up = both.where("dst > src").join(least, "src")
    return up.select(F.col("dst").alias("src"), F.col("low").alias("dst")).where("src <> dst").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Neighbours below a vertex, and the vertex itself, are joined to the smallest of them."""
    down = edges.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst"))
    least = down.groupBy("src").agg(F.min("dst").alias("low"))
    moved = down.join(least, "src").where("dst <> low").select(F.col("dst").alias("src"), F.col("low").alias("dst"))
    return moved.union(least.select("src", F.col("low").alias("dst"))).distinct()


def _settled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(v, label) of all vertices of a whole graph (src, dst)."""
    held = [np.stack([c.to_numpy() for c in batch.columns], axis=1) for batch in batches if batch.num_rows]
    if not held:
        return
    vertices, at = np.unique(np.concatenate(held), return_inverse=True)
    a, b = at.reshape(-1, 2).T
    root = np.arange(len(vertices))
    while (apart := root[a] != root[b]).any():
        a, b = a[apart], b[apart]
        np.minimum.at(root, np.maximum(root[a], root[b]), np.minimum(root[a], root[b]))
        while not np.array_equal(up := root[root], root):
            root = up
    yield pa.RecordBatch.from_arrays([pa.array(vertices), pa.array(vertices[root])], names=["v", "label"])


def connected_components(edges: DataFrame, max_rounds: int = 60, local: int = LOCAL) -> DataFrame:
    """(v, label) of every vertex that has an edge; the label is the smallest vertex of its component.

    ``edges`` has columns src and dst, in either direction, repeats and loops allowed.  Up to ``local`` edges between
    integers are settled by one task.
    """
    every = materialise(edges.select("src", "dst").where("src is not null and dst is not null").distinct(), "cc")
    kinds = {f.dataType for f in every.schema}
    if len(kinds) == 1 and kinds <= {T.IntegerType(), T.LongType()} and every.count() <= local:
        kind = kinds.pop()
        return every.coalesce(1).mapInArrow(_settled, T.StructType([T.StructField("v", kind), T.StructField("label", kind)]))
    now = every.where("src <> dst")
    seen = None
    for _ in range(max_rounds):
        wide = materialise(_large_star(now), "cc-large")
        nxt = materialise(_small_star(wide), "cc-small")
        discard(now, wide)
        now = nxt
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    roots = now.select("dst").distinct().select(F.col("dst").alias("v"), F.col("dst").alias("label"))
    loops = every.where("src = dst").select(F.col("src").alias("v"), F.col("src").alias("label")).distinct()
    named = now.select(F.col("src").alias("v"), F.col("dst").alias("label")).union(roots)
    return named.union(loops.join(named.select("v"), "v", "left_anti"))
