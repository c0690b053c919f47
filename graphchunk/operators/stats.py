"""Graph statistics: size and degrees, skew, and a lower bound of the diameter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.mix import mix
from ..plans.storage import discard, materialise
from ..sources.graphs import vertices


def profile(edges: DataFrame) -> DataFrame:
    """One row: n, m (undirected), m_over_n, avg_degree, max_degree, median_degree, skew (largest over median degree)."""
    d = vertices(edges)
    m = F.sum("deg") / 2
    n = F.count(F.lit(1))
    return d.agg(
        n.alias("n"), m.cast("long").alias("m"), (m / n).alias("m_over_n"), (F.sum("deg") / n).alias("avg_degree"), F.max("deg").alias("max_degree"),
        F.percentile("deg", 0.5).alias("median_degree"), (F.max("deg") / F.percentile("deg", 0.5)).alias("skew"),
    )


def degree_gini(edges: DataFrame) -> DataFrame:
    """One row (gini, top_share): inequality of degrees from their histogram, and the share of edge ends at the top 1 % of degrees."""
    h = vertices(edges).groupBy("deg").agg(F.count(F.lit(1)).alias("n"))
    total = h.agg(F.sum("n").alias("N"), F.sum(F.col("n") * F.col("deg")).alias("D"))
    # the histogram has as many rows as there are distinct degrees: at most sqrt(2 D)
    lower = h.alias("a").join(F.broadcast(h.alias("b")), F.col("b.deg") < F.col("a.deg"), "left").groupBy(F.col("a.deg").alias("deg"), F.col("a.n").alias("n")).agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("below"))
    rank = F.col("n") * F.col("deg") * (2 * F.col("below") + F.col("n"))
    top = F.sum(F.when(F.col("below") >= 0.99 * F.col("N"), F.col("n") * F.col("deg")).otherwise(0)) / F.max("D")
    return lower.crossJoin(F.broadcast(total)).agg((F.sum(rank) / (F.max("N") * F.max("D")) - 1).alias("gini"), top.alias("top_share"))


def bfs(edges: DataFrame, sources: DataFrame, max_depth: int = 1000) -> DataFrame:
    """(v, depth): hops from the nearest source (v); unreached vertices are absent."""
    seen = materialise(sources.select("v", F.lit(0).alias("depth")), "bfs")
    frontier = seen
    for depth in range(1, max_depth + 1):
        reached = frontier.select(F.col("v").alias("src")).join(edges, "src").select(F.col("dst").alias("v")).distinct().join(seen, "v", "left_anti")
        nxt = materialise(reached.select("v", F.lit(depth).alias("depth")), "frontier")
        if nxt.isEmpty():
            return seen
        both = materialise(seen.union(nxt), "bfs")
        discard(seen)
        seen, frontier = both, nxt
    return seen


def diameter_lb(edges: DataFrame, sweeps: int = 2, seed: int = 0) -> int:
    """Largest depth of a few searches, each from a vertex farthest from the last start: never above the diameter."""
    v = vertices(edges)
    row = v.orderBy(mix(F.col("v"), F.lit(seed).cast("long")), "v").first()
    if row is None:
        return 0
    start, best = row["v"], 0
    for _ in range(sweeps):
        spark = edges.sparkSession
        far = bfs(edges, spark.createDataFrame([(start,)], "v long")).orderBy(F.desc("depth"), "v").first()
        best, start = max(best, far["depth"]), far["v"]
    return best
