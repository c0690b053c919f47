"""Quality of a labelling (v, label): all measures are aggregations over edges, or over the contingency table of two labellings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def community_sums(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """(label, size, inside, volume): vertices, inner edge weight (both directions), degree sum of each community."""
    a, b = labels.select(F.col("v").alias("src"), F.col("label").alias("la")), labels.select(F.col("v").alias("dst"), F.col("label").alias("lb"))
    ends = edges.join(a, "src").join(b, "dst")
    sums = ends.groupBy(F.col("la").alias("label")).agg(F.sum(F.when(F.col("la") == F.col("lb"), F.col("w")).otherwise(0.0)).alias("inside"), F.sum("w").alias("volume"))
    sizes = labels.groupBy("label").agg(F.count(F.lit(1)).alias("size"))
    return sizes.join(sums, "label", "left").select("label", "size", F.coalesce("inside", F.lit(0.0)).alias("inside"), F.coalesce("volume", F.lit(0.0)).alias("volume"))


def modularity(edges: DataFrame, labels: DataFrame, gamma: float = 1.0) -> DataFrame:
    """One row (q, communities).  Isolated vertices count as communities and add nothing."""
    s = community_sums(edges, labels)
    total = F.sum("volume")
    q = F.sum("inside") / total - F.lit(gamma) * F.sum(F.col("volume") * F.col("volume")) / (total * total)
    return s.agg(F.coalesce(F.when(total > 0, q), F.lit(0.0)).alias("q"), F.count(F.lit(1)).alias("communities"))


def contingency(a: DataFrame, b: DataFrame) -> DataFrame:
    """(x, y, n): vertices with label x in a and y in b."""
    return a.select("v", F.col("label").alias("x")).join(b.select("v", F.col("label").alias("y")), "v").groupBy("x", "y").agg(F.count(F.lit(1)).alias("n"))


def _margins(t: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    return t.groupBy("x").agg(F.sum("n").alias("n")), t.groupBy("y").agg(F.sum("n").alias("n")), t.agg(F.sum("n").alias("total"))


def nmi(a: DataFrame, b: DataFrame, norm: str = "arithmetic") -> DataFrame:
    """One row (nmi): mutual information over the arithmetic, geometric, least or largest mean of the entropies, or the joint one.

    Two labellings without any information agree fully (1).
    """
    t = contingency(a, b)
    x, y, total = _margins(t)
    joint = t.crossJoin(F.broadcast(total))
    h = lambda m, name: m.crossJoin(F.broadcast(total)).agg(F.coalesce(-F.sum(F.col("n") / F.col("total") * F.log(F.col("n") / F.col("total"))), F.lit(0.0)).alias(name))
    all_h = h(x, "hx").crossJoin(h(y, "hy")).crossJoin(h(joint.drop("total"), "hxy"))
    mean = {
        "arithmetic": (F.col("hx") + F.col("hy")) / 2, "geometric": F.sqrt(F.col("hx") * F.col("hy")), "min": F.least("hx", "hy"), "max": F.greatest("hx", "hy"), "joint": F.col("hxy"),
    }[norm]
    return all_h.select(F.when(mean > 1e-12, (F.col("hx") + F.col("hy") - F.col("hxy")) / mean).otherwise(F.when(F.abs(F.col("hx") - F.col("hy")) < 1e-12, 1.0).otherwise(0.0)).alias("nmi"))


def pair_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (both, first, second, pairs): vertex pairs together in both, in a, in b, and all; from the table, never by pairs."""
    t = contingency(a, b)
    x, y, total = _margins(t)
    pairs = lambda d, c, name: d.agg(F.coalesce(F.sum(F.col(c).cast("decimal(38,0)") * (F.col(c) - 1)).cast("double") / 2, F.lit(0.0)).alias(name))
    return pairs(t, "n", "both").crossJoin(pairs(x, "n", "first")).crossJoin(pairs(y, "n", "second")).crossJoin(pairs(total, "total", "pairs"))


def rand_index(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (rand, adjusted_rand)."""
    c = pair_counts(a, b)
    expected = F.col("first") * F.col("second") / F.col("pairs")
    top, bottom = F.col("both") - expected, (F.col("first") + F.col("second")) / 2 - expected
    plain = F.when(F.col("pairs") > 0, (F.col("pairs") + 2 * F.col("both") - F.col("first") - F.col("second")) / F.col("pairs")).otherwise(1.0)
    adjusted = F.when((F.col("pairs") > 0) & (F.abs(bottom) > 1e-12), top / bottom).otherwise(1.0)
    return c.select(plain.alias("rand"), adjusted.alias("adjusted_rand"))


def conductance(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """(label, conductance): cut weight over the smaller of the community's volume and the rest's; 0 where either is empty."""
    s = community_sums(edges, labels)
    total = s.agg(F.sum("volume").alias("total"))
    low = F.least("volume", F.col("total") - F.col("volume"))
    return s.crossJoin(F.broadcast(total)).select("label", F.when(low > 0, (F.col("volume") - F.col("inside")) / low).otherwise(0.0).alias("conductance"))


def mixing(edges: DataFrame, truth: DataFrame) -> DataFrame:
    """One row (mu): share of edges between different communities."""
    s = community_sums(edges, truth)
    return s.agg((1 - F.sum("inside") / F.sum("volume")).alias("mu"))


def community_profile(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """One row: communities, largest, median size, inner edges per outer edge."""
    s = community_sums(edges, labels)
    out = F.sum("volume") - F.sum("inside")
    return s.agg(F.count(F.lit(1)).alias("communities"), F.max("size").alias("largest"), F.percentile("size", 0.5).alias("median_size"), F.when(out > 0, F.sum("inside") / out).alias("inner_per_outer"))


def relative_change(q: float, base: float) -> float:
    """Percent by which q differs from a baseline's."""
    return 100.0 * (q - base) / base if base else 0.0


def gain_share(curve: list[float], sweeps: int = 5) -> float:
    """Share of the final gain in modularity that the first sweeps brought."""
    return (curve[min(sweeps, len(curve)) - 1] - 0.0) / curve[-1] if curve and curve[-1] else 0.0
