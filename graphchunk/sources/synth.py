"""Synthetic community graphs, generated in parallel from integer hashes (the same rows for the same seed)."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.mix import P, mix
from .graphs import symmetrise


def _long(x: int):
    return F.lit(x).cast("long")


def _unit(x, a):
    return mix(x, a).cast("double") / float(P)


def _power(u, low: float, high: float, exponent: float):
    """Inverse of the distribution function of a truncated power law with the given exponent, at u in [0, 1)."""
    if abs(exponent - 1.0) < 1e-9:
        return F.lit(low) * F.pow(F.lit(high / low), u)
    e = 1.0 - exponent
    return F.pow(F.lit(low**e) + u * F.lit(high**e - low**e), F.lit(1.0 / e))


def _least_degree(mean: float, high: float, exponent: float) -> float:
    """Lower end of the truncated power law with a given mean, by bisection."""
    def average(low: float) -> float:
        if abs(exponent - 2.0) < 1e-9:
            return math.log(high / low) / (1 / low - 1 / high)
        a, b = 2.0 - exponent, 1.0 - exponent
        return (b / a) * (high**a - low**a) / (high**b - low**b)

    low, top = 1.0, mean
    for _ in range(60):
        mid = (low + top) / 2
        low, top = (mid, top) if average(mid) < mean else (low, mid)
    return low


def _stubs(members: DataFrame, mu: float, seed: int) -> DataFrame:
    """Edges from (v, community, degree): a share 1 - mu of each vertex's stubs is matched inside its community, the rest among all.

    Stubs stand in hashed order and neighbours in it are matched, so that no list of stubs is collected.  Global stubs are dealt to
    hashed groups first; a group holds about a thousand.
    """
    inner = F.round(F.col("degree") * (1 - mu)).cast("int")
    stubs = members.withColumn("k", F.explode(F.sequence(F.lit(0), F.greatest(F.col("degree").cast("int") - 1, F.lit(0))))).where(F.col("degree") >= 1)
    stubs = stubs.withColumn("local", F.col("k") < inner).withColumn("h", mix(F.col("v"), F.col("k").cast("long") + seed))
    total = stubs.where(~F.col("local")).count()
    n_groups = max(1, total // 1000)
    where = F.when(F.col("local"), F.col("community")).otherwise(-1 - mix(F.col("h"), _long(seed + 1)) % n_groups)
    at = Window.partitionBy("where").orderBy("h", "v", "k")
    ranked = stubs.withColumn("where", where).withColumn("r", F.row_number().over(at)).withColumn("next", F.lead("v").over(at))
    return symmetrise(ranked.where(F.col("r") % 2 == 1).select(F.col("v").alias("a"), F.col("next").alias("b")))


def _lfr(n: int, mean: float, largest: int, tau1: float, tau2: float, mu: float, community: tuple[int, int], seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(edges a < b, community of each vertex) on numpy: the whole graph in one process."""
    rng = np.random.default_rng(seed)
    low = _least_degree(mean, float(largest), tau1)

    def power(u, lo, hi, exponent):
        e = 1.0 - exponent
        return lo * (hi / lo) ** u if abs(e) < 1e-9 else (lo**e + u * (hi**e - lo**e)) ** (1 / e)

    degree = np.round(power(rng.random(n), low, float(largest), tau1)).astype(int)
    degree[rng.integers(n)] = largest
    inner = np.minimum(np.floor(degree * (1 - mu) + rng.random(n)).astype(int), degree)
    # a vertex needs a community larger than its inner degree, and twice of it leaves room for several such vertices
    top = min(n, max(community[1], 2 * int(inner.max()) + 2))
    sizes = [top]
    while sum(sizes) < n:
        sizes.append(int(round(power(rng.random(), float(community[0]), float(top), tau2))))
    sizes[-1] -= sum(sizes) - n
    if sizes[-1] < community[0] and len(sizes) > 1:
        sizes[0] += sizes.pop()
    sizes = np.sort(np.array(sizes))[::-1]
    slots, label, free, taken = np.repeat(np.arange(len(sizes)), sizes), np.zeros(n, int), [], 0
    for v in np.argsort(-inner, kind="stable"):
        while taken < n and (sizes[slots[taken]] > inner[v] or not free):
            free.append(slots[taken])
            taken += 1
        at = int(rng.integers(len(free)))
        free[at], free[-1] = free[-1], free[at]
        label[v] = free.pop()
    inner = np.minimum(inner, sizes[label] - 1)
    edges: set[tuple[int, int]] = set()

    def match(stubs: np.ndarray, allowed) -> None:
        """Pairs stubs at random; what cannot be paired so swaps ends with a pair made before."""
        made: list[tuple[int, int]] = []
        for _ in range(60):
            rng.shuffle(stubs)
            left = [stubs[-1]] if len(stubs) % 2 else []
            for a, b in zip(stubs[0::2].tolist(), stubs[1::2].tolist()):
                e = (min(a, b), max(a, b))
                if a != b and allowed(a, b) and e not in edges:
                    edges.add(e)
                    made.append(e)
                else:
                    left += [a, b]
            if len(left) > 0.8 * len(stubs):
                stubs = np.array(left, int)
                break
            stubs = np.array(left, int)
        left = stubs.tolist()
        while len(left) > 1 and made:
            a, b = left.pop(), left.pop()
            for _ in range(300):
                i = int(rng.integers(len(made)))
                c, d = made[i] if rng.random() < 0.5 else made[i][::-1]
                x, y = (min(a, c), max(a, c)), (min(b, d), max(b, d))
                if a != c and b != d and x != y and x not in edges and y not in edges and allowed(a, c) and allowed(b, d):
                    edges.discard(made[i])
                    edges.update((x, y))
                    made[i] = x
                    made.append(y)
                    break

    for k in range(len(sizes)):
        members = np.flatnonzero(label == k)
        match(np.repeat(members, inner[members]), lambda a, b: True)
    match(np.repeat(np.arange(n), degree - inner), lambda a, b: label[a] != label[b])
    return np.array(sorted(edges), np.int64).reshape(-1, 2), label


def lfr_like(spark: SparkSession, n: int = 10_000, mean: float = 15, largest: int = 500, tau1: float = 2.0, tau2: float = 1.0, mu: float = 0.25, community: tuple[int, int] = (20, 100), seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """(edges, truth): degrees by a power law with exponent tau1, community sizes by one with tau2, mixing mu.

    Community sizes reach up to twice the largest inner degree, without which such degrees could not be met.  The graph is drawn by the driver, which bounds ``n``; :func:`two_level`
    draws graphs of any size in parallel.
    """
    if n > 1_000_000:
        raise ValueError("graphs of this kind are drawn by the driver; take two_level for more than 1,000,000 vertices")
    pairs, label = _lfr(n, mean, min(largest, n // 4), tau1, tau2, mu, community, seed)
    edges = spark.createDataFrame(pd.DataFrame({"a": pairs[:, 0], "b": pairs[:, 1]}), "a long, b long")
    return symmetrise(edges), spark.createDataFrame(pd.DataFrame({"v": np.arange(n), "label": label}), "v long, label long")


def two_level(spark: SparkSession, n: int, mean: float = 24, mu: float = 0.25, groups: int | None = None, largest: int | None = None, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """(edges, truth): two-level graph, random inside communities of equal expected size and random between them, heavy-tailed degrees."""
    top = float(largest or max(mean * 4, n**0.5))
    low = _least_degree(mean, top, 2.5)
    k = groups or max(2, int(n**0.5))
    v = spark.range(n).select(F.col("id").alias("v"))
    members = v.select("v", (mix(F.col("v"), _long(seed + 5)) % k).alias("community"), F.round(_power(_unit(F.col("v"), _long(seed + 11)), low, top, 2.5)).cast("int").alias("degree"))
    return _stubs(members, mu, seed), members.select("v", F.col("community").alias("label"))
