"""Python functions for what built-in functions cannot say, over Arrow batches."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from .mix import mix_np


@F.pandas_udf("long")
def mix_udf(x: pd.Series, a: pd.Series) -> pd.Series:
    """Reference of the hash expression."""
    return pd.Series(mix_np(x.to_numpy(), a.to_numpy()))


@F.pandas_udf("double")
def entropy_udaf(x: pd.Series) -> float:
    """Entropy of a group's labels."""
    p = x.value_counts().to_numpy() / max(1, len(x))
    return float(-(p * np.log(p)).sum())


@F.pandas_udf("double")
def gini_udaf(x: pd.Series) -> float:
    """Gini index of a group's values."""
    v = np.sort(x.to_numpy(float))
    n = len(v)
    return float((2 * np.arange(1, n + 1) - n - 1) @ v / (n * v.sum())) if n and v.sum() else 0.0


@F.udtf(returnType="v long, hops int")
class ReachWithin:
    """Vertices within ``most`` hops of a start, by the adjacency given as arrays (one chunk's)."""

    def eval(self, start: int, sources: list, targets: list, most: int):
        near: dict[int, list[int]] = {}
        for a, b in zip(sources, targets):
            near.setdefault(a, []).append(b)
        seen, edge = {start: 0}, [start]
        for hop in range(1, most + 1):
            edge = [b for a in edge for b in near.get(a, ()) if b not in seen and not seen.update({b: hop})]
        for v, h in seen.items():
            yield v, h
