"""A non-linear integer hash that Spark, numpy and SQL compute alike: no overflow below 2^63 for x >= 0 and 0 <= a < 2^40.

It replaces random draws everywhere, so that a retried task decides as the first one did.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

P = 2147483647


def mix(x: Column, a: Column) -> Column:
    """Spark expression."""
    p, a = F.lit(P).cast("long"), a.cast("long")
    h = (x.cast("long") % p * F.lit(48271).cast("long") + a * F.lit(69621).cast("long") + F.lit(1).cast("long")) % p
    h = (h * h % p * F.lit(16807).cast("long") + a) % p
    return h * h % p


def mix_np(x, a):
    """The same on numpy integers."""
    x, a = np.asarray(x, np.int64), np.asarray(a, np.int64)
    h = (x % P * 48271 + a * 69621 + 1) % P
    h = (h * h % P * 16807 + a) % P
    return h * h % P


def mix_sql(x: str, a: str) -> str:
    """The same as SQL text (both arguments are repeated in it, so name columns rather than long expressions)."""
    x, a = f"CAST({x} AS BIGINT)", f"CAST({a} AS BIGINT)"
    h1 = f"(({x} % {P} * 48271 + {a} * 69621 + 1) % {P})"
    h3 = f"((({h1} * {h1}) % {P} * 16807 + {a}) % {P})"
    return f"(({h3} * {h3}) % {P})"
