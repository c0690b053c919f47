"""Joins of rows with one row per key, where a key may hold a large part of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a key that is salted, at least.
LEAST = 512
#: Keys that are salted at most.  Whatever is left out of so many heaviest keys has less than this share of the rows.
MOST_KEYS = 1000


def salted_join(
    rows: DataFrame, table: DataFrame, keys: list[str], weight: str, by: list[str], how: str = "inner", salts: int = 64, least: int = LEAST, weights: DataFrame | None = None
) -> DataFrame:
    """``rows`` joined (inner or left) to ``table``, which has one row per key and the key's number of rows in ``weight``.

    The heaviest keys, at most MOST_KEYS of them and none with less than ``least`` rows, are dealt to ``salts`` tasks by a hash of the
    columns ``by``; their rows of ``table`` are repeated for each.  The other keys are joined as they are.  ``weight`` is dropped.  ``table`` is read
    twice, so it should be a small plan or a materialised one; where rows of ``table`` are wide, ``weights`` has the keys and their weight instead of it.
    """
    heaviest = (table if weights is None else weights).where(F.col(weight) >= least).orderBy(F.desc(weight), *keys).limit(MOST_KEYS)
    hot = F.broadcast(heaviest.select(*keys, F.lit(True).alias("_hot")))  # at most MOST_KEYS rows
    salt = F.when(F.col("_hot"), F.pmod(F.xxhash64(*by), F.lit(salts))).otherwise(F.lit(0)).cast("int")
    every = F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    left = rows.join(hot, keys, "left").withColumn("_salt", salt).drop("_hot")
    right = table.drop(weight).join(hot, keys, "left").withColumn("_salt", F.explode(every)).drop("_hot")
    return left.join(right, [*keys, "_salt"], how).drop("_salt")
