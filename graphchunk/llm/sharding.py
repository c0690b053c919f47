"""Sharding by a Feistel permutation with cycle walking over global row numbers.

Rows get dense global numbers in a reproducible order; a keyed permutation of [0, n) sends each number to a place, and
the place alone tells shard (place mod shards) and slot (place div shards).  Law ``rows``: shards differ by one row at
most and slots have no gaps.  Everything is DataFrame code, and only narrow rows (no texts) are shuffled.

Defined results.  A null text has size 8 and checksum 0.  Rows alike in all output columns are interchangeable: they are
counted before the shuffle and numbered together, so that one repeated row cannot make a large group.  An empty table
gives an empty result.  Further input columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def number_rows(rows: DataFrame, order: list[str], buckets: int) -> DataFrame:
    """Adds ``row_number``: dense, from 0, the same whenever the rows are the same.

    Rows are dealt to ``buckets`` hash buckets; bucket counts (a table of ``buckets`` rows) give each bucket's first
    number, and a window inside the bucket the rest.
    """
    counted = rows.groupBy(*order).agg(F.count(F.lit(1)).alias("_n")).withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)))
    firsts = counted.groupBy("_bucket").agg(F.sum("_n").alias("_rows"))
    before = Window.partitionBy(F.lit(0)).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    firsts = firsts.select("_bucket", F.coalesce(F.sum("_rows").over(before), F.lit(0)).alias("_first"))
    inside = Window.partitionBy("_bucket").orderBy(*order)
    at = F.col("_first") + F.coalesce(F.sum("_n").over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    numbered = counted.join(F.broadcast(firsts), "_bucket").withColumn("_at", at)  # at most `buckets` rows are broadcast
    return numbered.withColumn("row_number", F.explode(F.sequence("_at", F.col("_at") + F.col("_n") - 1))).select(*order, "row_number")


def feistel(x: Column, n: Column, seed: int, rounds: int = 6) -> Column:
    """One pass of the permutation over [0, a * b), with a = ceil(sqrt n) and b = ceil(n / a): a * b - n < a.

    Halves are residues modulo a and b; each round adds a keyed function of one half to the other.
    """
    a = F.greatest(F.ceil(F.sqrt(n.cast("double"))), F.lit(1)).cast("long")
    b = F.greatest(F.ceil(n / a), F.lit(1)).cast("long")
    halves = F.struct(F.pmod(x, a).alias("l"), F.floor(x / a).cast("long").alias("r"))

    def one(h: Column, k: Column) -> Column:
        left, right = h["l"], h["r"]
        even = F.pmod(k, F.lit(2)) == 0
        new_l = F.when(even, F.pmod(left + F.pmod(F.xxhash64(F.lit(seed), k, right), a), a)).otherwise(left)
        new_r = F.when(even, right).otherwise(F.pmod(right + F.pmod(F.xxhash64(F.lit(seed), k, left), b), b))
        return F.struct(new_l.alias("l"), new_r.alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(rounds - 1)), halves, one, lambda h: h["r"] * a + h["l"])


def permute(x: Column, n: Column, seed: int, walk: int) -> Column:
    """Place of number ``x`` < n: the permutation is applied again while its value is n or more.

    At most a - 1 values lie outside [0, n), so a walk has at most a steps; ``walk`` bounds the steps tried, and the
    expression raises an error where they did not suffice, rather than give a wrong place.
    """
    step = lambda acc, k: F.when(acc["inside"], acc).otherwise(_moved(acc["x"], n, seed))
    start = _moved(x, n, seed)
    end = F.aggregate(F.sequence(F.lit(1), F.lit(walk)), start, step)
    return F.when(end["inside"], end["x"]).otherwise(F.raise_error(F.lit("cycle walk did not end")).cast("long"))


def _moved(x: Column, n: Column, seed: int) -> Column:
    y = feistel(x, n, seed)
    return F.struct(y.alias("x"), (y < n).alias("inside"))


def shard_rows(docs: DataFrame, shards: int = 24, seed: int = 29, buckets: int = 4096, walk: int = 64) -> DataFrame:
    """Per document: doc_id, size, text_crc32, row_number, place, shard, slot.

    ``walk`` = 64 steps always suffice up to 4,096 rows; beyond, a walk leaves [0, n) with chance below 1 / sqrt(n) at
    each step, so 64 steps fail with chance below 10^-115.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    order = ["doc_id", "size", "text_crc32"]
    n = rows.agg(F.count(F.lit(1)).alias("_total"))
    numbered = number_rows(rows, order, buckets).crossJoin(F.broadcast(n))  # one row
    placed = numbered.withColumn("place", permute(F.col("row_number"), F.col("_total"), seed, walk))
    return placed.select(*order, "row_number", "place", F.pmod("place", F.lit(shards)).cast("int").alias("shard"), F.floor(F.col("place") / shards).cast("long").alias("slot"))


def op10_feistel_sharding(spark, sf_dir):
    """Query: all documents into shards 0 to 23, counts at most one apart."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = shard_rows(docs)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
