"""Graphs in files: edge lists in several formats, and row-compressed adjacency."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src long, dst long, w double"
FORMATS = ("text", "csv", "json", "orc", "parquet")


def read(spark: SparkSession, path: str, kind: str = "text") -> DataFrame:
    """Edges (src, dst, w).  Text: one edge a line, blanks or tabs between, weight optional, lines from # on are comments."""
    if kind == "text":
        lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#|$)"))
        parts = F.split(F.trim("value"), r"\s+")
        return lines.select(parts.getItem(0).cast("long").alias("src"), parts.getItem(1).cast("long").alias("dst"), F.coalesce(F.try_element_at(parts, F.lit(3)).cast("double"), F.lit(1.0)).alias("w"))
    return spark.read.format(kind).schema(SCHEMA).load(path)


def write(edges: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite") -> None:
    e = edges.select("src", "dst", "w")
    if kind == "text":
        e.select(F.concat_ws("\t", "src", "dst", "w").alias("value")).write.mode(mode).text(path)
    else:
        e.write.mode(mode).format(kind).save(path)


def write_rows(edges: DataFrame, path: str, chunk: str | None = None) -> None:
    """Row-compressed adjacency (v, nbrs, ws), sorted by vertex; partitioned by a chunk column where there is one."""
    keys = ["src"] if chunk is None else [chunk, "src"]
    rows = edges.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("n"))
    rows = rows.select(*keys[:-1], F.col("src").alias("v"), F.col("n.dst").alias("nbrs"), F.col("n.w").alias("ws")).sortWithinPartitions("v")
    (rows.write.partitionBy(chunk) if chunk else rows.write).mode("overwrite").parquet(path)


def read_rows(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select(F.col("v").alias("src"), F.explode(F.arrays_zip("nbrs", "ws")).alias("e")).select("src", F.col("e.nbrs").alias("dst"), F.col("e.ws").alias("w"))


def bucketed(edges: DataFrame, table: str, buckets: int) -> DataFrame:
    """A catalog table bucketed by source, so that later joins on it need no shuffle."""
    edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)
    return edges.sparkSession.table(table)
