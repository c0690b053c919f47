"""Cost measures over ledgers: lists of rows, or the ledger table of :data:`LEDGER`."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LEDGER = (
    "run_id string, graph string, variant string, partition string, chunks int, local_cap int, ordering string, tie string, seed long, sweep int, chunk int, local_iters int, "
    "updates long, copy_s double, work_s double, t_copy int, t_work int, edges long, ghosts long, bytes long, q double, labels long, status string"
)
NAMES = [c.split(" ")[0] for c in LEDGER.split(", ")]


def table(spark: SparkSession, rows: list[dict]) -> DataFrame:
    """A ledger table from rows with any of its columns."""
    return spark.createDataFrame([tuple(r.get(n) for n in NAMES) for r in rows], LEDGER)


def append(ledger: DataFrame, path: str) -> None:
    ledger.write.mode("append").parquet(path)


def geomean(column: str):
    """Geometric mean of positive values."""
    return F.exp(F.avg(F.log(F.when(F.col(column) > 0, F.col(column)))))


def iter_increase(ledger: DataFrame, base: str = "baseline") -> DataFrame:
    """(graph, variant, partition, chunks, local_cap, sweeps, increase): percent more sweeps than the graph's baseline, geometric means over runs."""
    runs = ledger.groupBy("run_id", "graph", "variant", "partition", "chunks", "local_cap").agg(F.count(F.lit(1)).alias("n"))
    means = runs.groupBy("graph", "variant", "partition", "chunks", "local_cap").agg(geomean("n").alias("sweeps"))
    ref = means.where(F.col("variant") == base).groupBy("graph").agg(F.first("sweeps").alias("ref"))
    return means.join(ref, "graph").withColumn("increase", 100 * (F.col("sweeps") / F.col("ref") - 1)).drop("ref")


def speedup(ledger: DataFrame, base: str = "baseline") -> DataFrame:
    """(graph, variant, s_per_sweep, speedup): seconds per sweep against the graph's baseline."""
    per = ledger.groupBy("graph", "variant", "run_id").agg((F.sum(F.coalesce("copy_s", F.lit(0.0)) + F.coalesce("work_s", F.lit(0.0))) / F.countDistinct("sweep")).alias("s"))
    means = per.groupBy("graph", "variant").agg(geomean("s").alias("s_per_sweep"))
    ref = means.where(F.col("variant") == base).select("graph", F.col("s_per_sweep").alias("ref"))
    return means.join(ref, "graph").select("graph", "variant", "s_per_sweep", (F.col("ref") / F.col("s_per_sweep")).alias("speedup"))


def time_to(curve: list[dict], reached) -> float | None:
    """Seconds until a rule over the ledger so far holds."""
    spent = 0.0
    for i, row in enumerate(curve):
        spent += (row.get("copy_s") or 0.0) + (row.get("work_s") or 0.0)
        if reached(curve[: i + 1]):
            return spent
    return None


def relate(rows: DataFrame, x: str, y: str) -> DataFrame:
    """One row (pearson, spearman) of two columns over graphs."""
    from pyspark.sql import Window

    everything = Window.partitionBy(F.lit(0))  # one row per graph
    ranked = rows.select(x, y, F.rank().over(everything.orderBy(x)).alias("rx"), F.rank().over(everything.orderBy(y)).alias("ry"))
    return ranked.agg(F.corr(x, y).alias("pearson"), F.corr("rx", "ry").alias("spearman"))


def geomean_of(values: list[float]) -> float:
    good = [v for v in values if v > 0]
    return math.exp(sum(map(math.log, good)) / len(good)) if good else float("nan")
