"""Structured Streaming: windowed counts with late data, joins, per-key state, and labels that follow a stream of edges."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import vote
from ..plans.storage import exists, materialise


def tumbling_counts(events: DataFrame, width: str = "1 hour", late: str | None = "2 hours") -> DataFrame:
    """Events by window and type; rows later than ``late`` are dropped."""
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def session_counts(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))


def once_each(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Repeated event ids within the lateness are dropped."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream - table join."""
    return events.join(customers, F.col("user_id") == F.col("c_custkey"), "left")


def co_occurring(left: DataFrame, right: DataFrame, within: str = "60 seconds", late: str = "10 minutes") -> DataFrame:
    """Stream - stream join: user pairs of one event type within an interval, as edges (a, b, ts)."""
    a = left.withWatermark("ts", late).select(F.col("ts").alias("at"), F.col("user_id").alias("a"), F.col("event_type").alias("ta"))
    b = right.withWatermark("ts", late).select(F.col("ts").alias("bt"), F.col("user_id").alias("b"), F.col("event_type").alias("tb"))
    on = (F.col("ta") == F.col("tb")) & (F.col("a") != F.col("b")) & (F.col("bt") >= F.col("at")) & (F.col("bt") <= F.col("at") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on).select("a", "b", F.col("bt").alias("ts"))


def running_degree(events: DataFrame) -> DataFrame:
    """(user_id, n): events of each user so far, kept as state."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long", "n long", "update", GroupStateTimeout.NoTimeout)


def run_once(stream: DataFrame, table: str, mode: str, checkpoint: str) -> None:
    """All that is there now, into an in-memory table; a later call goes on where this one ended."""
    stream.writeStream.format("memory").queryName(table).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


class LabelStore:
    """Labels that follow a stream of edges: after each batch only vertices near new edges vote again.

    Edges and labels are versioned by batch id, so that a repeated batch overwrites its own version and changes nothing else.
    """

    def __init__(self, spark: SparkSession, path: str, passes: int = 3, batches: int = 2, seed: int = 0):
        self.spark, self.path, self.passes, self.batches, self.seed, self.last = spark, path, passes, batches, seed, -1

    def edges(self, upto: int) -> DataFrame:
        return self.spark.read.schema("src long, dst long, w double, batch int").parquet(f"{self.path}/edges").where(F.col("batch") <= upto).select("src", "dst", "w").distinct()

    def labels(self, version: int | None = None) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/labels/v={self.last if version is None else version}")

    def absorb(self, new: DataFrame, batch: int) -> None:
        new.select("src", "dst", "w").write.mode("overwrite").parquet(f"{self.path}/edges/batch={batch}")
        every = self.edges(batch)
        touched = new.select(F.col("src").alias("v")).distinct()
        near = touched.union(every.join(touched.select(F.col("v").alias("src")), "src", "left_semi").select(F.col("dst").alias("v"))).distinct()
        older = f"{self.path}/labels/v={batch - 1}"
        known = self.labels(batch - 1) if exists(self.spark, older) else self.spark.createDataFrame([], "v long, label long")
        state = known.join(touched, "v", "full").select("v", F.coalesce("label", "v").alias("label"))
        voting = every.join(near.select(F.col("v").alias("src")), "src", "left_semi")
        for k in range(self.passes):
            state = materialise(vote.one_pass(voting, state, None, "batches", self.batches, "keep_hash", self.seed, batch * self.passes + k), "stream-labels")
        state.write.mode("overwrite").parquet(f"{self.path}/labels/v={batch}")
        self.last = batch

    def follow(self, stream: DataFrame, checkpoint: str) -> None:
        stream.writeStream.foreachBatch(self.absorb).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
