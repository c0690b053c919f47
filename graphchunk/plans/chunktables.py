"""Values of vertices as one intermediate table per chunk: a visit rewrites its own chunk and reads what it needs of the others."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from .storage import materialise, new_path, remove


class ChunkTables:
    """Rows with a column ``chunk``, stored by chunk.

    ``seen`` holds the measures of each chunk's last write: aggregates that are observed while the rows are written, so that no job
    reads them again.
    """

    def __init__(self, rows: DataFrame, label: str, **measures: Column):
        self.spark, self.label, self.measures = rows.sparkSession, label, measures
        whole = materialise(rows.withColumn("_part", F.col("chunk")).repartition("_part"), label, ["_part"])
        self.schema = rows.schema
        self.root = whole._graphchunk_path
        self.seen = {r["chunk"]: r.asDict() for r in self._measured(whole.drop("_part")).collect()}  # one row per chunk
        self.paths = {c: f"{self.root}/_part={c}" for c in sorted(self.seen)}

    def _measured(self, whole: DataFrame) -> DataFrame:
        return whole.groupBy("chunk").agg(F.count(F.lit(1)).alias("n"), *[m.alias(k) for k, m in self.measures.items()])

    @property
    def chunks(self) -> list[int]:
        """Numbers of the chunks that hold something."""
        return list(self.paths)

    def read(self, chunks: Iterable[int] | None = None) -> DataFrame:
        """The rows of some chunks, or of all, as one scan."""
        paths = [self.paths[c] for c in (self.paths if chunks is None else chunks)]
        if not paths:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).parquet(*paths)

    def others(self, chunk: int) -> DataFrame:
        return self.read([c for c in self.paths if c != chunk])

    def write(self, chunk: int, rows: DataFrame) -> dict:
        """Replace a chunk's rows; returns the measures of the new ones."""
        seen, path = Observation(), new_path(self.spark, self.label)
        rows.select(*self.schema.names).observe(seen, F.count(F.lit(1)).alias("n"), *[m.alias(k) for k, m in self.measures.items()]).write.parquet(path)
        if not self.paths[chunk].startswith(self.root):
            remove(self.spark, self.paths[chunk])
        self.paths[chunk] = path
        self.seen[chunk] = {"chunk": chunk, **seen.get}
        return self.seen[chunk]

    def total(self, measure: str):
        return sum(r[measure] or 0 for r in self.seen.values())


__all__ = ["ChunkTables"]
