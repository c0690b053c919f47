"""Intermediate tables that survive the loss of executors.

Iterative operators have to cut their lineage.  They do it by writing a Parquet table into the folder that the cluster
names in ``spark.checkpoint.dir`` and reading it back: such a table is columnar and compressed, is pruned by column on
every later read, and does not depend on any executor.  Only where that setting is absent (local tests) a temporary
folder of the driver is used, which in local mode every task can see.
"""

from __future__ import annotations

import contextlib
import contextvars
import functools
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}
_RECORDED: contextvars.ContextVar[list | None] = contextvars.ContextVar("recorded", default=None)
_OF_STAGE: dict[str, list[str]] = {}
#: Rows and bytes of an Arrow batch: the default of 10,000 rows holds tens of megabytes where rows carry texts.
_BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": "1000", "spark.sql.execution.arrow.maxBytesPerBatch": str(4 << 20)}
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder for intermediate tables, as a URI that driver and executors share."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        _LOCAL[app] = "file://" + tempfile.mkdtemp(prefix="graphchunk-")
    return _LOCAL[app]


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/graphchunk/{label}-{uuid.uuid4().hex}"


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def exists(spark: SparkSession, path: str) -> bool:
    fs, p = _fs(spark, path)
    return fs.exists(p)


def remove(spark: SparkSession, path: str) -> None:
    fs, p = _fs(spark, path)
    fs.delete(p, True)


def small_batches(spark: SparkSession) -> None:
    """Bounds what a Python worker holds at once; a size that the session has been given is left alone."""
    for key, value in _BATCH.items():
        if spark.conf.get(key, None) is None:
            spark.conf.set(key, value)


@contextlib.contextmanager
def short_lived_shuffles(spark: SparkSession) -> Iterator[None]:
    """Within the block, shuffle files go as soon as the query that wrote them has ended.

    A long chain of materialised steps otherwise keeps the shuffles of all steps on disk until the driver happens to
    collect its garbage.  Only tables written by :func:`materialise` may be used after the block.
    """
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, before)


def materialise(df: DataFrame, label: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` as an intermediate table and return the table read back (same schema, no lineage)."""
    spark = df.sparkSession
    path = new_path(spark, label)
    small_batches(spark)
    with short_lived_shuffles(spark):
        writer = df.write
        if partition_by:
            writer = writer.partitionBy(*partition_by)
        writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._graphchunk_path = path
    if _RECORDED.get() is not None:
        _RECORDED.get().append(path)
    return out


def staged(stage: Callable) -> Callable:
    """A pipeline stage (spark, docs, sf_dir) whose intermediate tables go when the next stage begins.

    Stages are consumed in turn: a stage's result has been written before the next one is called, so what it was computed from is
    of no use any more.  Tables of other queries are not touched.
    """

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str | None) -> DataFrame:
        small_batches(spark)
        app = spark.sparkContext.applicationId
        for path in _OF_STAGE.pop(app, []):
            remove(spark, path)
        paths: list[str] = []
        token = _RECORDED.set(paths)
        try:
            return stage(spark, docs, sf_dir)
        finally:
            _RECORDED.reset(token)
            _OF_STAGE[app] = paths

    return run


def tidy(query: Callable) -> Callable:
    """A query (spark, sf_dir) whose result is written as one intermediate table, after which all others that it made are removed."""

    @functools.wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        paths: list[str] = []
        result = None
        token = _RECORDED.set(paths)
        try:
            result = materialise(query(spark, sf_dir), "result")
        finally:
            _RECORDED.reset(token)
            for path in paths:
                if result is None or path != result._graphchunk_path:
                    remove(spark, path)
        return result

    return run


def discard(*tables: DataFrame) -> None:
    """Delete intermediate tables made by :func:`materialise` that nothing will read again."""
    for t in tables:
        path = getattr(t, "_graphchunk_path", None)
        if path:
            remove(t.sparkSession, path)
