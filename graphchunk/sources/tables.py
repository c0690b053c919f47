"""Input tables are Parquet files or folders named ``<table>.parquet`` under one directory (any Spark path)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table_path(sf_dir: str, name: str) -> str:
    return f"{sf_dir.rstrip('/')}/{name}.parquet"


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One input table, restricted to ``columns`` where given, so that the scan reads nothing else."""
    df = spark.read.parquet(table_path(sf_dir, name))
    return df.select(*columns) if columns else df
