"""Intermediate tables of this subpackage's operators, and readers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathcube.sources.store import discard, materialise, shared_dir

__all__ = ["discard", "materialise", "shared_dir", "small_batches", "table"]


def small_batches(df: DataFrame, rows: int = 2048) -> DataFrame:
    """``df``, with Arrow batches of at most ``rows`` from now on in its session: long texts make 10 000 rows heavy."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(df.sparkSession.conf.get(name, "10000")) > rows:
        df.sparkSession.conf.set(name, str(rows))
    return df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return small_batches(spark.read.parquet(f"{sf_dir}/{name}.parquet"))
