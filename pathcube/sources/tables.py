"""Readers with explicit schemas and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = (
    "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
)
READINGS = "epc string, loc string, ts timestamp_ntz"
#: Text files keep microseconds.
TIMES = {"timestampNTZFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_readings(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """Readings from text files, never inferring a schema."""
    reader = spark.read.schema(READINGS).options(**TIMES)
    return reader.option("header", "true").csv(path) if fmt == "csv" else reader.json(path)


def write_cube(df: DataFrame, path: str, by: tuple[str, ...] = ("cuboid_id", "level_id")) -> None:
    """Rows of one cuboid together, so that a cell's query prunes to its folder."""
    df.repartition(*by).sortWithinPartitions(*by).write.mode("overwrite").partitionBy(*by).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str = "tid", buckets: int = 16) -> None:
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def write_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def write_json(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").options(**TIMES).json(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").options(**TIMES).option("header", "true").csv(path)


def as_struct_json(df: DataFrame, *keys: str, name: str = "json") -> DataFrame:
    return df.select(*keys, F.to_json(F.struct(*[c for c in df.columns if c not in keys])).alias(name))
