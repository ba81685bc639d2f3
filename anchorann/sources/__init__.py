"""Readers and the split into objects and held-out queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_text(spark: SparkSession, path: str, kind: str, schema: str = "value string") -> DataFrame:
    """json, csv or text with a given schema (no inference pass)."""
    return spark.read.schema(schema).format(kind).load(path)


def rate(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """A stream of (ts, id) that makes itself, for tests of streams."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().select(F.col("timestamp").alias("ts"), F.col("value").alias("id"))


def stream(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def split_queries(df: DataFrame, q: int, seed: int = 42, key: str = "id") -> tuple[DataFrame, DataFrame]:
    """(objects, queries): q rows first in the order of md5, held out of the objects."""
    order = F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")))
    queries = df.orderBy(order, key).limit(q)
    return df.join(F.broadcast(queries.select(key)), key, "left_anti"), queries  # q rows


def split_every(df: DataFrame, step: int = 20, key: str = "id") -> tuple[DataFrame, DataFrame]:
    """(objects, queries): every row whose key is divisible by step asks all other rows."""
    return df.where(F.col(key) % step != 0), df.where(F.col(key) % step == 0)
