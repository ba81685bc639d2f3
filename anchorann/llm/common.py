"""Shared helpers: the shared folder, tables written there, word and null rules."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word, everywhere in this subpackage: a run of characters other than space, tab and line ends.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Where the session names none: the warehouse, which they share as
    well; a folder of this machine for sessions that run on it alone."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        local = spark.sparkContext.master.startswith("local")
        found = "file:///tmp/anchorann-shared" if local else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_anchorann"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df as a table in the shared folder and read it again: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables that materialise() wrote and nothing reads any more."""
    for df in tables:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df.scratch_path)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def meet(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """A join of two sides that both grow with the input: sorted and merged at every size, so that nothing is broadcast
    that later won't fit and small runs foretell large ones; hot keys of the left are split as skew."""
    return left.join(right.hint("merge"), on, how)


#: Rows, of a few numbers each, up to which a side is broadcast.
BROADCAST_ROWS = 100_000


def meet_few(left: DataFrame, few: DataFrame, on, how: str = "inner") -> DataFrame:
    """A join with a written table that is usually small: broadcast behind a check of its size, so that hot keys of the left
    are not gathered; merged beyond it."""
    small = few.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return left.join(F.broadcast(few) if small else few.hint("merge"), on, how)


def word_count(text: Column) -> Column:
    """Number of words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def unit_interval(key: Column, salt: str) -> Column:
    """A number in (0, 1) that the key and the salt alone decide; the same in any SQL engine with md5."""
    text = F.concat(F.coalesce(key.cast("string"), F.lit("")), F.lit(":" + salt))
    head = F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")
    return (head.cast("double") + F.lit(0.5)) / F.lit(float(2**52))


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
