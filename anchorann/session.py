"""Sessions for use outside a cluster, tables in the folder that a cluster shares, and plans as text."""

from __future__ import annotations

import contextlib
import io
import uuid

from pyspark.sql import DataFrame, SparkSession


def local(cpus: int = 8, partitions: int = 8) -> SparkSession:
    """A local session; on a cluster use the session as given."""
    built = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(partitions)).config("spark.ui.enabled", "false")
    return built.config("spark.sql.session.timeZone", "UTC").config("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider").getOrCreate()


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share: that of spark.checkpoint.dir, else in the warehouse, which
    they share as well; a folder of this machine only for sessions that run on it alone."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        on_one = spark.sparkContext.master.startswith("local")
        base = "file:///tmp/anchorann-shared" if on_one else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_anchorann"
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str, group: int | None = None) -> DataFrame:
    """df as a table in the shared folder, which survives lost executors; its discard() deletes it.

    group: rows of a row group at most. Spark reads up to 4,096 rows of a group at once, which takes memory where they are wide."""
    spark, path = df.sparkSession, scratch(df.sparkSession, name)
    (df.write.option("parquet.block.row.count.limit", group) if group else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    out.discard = lambda: place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    return out


def explain_plan(df: DataFrame, mode: str = "formatted") -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain(mode)
    return out.getvalue()
