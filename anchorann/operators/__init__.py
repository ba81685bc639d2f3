"""Joins and selections that the methods need and Spark lacks; each is a rewrite onto built-in operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, ranges: DataFrame, on: str, lo: str, hi: str, bin_width: float, by: list[str] | None = None, most_bins: int = 1_000) -> DataFrame:
    """Points with the ranges that hold them (both ends included), as an equality join on bins.

    Ranges are entered in every bin they touch, at most most_bins of them; wider ones go to a coarser
    grid, bins most_bins times as wide, which points enter too."""
    by = by or []
    fine, coarse = float(bin_width), float(bin_width) * most_bins
    wide = (F.floor(F.col(hi) / fine) - F.floor(F.col(lo) / fine)) >= most_bins
    grid = lambda x, step: F.floor(x / step).cast("long")
    r = ranges.withColumn("__wide", wide)
    bins = F.when(F.col("__wide"), F.sequence(grid(F.col(lo), coarse), grid(F.col(hi), coarse))).otherwise(F.sequence(grid(F.col(lo), fine), grid(F.col(hi), fine)))
    r = r.where(F.col(lo) <= F.col(hi)).withColumn("__bin", F.explode(bins))
    p = points.where(F.col(on).isNotNull()).withColumn("__g", F.explode(F.array(F.struct(F.lit(False).alias("__wide"), grid(F.col(on), fine).alias("__bin")), F.struct(F.lit(True).alias("__wide"), grid(F.col(on), coarse).alias("__bin")))))
    p = p.select(*points.columns, "__g.*")
    met = p.join(r, ["__wide", "__bin", *by])
    return met.where((F.col(on) >= F.col(lo)) & (F.col(on) <= F.col(hi))).drop("__wide", "__bin")


def interval_join(a: DataFrame, b: DataFrame, by: list[str], a_time: str, b_time: str, before: float, after: float) -> DataFrame:
    """Rows of a with those rows of b whose time lies in [a_time - before, a_time + after] seconds."""
    seconds = lambda c: F.col(c).cast("timestamp").cast("double")
    left = a.withColumn("__lo", seconds(a_time) - before).withColumn("__hi", seconds(a_time) + after)
    right = b.withColumn("__at", seconds(b_time))
    return range_join(right, left, "__at", "__lo", "__hi", max(before + after, 1e-6), by).drop("__lo", "__hi", "__at")


def asof_nearest(left: DataFrame, right: DataFrame, by: list[str], on: str, value: str, side: str = "both") -> DataFrame:
    """left with the value of the nearest right row at or before (below) and at or after (above) `on`.

    A union and one window a side; rows of right come first at equal places below, last above."""
    cols = left.columns
    tagged = left.select(*cols, F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(None).cast(right.schema[on].dataType).alias("__on"), F.lit(1).alias("__left"))
    fill = [F.lit(None).cast(left.schema[c].dataType).alias(c) if c not in [*by, on] else F.col(c) for c in cols]
    other = right.select(*fill, F.col(value).alias("__v"), F.col(on).alias("__on"), F.lit(0).alias("__left"))
    rows = tagged.unionByName(other)
    pick = F.when(F.col("__left") == 0, F.struct(F.col("__on").alias("at"), F.col("__v").alias("v")))
    up = Window.partitionBy(*by).orderBy(F.col(on), F.col("__left"), F.col("__v")).rowsBetween(Window.unboundedPreceding, 0)
    down = Window.partitionBy(*by).orderBy(F.col(on).desc(), F.col("__left"), F.col("__v").desc()).rowsBetween(Window.unboundedPreceding, 0)
    out = rows
    if side in ("both", "below"):
        out = out.withColumn("below", F.last(pick, ignorenulls=True).over(up))
    if side in ("both", "above"):
        out = out.withColumn("above", F.last(pick, ignorenulls=True).over(down))
    return out.where("__left = 1").drop("__v", "__on", "__left")


def topk_per_key(df: DataFrame, key: str | list[str], order: list[Column], k: int, name: str = "rank") -> DataFrame:
    """The first k rows of each key; Spark cuts below the shuffle as well."""
    keys = [key] if isinstance(key, str) else key
    return df.withColumn(name, F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col(name) <= k)


def tree_topk(df: DataFrame, key: str, order: list[Column], k: int, fanout: int = 64, levels: int = 2) -> DataFrame:
    """As topk_per_key for keys that very many tasks hold rows of: salted rounds before the last one."""
    out = df.withColumn("__salt", F.spark_partition_id())
    for level in range(levels - 1):
        out = out.withColumn("__salt", F.pmod("__salt", F.lit(fanout ** (levels - 1 - level))))
        out = topk_per_key(out, [key, "__salt"], order, k, "__r").drop("__r")
    return topk_per_key(out.drop("__salt"), key, order, k)


def agreement(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """(both, only_a, only_b): sizes of the sets of keys."""
    x, y = a.select(*keys), b.select(*keys)
    one = lambda df, name: df.agg(F.count("*").alias(name))
    return one(x.intersect(y), "both").crossJoin(one(x.subtract(y), "only_a")).crossJoin(one(y.subtract(x), "only_b"))  # single rows
