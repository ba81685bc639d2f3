"""Mixing sources to target weights: weighted sampling without replacement by exponential keys.

Every document gets the key -ln(u) / weight, u being a fixed pseudo-random number of its id; in
ascending order of the keys the documents of a source form a weighted random sample of any length.
A source whose target is E whole sizes and a rest takes every document E times and then documents in
key order up to the rest. The last gap is closed by the one further document that fits it best, so
documents stay whole.

Nulls: a null text has size 0; a null source is a source of its own, the last; a null weight counts
as 1, a weight of 0 or less puts a document at the end. Repeated rows are documents of their own.
Empty tables give empty results. Columns of the input with the names added here are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Rows that one task orders at a time.
BLOCK_ROWS = 2_000


def source_targets(sizes: DataFrame, cycle: list[float], share: float, most: float) -> DataFrame:
    """One row per source (mix_source, source_size, n_docs, target) from rows (mix_source, size).

    Weights repeat along the sources in code-point order, null last. Targets are weight * level, cut
    at most * source_size, with the level at which they add up to share * all sizes."""
    per = sizes.groupBy("mix_source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    # one row per source from here on
    order = Window.orderBy(F.col("mix_source").asc_nulls_last())
    place = F.pmod(F.row_number().over(order) - 1, F.lit(len(cycle)))
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(float(x)) for x in cycle]), (place + 1).cast("int")))
    ramp = Window.orderBy(F.col("full_at"), F.col("mix_source").asc_nulls_last())
    before = ramp.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    per = (
        per.withColumn("cap", F.lit(float(most)) * F.col("source_size"))
        .withColumn("full_at", F.col("cap") / F.col("weight"))
        .withColumn("budget", F.lit(float(share)) * F.sum("source_size").over(everything))
        .withColumn("capped", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("open_weight", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("budget") - F.col("capped")) / F.col("open_weight"))
        .withColumn("turn", F.row_number().over(ramp))
    )
    # the level of the first source, in turn, that stays at or below its cap holds for all after it
    per = per.withColumn("level", F.min(F.when(F.col("level") <= F.col("full_at"), F.struct("turn", "level"))).over(everything)["level"])
    target = F.when(F.col("level").isNull() | (F.col("full_at") <= F.col("level")), F.col("cap")).otherwise(F.col("weight") * F.col("level"))
    return per.select("mix_source", "source_size", "n_docs", target.alias("target"))


def mix(
    docs: DataFrame,
    cycle: list[float] = (3.0, 1.0, 2.0),
    share: float = 1.5,
    most: float = 2.0,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weight_col: str | None = None,
    size_col: str | None = None,
    seed: str = "mix-1",
) -> DataFrame:
    """size_col: word counts where they are known, so that texts need not be read or moved again.

    (id_col, mix_source, size, source_size, target, copies), one row for each row of docs."""
    weight = F.coalesce(F.col(weight_col), F.lit(1.0)).cast("double") if weight_col else F.lit(1.0)
    u = common.unit_interval(F.col(id_col), seed)
    rows = docs.select(
        F.col(id_col).alias("mix_id"),
        F.col(source_col).cast("string").alias("mix_source"),
        (F.col(size_col) if size_col else common.word_count(F.col(text_col))).alias("size"),
        F.when(weight > 0, -F.log(u) / weight).otherwise(F.lit(float("inf"))).alias("mix_key"),
    )
    rows = common.materialise(rows, "mix-rows")
    sources = common.materialise(source_targets(rows, list(cycle), share, most), "mix-sources")

    same_source = lambda a, b: a["mix_source"].eqNullSafe(b["mix_source"])
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size") + 1e-12)).otherwise(0)
    spread = sources.select("mix_source", "source_size", "target", F.ceil(F.col("n_docs") / BLOCK_ROWS).alias("blocks"), epochs.alias("epochs"))
    spread = spread.withColumn("rest", F.greatest(F.col("target") - F.col("epochs") * F.col("source_size"), F.lit(0.0)))
    one = rows.alias("a").join(spread.alias("b"), same_source(rows, spread), "left").drop(spread["mix_source"])
    # a hot source is cut into runs of its key order, so no task orders more than a run
    block = F.least(F.floor((1 - F.exp(-F.col("mix_key"))) * F.col("blocks")), F.col("blocks") - 1)
    one = one.withColumn("block", block.cast("long"))
    totals = one.groupBy("mix_source", "block").agg(F.sum("size").alias("block_size"))
    runs = Window.partitionBy("mix_source").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumn("run_start", F.coalesce(F.sum("block_size").over(runs), F.lit(0))).drop("block_size")
    totals = totals.withColumnsRenamed({"mix_source": "t_source", "block": "t_block"})
    ranked = one.join(totals, F.col("mix_source").eqNullSafe(F.col("t_source")) & (F.col("block") == F.col("t_block")), "left").drop("t_source", "t_block")
    inside = Window.partitionBy("mix_source", "block").orderBy("mix_key", "mix_id", "size")
    ranked = (
        ranked.withColumn("place", F.row_number().over(inside))
        .withColumn("upto", F.col("run_start") + F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
        .withColumn("inside", F.col("upto") <= F.col("rest"))
        .drop("run_start", "blocks")
    )
    ranked = common.materialise(ranked, "mix-ranked")
    common.discard(rows, sources)

    gaps = ranked.groupBy("mix_source").agg((F.max("rest") - F.coalesce(F.max(F.when(F.col("inside"), F.col("upto"))), F.lit(0))).alias("gap"))
    gaps = gaps.withColumnRenamed("mix_source", "g_source")
    outside = ranked.where(~F.col("inside") & (F.col("size") > 0)).join(gaps, F.col("mix_source").eqNullSafe(F.col("g_source")))
    off = F.abs(F.col("size") - F.col("gap"))
    closing = outside.groupBy("mix_source").agg(F.min(F.when(off < F.col("gap"), F.struct(off.alias("off"), F.col("mix_key"), F.col("block").alias("c_block"), F.col("place").alias("c_place")))).alias("best"))
    closing = closing.select(F.col("mix_source").alias("c_source"), "best.c_block", "best.c_place")
    done = ranked.join(closing, F.col("mix_source").eqNullSafe(F.col("c_source")), "left")
    closes = F.coalesce((F.col("block") == F.col("c_block")) & (F.col("place") == F.col("c_place")), F.lit(False))
    copies = F.col("epochs") + F.when(F.col("inside") & (F.col("rest") > 0) | closes, 1).otherwise(0)
    return done.select(F.col("mix_id").alias(id_col), "mix_source", "size", "source_size", "target", copies.cast("long").alias("copies"))
