"""Arrivals by built-in expressions alone: a broadcast nested-loop join, array functions and windows."""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import arrival_width, collision_count, l2, level_in
from .lines import draw_lines
from .params import Params
from .search import ARRIVALS, LAST, MOST_QUERIES
from .session import written

#: Objects whose arrivals bound, for each query, what is kept of all.
FIRST = 2_048
#: Objects a file of them, and most files: a task's work is pairs, so small tables are dealt out too.
DEALT, FILES = 512, 4_096


def project_sql(df: DataFrame, lines) -> DataFrame:
    """df with proj, the projections on the lines; sums run in the order of the components."""
    from .functions import dot

    table = F.from_json(F.lit(json.dumps(lines.tolist())), "array<array<double>>")  # one literal: thousands take seconds to plan
    return df.withColumn("proj", F.transform(table, lambda a: dot(a, F.col("vec"))))


def arrivals_sql(objects: DataFrame, queries: DataFrame, params: Params, seed: int = 42, most: int | None = None) -> DataFrame:
    """The rows of search.ARRIVALS for anchored buckets: all, or `most` first ones a query. Queries are broadcast
    MOST_QUERIES at a time."""
    ids = [r["id"] for r in queries.select(F.col("id").cast("long")).orderBy("id").collect()]
    if not ids:
        return objects.sparkSession.createDataFrame([], ARRIVALS)
    lines = draw_lines(params.m, len(queries.first()["vec"]), seed)
    # written: a projection must not be taken again for every pair
    plain = lambda x: x.select(F.col("id").cast("long"), F.col("vec").cast("array<double>").alias("vec"))
    dealt = plain(objects).repartition(min(FILES, -(-params.n // DEALT) + 1))
    o, q = written(project_sql(dealt, lines), "sql-objects"), written(project_sql(plain(queries), lines), "sql-queries")
    parts = []
    for i in range(0, len(ids), MOST_QUERIES):
        some = q.where(F.col("id").between(ids[i], ids[min(i + MOST_QUERIES, len(ids)) - 1]))
        parts.append(first_arrivals(o, some.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"), F.col("proj").alias("qproj")), params, most))
    return reduce(DataFrame.unionByName, [*parts, occupied_levels(o, q, params)])


def none(kind: str):
    return F.lit(0).cast(kind)


def first_arrivals(o: DataFrame, q: DataFrame, params: Params, most: int | None) -> DataFrame:
    """The arrivals of ARRIVALS (kind 0) of one broadcast set of queries."""
    rho = arrival_width(F.col("proj"), F.col("qproj"), params.l)
    place = F.row_number().over(Window.partitionBy("qid").orderBy("key", "id"))
    if most is not None:
        # of some objects the last that may count: what comes after it does not count among all
        some = o.orderBy(F.xxhash64("id")).limit(FIRST).crossJoin(F.broadcast(q)).select("qid", "id", rho.alias("key"))
        last = written(some.withColumn("place", place).where(F.col("place") == most).select("qid", F.col("key").alias("last")), "sql-last")
        q = q.join(F.broadcast(last), "qid", "left").withColumn("last", F.coalesce("last", F.lit(float("inf"))))  # a row a query
    pairs = o.crossJoin(F.broadcast(q))  # MOST_QUERIES at most
    if most is not None:
        pairs = pairs.where(collision_count(F.col("proj"), F.col("qproj"), F.col("last")) >= params.l)
    each = pairs.select("qid", "id", rho.alias("key"), l2(F.col("vec"), F.col("qvec")).alias("dist"))
    if most is not None:
        each = each.withColumn("place", place).where(F.col("place") <= most)
    halves, good = params.half_widths(LAST + 1), params.good_distances(LAST + 1)
    return each.select(F.lit(0).alias("kind"), "qid", "id", level_in(F.col("key"), halves).alias("a"), "key", "dist", level_in(F.col("dist"), good).alias("g"), none("int").alias("line"), none("long").alias("bits"))


def occupied_levels(o: DataFrame, q: DataFrame, params: Params) -> DataFrame:
    """The bitmaps of ARRIVALS (kind 1): the levels whose half-rings of a line hold objects.

    The ends of each query's buckets are put in order with the objects of the line; how many objects came before an end
    is a running count, so no pair of object and query is met."""
    ends = params.half_widths(LAST)  # beyond the last of them lies level LAST
    entries = o.select(F.posexplode("proj").alias("line", "at")).select("line", "at", F.lit(1).alias("turn"), F.lit(None).cast("long").alias("qid"), none("int").alias("level"))
    asks = q.select(F.col("id").alias("qid"), F.posexplode("proj").alias("line", "place"))
    asks = asks.select("qid", "line", "place", F.posexplode(F.array(*map(F.lit, ends))).alias("level", "half"))
    # a bucket holds its ends: the lower one comes before its equals, the upper one after them
    lower = asks.select("line", (F.col("place") - F.col("half")).alias("at"), F.lit(0).alias("turn"), "qid", "level")
    upper = asks.select("line", (F.col("place") + F.col("half")).alias("at"), F.lit(2).alias("turn"), "qid", "level")
    so_far = F.count_if(F.col("turn") == 1).over(Window.partitionBy("line").orderBy("at", "turn").rowsBetween(Window.unboundedPreceding, 0))
    before = reduce(DataFrame.unionByName, [entries, lower, upper]).withColumn("n", so_far).where("qid IS NOT NULL")
    inside = before.groupBy("qid", "line", "level").agg(F.sum(F.when(F.col("turn") == 2, F.col("n")).otherwise(-F.col("n"))).alias("n"))
    everything = q.select(F.col("id").alias("qid"), F.explode(F.sequence(F.lit(0), F.lit(params.m - 1))).alias("line"), F.lit(LAST).alias("level"), F.lit(o.count()).alias("n"))
    step = F.col("n") - F.lag("n", 1, 0).over(Window.partitionBy("qid", "line").orderBy("level"))
    held = inside.unionByName(everything).withColumn("more", step).where("more > 0")
    bits = held.groupBy("qid", "line").agg(F.expr("bit_or(shiftleft(1L, level))").alias("bits"))
    return bits.select(F.lit(1).alias("kind"), "qid", none("long").alias("id"), none("int").alias("a"), none("double").alias("key"), none("double").alias("dist"), none("int").alias("g"), "line", "bits")
