"""Connected components of a link table by contraction.

Each round points every node at the least of its neighbours and itself, then replaces links by links
between the nodes pointed at and drops those within one node. The order is that of the ids in the first
round (stars around their smallest node end there) and a new pseudo-random one in each later round, so
that chains shrink by a constant share a round as well. What the rounds pointed at is put together at
the end. All steps are grouped minima and joins: a hub with very many links is summed up before the
shuffle and no node's links meet in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def components(links: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, for every node of links (a, b); loops and repeats may occur."""
    links = materialise(links.select(F.col("a").cast("long"), F.col("b").cast("long")).distinct(), "links")
    pointed: list[DataFrame] = []
    while True:
        turn = len(pointed)
        rank = (lambda c: F.struct(F.xxhash64(c, F.lit(turn)), c.alias("id"))) if turn else (lambda c: F.struct(c.alias("id")))  # noqa: B023
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min(rank(F.col("b"))).alias("least"))
        step = materialise(low.select(F.col("a").alias("node"), F.least(rank(F.col("a")), F.col("least"))["id"].alias("to")), "step")
        pointed.append(step)
        rest = (
            links.join(step.select(F.col("node").alias("a"), F.col("to").alias("x")), "a")
            .join(step.select(F.col("node").alias("b"), F.col("to").alias("y")), "b")
            .where("x <> y")
            .select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
            .distinct()
        )
        rest = materialise(rest, "links")
        discard(links)
        links = rest
        if links.isEmpty():
            break
    # all nodes are in round 1; each later round moves what the rounds before pointed at
    out = pointed[0].select("node", F.col("to").alias("root"))
    for step in pointed[1:]:
        out = out.join(step.select(F.col("node").alias("root"), "to"), "root", "left").select("node", F.coalesce("to", "root").alias("root"))
    out = materialise(out, "roots")
    discard(links, *pointed)
    least = out.groupBy("root").agg(F.min("node").alias("component"))
    return out.join(least, "root").select("node", "component")
