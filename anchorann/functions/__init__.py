"""Vector functions as column expressions, and under SQL names."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def arrival_width(p: Column, q: Column, l: int) -> Column:  # noqa: E741
    """The l-th smallest distance on the lines."""
    return F.sort_array(F.zip_with(p, q, lambda x, y: F.abs(x - y)))[l - 1]


def collision_count(p: Column, q: Column, half: float | Column) -> Column:
    """Lines on which the object lies within half the bucket of the query, ends included."""
    half = F.lit(half) if isinstance(half, float) else half
    return F.size(F.filter(F.zip_with(p, q, lambda x, y: F.abs(x - y)), lambda d: d <= half))


def level_in(x: Column, ends: list[float]) -> Column:
    """Number of ends below x, that is the first level whose end reaches x; ends ascend."""
    return F.size(F.filter(F.array(*[F.lit(float(e)) for e in ends]), lambda e: e < x))


def normal_cdf_col(x: Column, steps: int = 200) -> Column:
    """Distribution function of the normal law by Simpson's rule (Spark has no erf)."""
    end = F.least(F.greatest(x, F.lit(-9.0)), F.lit(9.0))
    h = end / steps
    f = lambda t: F.exp(-t * t / 2) / F.lit(2.5066282746310002)
    inner = F.aggregate(F.sequence(F.lit(1), F.lit(steps - 1)), F.lit(0.0), lambda s, i: s + F.when(i % 2 == 1, 4.0).otherwise(2.0) * f(i * h))
    return 0.5 + h / 3 * (f(F.lit(0.0)) + f(end) + inner)


@F.pandas_udf(DoubleType())
def share_of(hit: pd.Series) -> float:
    """Mean of 0s and 1s; a grouped-aggregate function for groups that fit a task, such as the k answers of a query."""
    return float(hit.mean())


def zorder_key(ints: Column, u: int, v: int) -> Column:
    """Bits of u whole numbers of v bits, interleaved, highest first; u * v at most 62."""
    if u * v > 62:
        raise ValueError("a long holds 62 bits")
    key = F.lit(0).cast("long")
    for bit in range(v):
        for t in range(u):
            one = F.shiftright(F.element_at(ints, t + 1).cast("long"), bit).bitwiseAND(F.lit(1).cast("long"))
            key = key.bitwiseOR(F.shiftleft(one, bit * u + (u - 1 - t)))
    return key


#: name, parameters, result, body
SQL_FUNCTIONS = [
    ("vec_dot", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"),
    ("l2_distance", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))"),
    ("line_collisions", "p ARRAY<DOUBLE>, q ARRAY<DOUBLE>, w DOUBLE, r DOUBLE", "INT", "size(filter(zip_with(p, q, (x, y) -> abs(x - y)), d -> d <= w * r / 2))"),
    ("arrival_width", "p ARRAY<DOUBLE>, q ARRAY<DOUBLE>, l INT", "DOUBLE", "sort_array(zip_with(p, q, (x, y) -> abs(x - y)))[l - 1]"),
    ("anchor_level", "x DOUBLE, w DOUBLE, c DOUBLE", "INT", "size(filter(sequence(0, 62), j -> w * pow(c, j) / 2 < x))"),
]


def register(spark: SparkSession) -> None:
    """The functions under SQL names, as temporary SQL functions (no Python in the row path)."""
    for name, given, result, body in SQL_FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({given}) RETURNS {result} RETURN {body}")
