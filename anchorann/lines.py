"""Random lines that any SQL engine can draw again: normal numbers from md5, rounded to 6 places."""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession


def uniform(name: str) -> float:
    return (int(hashlib.md5(name.encode()).hexdigest()[:13], 16) + 0.5) / 2**52


def normal(seed: int, i: int, j: int) -> float:
    r = math.sqrt(-2 * math.log(uniform(f"{seed}:{i}:{j}:0")))
    return round(r * math.cos(2 * math.pi * uniform(f"{seed}:{i}:{j}:1")), 6)


def draw_lines(m: int, d: int, seed: int = 42) -> np.ndarray:
    """m x d; the first lines of a larger draw are those of a smaller one."""
    return np.array([[normal(seed, i, j) for j in range(d)] for i in range(m)]).reshape(m, d)


def draw_shifts(m: int, span: float, seed: int = 42) -> np.ndarray:
    """Shifts in [0, span), one a line."""
    return np.array([round(uniform(f"{seed}:{i}:b:0") * span, 6) for i in range(m)])


def as_frame(spark: SparkSession, lines: np.ndarray, shifts: np.ndarray | None = None) -> DataFrame:
    b = np.zeros(len(lines)) if shifts is None else shifts
    return spark.createDataFrame([(i, [float(x) for x in a], float(b[i])) for i, a in enumerate(lines)], "i int, a array<double>, b double")
