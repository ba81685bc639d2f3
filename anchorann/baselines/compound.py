"""Compound static hashing: K grid hashes make a table's key, T tables; candidates share a key."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..lines import draw_lines, draw_shifts
from ..params import FOREST_WIDTH


def keys(rows: DataFrame, K: int, tables: int, w: float = FOREST_WIDTH, r0: float = 1.0, seed: int = 42, dims: int | None = None) -> DataFrame:
    """(id, table, key): compound keys as text of the K bucket numbers."""
    dims = dims or len(rows.first()["vec"])
    lines, shifts = draw_lines(K * tables, dims, seed), draw_shifts(K * tables, w, seed)

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, dims)
            g = np.floor((x @ lines.T / r0 + shifts) / w).astype(np.int64).reshape(len(x), tables, K)
            text = [",".join(map(str, t)) for row in g.tolist() for t in row]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column(0).to_numpy(), tables)), pa.array(np.tile(np.arange(tables, dtype=np.int32), len(x))), pa.array(text, pa.string())], names=["id", "table", "key"])

    return rows.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "id long, table int, key string")


def perturbed(queries: DataFrame, probes: int, radius: float, seed: int = 42) -> DataFrame:
    """The queries and `probes` random points at a distance `radius` from each; (id, vec), ids repeat."""
    dims = len(queries.first()["vec"])
    moves = draw_lines(probes, dims, seed + 1)
    moves = [[0.0] * dims, *(radius * moves / np.linalg.norm(moves, axis=1, keepdims=True)).tolist()]
    each = F.explode(F.array(*[F.array(*[F.lit(float(x)) for x in m]) for m in moves])).alias("move")
    return queries.select("id", "vec", each).select("id", F.zip_with("vec", "move", lambda a, b: a + b).alias("vec"))


def candidate_pairs(objects: DataFrame, queries: DataFrame, K: int, tables: int, w: float = FOREST_WIDTH, r0: float = 1.0, seed: int = 42, probes: int = 0, probe_radius: float = 0.0) -> DataFrame:
    """Distinct (qid, id) that share a key in some table."""
    asked = perturbed(queries, probes, probe_radius, seed) if probes else queries
    o = keys(objects, K, tables, w, r0, seed)
    q = keys(asked, K, tables, w, r0, seed).withColumnRenamed("id", "qid").distinct()
    return o.join(q, ["table", "key"]).select("qid", "id").distinct()


def knn_approx(objects: DataFrame, queries: DataFrame, k: int, K: int = 4, tables: int = 8, w: float = FOREST_WIDTH, r0: float = 1.0, seed: int = 42, probes: int = 0, probe_radius: float = 0.0) -> DataFrame:
    """(qid, rank, id, dist) among the candidates."""
    from ..functions import l2

    pairs = candidate_pairs(objects, queries, K, tables, w, r0, seed, probes, probe_radius)
    q = queries.select(F.col("id").alias("qid"), F.col("vec").cast("array<double>").alias("qvec"))
    o = objects.select("id", F.col("vec").cast("array<double>").alias("vec"))
    each = pairs.join(o, "id").join(q, "qid").select("qid", "id", l2(F.col("vec"), F.col("qvec")).alias("dist"))
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))
    return each.withColumn("rank", rank).where(F.col("rank") <= k).select("qid", "rank", "id", "dist")
