"""Linear scan: exact neighbours."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import l2
from ..search import as_matrix, distances, query_blocks


#: Bytes of vectors that are compared with queries at a time, and queries that are multiplied with them together.
PART, TOGETHER = 1 << 23, 256


def knn_exact(objects: DataFrame, queries: DataFrame, k: int, engine: str = "arrow") -> DataFrame:
    """(qid, rank, id, dist). arrow: the k nearest of each task before the shuffle; sql: built-in expressions."""
    if engine == "sql":
        q = queries.select(F.col("id").alias("qid"), F.col("vec").cast("array<double>").alias("qvec"))
        o = objects.select("id", F.col("vec").cast("array<double>").alias("vec"))
        each = o.crossJoin(F.broadcast(q)).select("qid", "id", l2(F.col("vec"), F.col("qvec")).alias("dist"))  # a query set
    else:
        each = None
        for qids, qx in query_blocks(queries):
            one = nearest(objects, qids, qx, k)
            each = one if each is None else each.unionByName(one)
        if each is None:
            return objects.sparkSession.createDataFrame([], "qid long, rank int, id long, dist double")
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))
    return each.withColumn("rank", rank).where(F.col("rank") <= k).select("qid", "rank", "id", "dist")


def nearest(objects: DataFrame, qids: np.ndarray, qx: np.ndarray, k: int) -> DataFrame:
    dims = qx.shape[1]

    def one(arrow):
        import pyarrow as pa

        kept = [(np.zeros(0, np.int64), np.zeros(0)) for _ in qids]
        step = max(k, PART // (8 * dims), 1)
        for batch in (whole.slice(i, step) for whole in arrow for i in range(0, whole.num_rows, step)):
            ids, x = batch.column(0).to_numpy(), as_matrix(batch.column(1), dims)
            squares = (x * x).sum(1)
            for j, q in enumerate(qx):
                if j % TOGETHER == 0:
                    each = squares - 2 * qx[j : j + TOGETHER] @ x.T
                rough = each[j % TOGETHER]
                # a first cut by the fast form, with room for its rounding, then exact distances
                near = np.flatnonzero(rough <= np.partition(rough, min(k, len(x)) - 1)[min(k, len(x)) - 1] + 1e-9 * (1 + squares.max()))
                i, d = np.concatenate([kept[j][0], ids[near]]), np.concatenate([kept[j][1], distances(x[near], q)])
                order = np.lexsort((i, d))[:k]
                kept[j] = (i[order], d[order])
        for qid, (i, d) in zip(qids, kept, strict=True):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(i), qid)), pa.array(i), pa.array(d)], names=["qid", "id", "dist"])

    return objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "qid long, id long, dist double")


def within(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, id, dist): all objects within the queries' column reach, without a limit on their number."""
    reach = {r["id"]: r["reach"] for r in queries.select(F.col("id").cast("long"), F.col("reach").cast("double")).toLocalIterator()}
    out = None
    for qids, qx in query_blocks(queries):
        one = reached(objects, qids, qx, np.array([reach[i] for i in qids.tolist()]))
        out = one if out is None else out.unionByName(one)
    if out is None:
        return objects.sparkSession.createDataFrame([], "qid long, id long, dist double")
    return out


def reached(objects: DataFrame, qids: np.ndarray, qx: np.ndarray, reach: np.ndarray) -> DataFrame:
    dims, norms = qx.shape[1], (qx * qx).sum(1)

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            for start in range(0, batch.num_rows, 1_024):
                part = batch.slice(start, 1_024)
                ids, x = part.column(0).to_numpy(), as_matrix(part.column(1), dims)
                squares = (x * x).sum(1)[:, None] + norms[None, :]
                # a first cut by the fast form, with room for its rounding, then exact distances
                i, j = np.nonzero(squares - 2 * x @ qx.T <= reach**2 + 1e-9 * (1 + squares))
                for at in range(0, len(i), 65_536):
                    a, b = i[at : at + 65_536], j[at : at + 65_536]
                    d = distances(x[a], qx[b])
                    keep = d <= reach[b]
                    yield pa.RecordBatch.from_arrays([pa.array(qids[b][keep]), pa.array(ids[a][keep]), pa.array(d[keep])], names=["qid", "id", "dist"])

    return objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "qid long, id long, dist double")
