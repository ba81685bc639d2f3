"""Fixed-grid counting: buckets cut before any query; works with whole ratios c >= 2 only."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..index import counted_pairs
from ..lines import draw_lines, draw_shifts
from ..params import Params
from ..search import GridKernel, answer, arrivals, equal, narrow, resolve


def bucket(x: Column, w: float) -> Column:
    return F.floor(x / w)


def level_bucket(bid: Column, radius: int) -> Column:
    """The bucket at a radius: as many consecutive buckets; floor, so that negative numbers join rightly."""
    return F.floor(bid / radius)


def bucket_ids(objects: DataFrame, params: Params, seed: int = 42, shift_span: float | None = None, own: range | None = None) -> DataFrame:
    """(line, id, bid): one row a line, of all or of some, and object."""
    dims = len(objects.first()["vec"])
    lines = draw_lines(params.m, dims, seed)
    shifts = draw_shifts(params.m, params.w if shift_span is None else shift_span, seed)
    own = range(params.m) if own is None else own
    lines, shifts = lines[own.start : own.stop], shifts[own.start : own.stop]

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, dims)
            g = np.floor((x @ lines.T / params.r0 + shifts) / params.w).astype(np.int64)
            n, m = g.shape
            yield pa.RecordBatch.from_arrays([pa.array(np.tile(np.arange(own.start, own.stop, dtype=np.int32), n)), pa.array(np.repeat(batch.column(0).to_numpy(), m)), pa.array(g.ravel())], names=["line", "id", "bid"])

    return objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "line int, id long, bid long")


def collision_counts(object_ids: DataFrame, query_ids: DataFrame, radius: int) -> DataFrame:
    """(qid, id, n): lines on which both lie in one bucket of this radius; an equality join."""
    o = object_ids.select("line", "id", level_bucket(F.col("bid"), radius).alias("b"))
    q = query_ids.select("line", F.col("id").alias("qid"), level_bucket(F.col("bid"), radius).alias("b"))
    return o.join(q, ["line", "b"]).groupBy("qid", "id").agg(F.count("*").alias("n"))


def collisions(objects: DataFrame, queries: DataFrame, params: Params, radius: int, seed: int = 42) -> DataFrame:
    """As collision_counts, from (id, vec): lines are counted where the object is."""
    from ..search import query_blocks

    blocks = query_blocks(queries.limit(1))
    if not blocks:
        return objects.sparkSession.createDataFrame([], "qid long, id long, n long")
    kernel = GridKernel(params, blocks[0][1].shape[1], seed)
    cut = lambda x: np.floor(kernel.project(x) / radius)
    return counted_pairs(objects, queries, cut, lambda x: narrow(np.ascontiguousarray(cut(x).T)), equal)


def knn_approx(objects: DataFrame, queries: DataFrame, k: int, params: Params | None = None, c: int = 2, r0: float = 1.0, stop: str = "mid_round", seed: int = 42, shift_span: float | None = None) -> DataFrame:
    """(qid, rank, id, dist, level): radius grows by c each round."""
    if params is None:
        params = Params.static(objects.count(), c, r0=r0)
    found = arrivals(objects, queries, params, k, stop, seed=seed, shift_span=shift_span)
    return answer(resolve(found, params, k, stop, "static"), k)
