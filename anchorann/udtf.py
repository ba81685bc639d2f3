"""SQL access to searches: a table function over a prepared answer set."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .params import Params
from .search import Collector, Kernel, query_blocks

#: Rows that the function holds before it hands them on together.
ROWS = 4_096


def register_ann(spark: SparkSession, queries: DataFrame, params: Params, k: int, name: str = "ann_arrivals", seed: int = 42) -> None:
    """Registers name(TABLE(objects)): for (id, vec) rows, the arrivals (qid, id, rho, dist) of each partition.

    The function keeps the first arrivals that the cap allows, whatever the partition's size; SQL ranks them."""
    cap = params.cap(k)
    blocks = []
    for qids, qx in query_blocks(queries):
        kernel = Kernel(params, qx.shape[1], seed)
        blocks.append((kernel, qids, qx, kernel.project(qx)))
    shared = spark.sparkContext.broadcast(blocks)

    class Arrivals:
        def __init__(self):
            self.held = [Collector(*block, cap) for block in shared.value]
            self.ids: list[int] = []
            self.vectors: list[list[float]] = []

        def hand_on(self):
            if self.ids:
                for held in self.held:
                    held.add(np.array(self.ids, np.int64), np.array(self.vectors, float))
            self.ids, self.vectors = [], []

        def eval(self, row):
            self.ids.append(row["id"])
            self.vectors.append(row["vec"])
            if len(self.ids) == ROWS:
                self.hand_on()

        def terminate(self):
            self.hand_on()
            for held in self.held:
                for q, rows in zip(held.qids.tolist(), held.kept, strict=True):
                    if rows is not None:
                        _, key, ids, dist = rows
                        for i in range(len(ids)):
                            yield q, int(ids[i]), float(key[i]), float(dist[i])

    spark.udtf.register(name, udtf(Arrivals, returnType="qid long, id long, rho double, dist double"))
