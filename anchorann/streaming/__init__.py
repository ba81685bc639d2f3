"""Streams: index appends by micro-batch, standing queries, windowed profiles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from ..params import Params
from ..search import Kernel
from ..vectors import event_profile


def timed_events(events: DataFrame) -> DataFrame:
    """ts as a timestamp with time zone, as watermarks need it."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def profiles(events: DataFrame, size: str, slide: str | None = None, gap: str | None = None, late: str | None = None) -> DataFrame:
    """Event profiles by user and tumbling, sliding or session window; late: watermark of a stream."""
    rows = timed_events(events)
    if late:
        rows = rows.withWatermark("ts", late)
    window = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    return event_profile(rows, window)


def append_index(stream: DataFrame, index, checkpoint: str, once: bool = True):
    """Each micro-batch becomes a delta named by its batch id: replays replace themselves."""

    def put(batch: DataFrame, batch_id: int) -> None:
        index.append(batch, f"batch-{batch_id:012d}")

    writer = stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def dedup_ids(stream: DataFrame, ts: str, late: str) -> DataFrame:
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(["id"])


class StandingTop(StatefulProcessor):
    """State of a standing query: its first arrivals, as many as the cap; emits its k nearest after each batch."""

    def __init__(self, cap: int, k: int) -> None:
        self.cap, self.k = cap, k

    def init(self, handle) -> None:
        self.handle = handle
        self.held = handle.getValueState("held", "ids array<long>, levels array<int>, keys array<double>, dists array<double>")

    def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
        import pandas as pd

        kept = []
        if self.held.exists():
            kept = list(zip(*self.held.get(), strict=True))
        for frame in rows:
            kept += list(zip(frame["id"], frame["a"], frame["key"], frame["dist"], strict=True))
        kept = sorted({int(r[0]): r for r in kept}.values(), key=lambda r: (r[1], r[2], r[0]))[: self.cap]
        self.held.update(tuple([kind(r[i]) for r in kept] for i, kind in enumerate((int, int, float, float))))
        best = sorted(kept, key=lambda r: (r[3], r[0]))[: self.k]
        yield pd.DataFrame({"qid": [int(key[0])] * len(best), "rank": range(1, len(best) + 1), "id": [int(r[0]) for r in best], "dist": [float(r[3]) for r in best]}).astype({"rank": "int32"})

    def close(self) -> None:
        pass


def stream_arrivals(stream: DataFrame, queries: DataFrame, params: Params, k: int, seed: int = 42) -> DataFrame:
    """(qid, id, a, key, dist) of new vectors for standing queries; what a batch can't bring under the cap stays out."""
    from ..search import passes, query_blocks

    out = None
    for qids, qx in query_blocks(queries):
        one = passes(stream, qids, qx, Kernel(params, qx.shape[1], seed), params.cap(k), "closest")
        out = one if out is None else out.unionByName(one)
    columns = ["qid", "id", "a", "key", "dist"]
    if out is None:
        none = [F.lit(None).cast(t).alias(c) for c, t in zip(columns, ("long", "long", "int", "double", "double"), strict=True)]
        return stream.select(*none).where("false")
    return out.where("kind = 0").select(*columns)


def standing_knn(stream: DataFrame, queries: DataFrame, k: int, params: Params, seed: int = 42) -> DataFrame:
    """(qid, rank, id, dist) after each batch; state in the session's store (RocksDB), a cap of rows a query."""
    rows = stream_arrivals(stream, queries, params, k, seed)
    return rows.groupBy("qid").transformWithStateInPandas(StandingTop(params.cap(k), k), "qid long, rank int, id long, dist double", "update", "none")


def standing_batches(stream: DataFrame, queries: DataFrame, k: int, params: Params, path: str, checkpoint: str, seed: int = 42):
    """The same by micro-batches without a state store: each batch's first arrivals are merged with the table at path."""
    from ..operators import topk_per_key

    spark, cap = stream.sparkSession, params.cap(k)
    order = [F.col("a"), F.col("key"), F.col("id")]

    def merge(batch: DataFrame, batch_id: int) -> None:
        rows = stream_arrivals(batch, queries, params, k, seed)
        if batch_id:
            rows = rows.unionByName(spark.read.parquet(f"{path}/{batch_id - 1}")).dropDuplicates(["qid", "id"])
        topk_per_key(rows, "qid", order, cap).drop("rank").write.mode("overwrite").parquet(f"{path}/{batch_id}")

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def interval_join(left: DataFrame, right: DataFrame, by: str, within: str, late: str) -> DataFrame:
    """Stream-stream join of (by, ts) rows whose times differ by at most `within`."""
    a = left.withWatermark("ts", late).alias("a")
    b = right.withWatermark("ts", late).alias("b")
    near = F.expr(f"b.ts BETWEEN a.ts - INTERVAL {within} AND a.ts + INTERVAL {within}")
    return a.join(b, (F.col(f"a.{by}") == F.col(f"b.{by}")) & near)
