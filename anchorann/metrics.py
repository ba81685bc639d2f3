"""Accuracy and cost measures."""

from __future__ import annotations

import time
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .params import Params


def overall_ratio(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """One row: mean over queries of the mean over ranks of distance / true distance, and the share returned.

    0 / 0 counts as 1; a distance over a true 0 is left out and counted."""
    both = truth.where(F.col("rank") <= k).select("qid", "rank", F.col("dist").alias("best")).join(result.select("qid", "rank", "dist"), ["qid", "rank"], "left")
    ratio = F.when(F.col("best") > 0, F.col("dist") / F.col("best")).when(F.col("dist") == 0, 1.0)
    per = both.groupBy("qid").agg(F.avg(ratio).alias("ratio"), (F.count("dist") / F.lit(float(k))).alias("returned"), F.count_if((F.col("best") == 0) & (F.col("dist") > 0)).alias("left_out"))
    return per.agg(F.avg("ratio").alias("ratio"), F.avg("returned").alias("returned"), F.sum("left_out").alias("left_out"))


def recall_at_k(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """One row: share of the true k nearest that were returned."""
    wanted = truth.where(F.col("rank") <= k).select("qid", "id")
    hit = wanted.join(result.where(F.col("rank") <= k).select("qid", "id", F.lit(1).alias("hit")), ["qid", "id"], "left")
    return hit.agg((F.count("hit") / F.count("*")).alias("recall"))


def accuracy_each(result: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, ratio, recall) of results (k, qid, rank, id, dist) of searches for several numbers of objects."""
    wanted = truth.select("qid", F.col("rank").alias("place"), F.col("dist").alias("best"), F.col("id").alias("near"), F.explode(F.array(*map(F.lit, ks))).alias("k")).where("place <= k")
    found = result.select(F.col("k").alias("fk"), F.col("qid").alias("fq"), "rank", "id", "dist")
    same = (F.col("k") == F.col("fk")) & (F.col("qid") == F.col("fq"))
    ratio = F.when(F.col("best") > 0, F.col("dist") / F.col("best")).when(F.col("dist") == 0, 1.0)
    by_rank = wanted.join(found, same & (F.col("place") == F.col("rank")), "left").groupBy("k", "qid").agg(F.avg(ratio).alias("ratio"))
    by_id = wanted.join(found, same & (F.col("near") == F.col("id")), "left").groupBy("k").agg((F.count("id") / F.count("*")).alias("recall"))
    return by_rank.groupBy("k").agg(F.avg("ratio").alias("ratio")).join(by_id, "k")


def interval_ranks(objects: DataFrame, project, asks: np.ndarray, lo: np.ndarray, hi: np.ndarray, closed: bool = True) -> DataFrame:
    """(ask, line, lo, hi): numbers of objects whose place on a line is below `lo` and up to `hi` (closed) or below it.

    project: vectors to places; lo and hi: a row an ask, a column a line. Counted in each task, so rows are asks times
    lines times tasks."""
    shared = objects.sparkSession.sparkContext.broadcast((project, asks, lo, hi))

    def one(arrow):
        import pyarrow as pa

        from .search import as_matrix

        project, asks, lo, hi = shared.value
        below, upto = np.zeros(lo.shape, np.int64), np.zeros(lo.shape, np.int64)
        for batch in arrow:
            for start in range(0, batch.num_rows, 4_096):
                part = batch.slice(start, 4_096).column(1)
                h = np.sort(np.ascontiguousarray(project(as_matrix(part, len(part[0]))).T), axis=1)
                for i in range(lo.shape[1]):
                    below[:, i] += np.searchsorted(h[i], lo[:, i], "left")
                    upto[:, i] += np.searchsorted(h[i], hi[:, i], "right" if closed else "left")
        for i in range(lo.shape[1]):
            yield pa.RecordBatch.from_arrays([pa.array(asks), pa.array(np.full(len(asks), i, np.int32)), pa.array(below[:, i]), pa.array(upto[:, i])], names=["ask", "line", "lo", "hi"])

    parts = objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "ask long, line int, lo long, hi long")
    return parts.groupBy("ask", "line").agg(F.sum("lo").alias("lo"), F.sum("hi").alias("hi"))


def bucket_ranks(objects: DataFrame, asked: DataFrame, kernel) -> DataFrame:
    """(ask, line, lo, hi) of the buckets at `level` around the queries, for rows (ask, vec, level) of a query set."""
    from .search import GridKernel

    table = asked.select(F.col("ask").cast("long"), F.col("vec").cast("array<double>"), F.col("level").cast("int")).toArrow()
    x = table.column(1).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(table.num_rows, kernel.dims)
    asks, level, qh = table.column(0).to_numpy(), table.column(2).to_numpy(), kernel.project(x)
    if isinstance(kernel, GridKernel):  # whole buckets of the grid cut by c**level
        width = float(kernel.params.c) ** level[:, None]
        lo = np.floor(qh / width) * width
        return interval_ranks(objects, kernel.project, asks, lo, lo + width, closed=False)
    half = np.append(kernel.halves, np.inf)[level][:, None]
    return interval_ranks(objects, kernel.project, asks, qh - half, qh + half)


def bucket_pages(ranks: DataFrame, per_page: int) -> DataFrame:
    """(ask, pages): pages between the ranks of the buckets' ends, over all lines; an empty bucket takes one to find that out."""
    pages = F.when(F.col("hi") > F.col("lo"), F.floor((F.col("hi") - 1) / per_page) - F.floor(F.col("lo") / per_page) + 1).otherwise(1)
    return ranks.groupBy("ask").agg(F.sum(pages).alias("pages"))


def page_cost(objects: DataFrame, queries: DataFrame, resolved: DataFrame, params: Params, dims: int, page: int = 4096, entry: int = 12, seed: int = 42) -> DataFrame:
    """(qid, find_pages, verify_pages): pages of the final buckets on all lines, and of the candidates.

    A line's bucket takes the pages between the ranks of its ends; rounds read each of them once."""
    return page_cost_each(objects, queries, resolved.withColumn("k", F.lit(0)), params, dims, page, entry, seed).drop("k")


def page_cost_each(objects: DataFrame, queries: DataFrame, resolved: DataFrame, params: Params, dims: int, page: int = 4096, entry: int = 12, seed: int = 42) -> DataFrame:
    """(k, qid, find_pages, verify_pages) from resolve_each: each level that some search ended at is counted once."""
    ends = resolved.groupBy("k", "qid").agg(F.first("stop_level").alias("level"), F.count_if(F.col("a") <= F.col("stop_level")).alias("candidates"))
    ends = ends.withColumn("ask", F.xxhash64("qid", "level"))
    asked = ends.select("qid", "level", "ask").distinct().join(queries.select(F.col("id").alias("qid"), "vec"), "qid")
    pages = bucket_pages(bucket_ranks(objects, asked, kernel_of(params, dims, seed)), page // entry)
    per_object = -(-4 * dims // page)
    return ends.join(pages, "ask").select("k", "qid", F.col("pages").alias("find_pages"), (F.col("candidates") * per_object).alias("verify_pages"))


def kernel_of(params: Params, dims: int, seed: int = 42):
    from .search import GridKernel, Kernel

    return (GridKernel if params.kind == "static" else Kernel)(params, dims, seed)


def false_positives(resolved: DataFrame, params: Params) -> DataFrame:
    """(qid, candidates, false_positives): candidates farther than c times the radius at the end."""
    reach = F.lit(params.c * params.r0) * F.pow(F.lit(float(params.c)), F.col("stop_level"))
    inside = resolved.where(F.col("a") <= F.col("stop_level"))
    return inside.groupBy("qid").agg(F.count("*").alias("candidates"), F.count_if(F.col("dist") > reach).alias("false_positives"))


def rounds_visited(resolved: DataFrame) -> DataFrame:
    """(qid, rounds, stop_level, reason)."""
    return resolved.groupBy("qid").agg(F.first("rounds").alias("rounds"), F.first("stop_level").alias("stop_level"), F.first("reason").alias("reason"))


def trace(objects: DataFrame, queries: DataFrame, resolved: DataFrame, params: Params, dims: int, page: int = 4096, entry: int = 12, seed: int = 42) -> DataFrame:
    """A row a query and visited level: radius, frequent and good objects so far, pages of the buckets and of the objects
    verified so far, the reason at the end."""
    steps = resolved.groupBy("qid").agg(*[F.first(c).alias(c) for c in ("levels", "stop_level", "reason")]).select("qid", F.explode("levels").alias("level"), "stop_level", "reason")
    each = steps.join(resolved.select("qid", "a", "g"), "qid").groupBy("qid", "level", "stop_level", "reason")
    out = each.agg(F.count_if(F.col("a") <= F.col("level")).alias("frequent_so_far"), F.count_if(F.greatest("a", "g") <= F.col("level")).alias("good_so_far"))
    ask = F.xxhash64("qid", "level").alias("ask")
    asked = steps.join(queries.select(F.col("id").alias("qid"), "vec"), "qid").select(ask, "vec", "level")
    pages = bucket_pages(bucket_ranks(objects, asked, kernel_of(params, dims, seed)), page // entry)
    radius = F.lit(params.r0) * F.pow(F.lit(float(params.c)), F.col("level"))
    per_object = -(-4 * dims // page)
    out = out.withColumn("at", F.xxhash64("qid", "level")).join(pages, F.col("at") == F.col("ask"))
    reason = F.when(F.col("level") == F.col("stop_level"), F.col("reason")).alias("stop_reason")
    return out.select("qid", "level", radius.alias("R"), "frequent_so_far", "good_so_far", F.col("pages").alias("pages_find"), (F.col("frequent_so_far") * per_object).alias("pages_verify"), reason)


#: Seeds whose lines one pass over the objects draws; passes run side by side.
SEEDS_A_PASS = 8


def success_rate(objects: DataFrame, queries: DataFrame, c: float, seeds: range, truth: DataFrame) -> DataFrame:
    """(seed, p1, p2, joint, c_answers, c2_answers): shares of queries at the exact nearest distance as radius."""
    from .search import query_blocks

    n = objects.count()
    best = {r["qid"]: r["dist"] for r in truth.where("rank = 1").collect()}
    params = Params.anchored(n, c)
    trials = None
    for qids, qx in query_blocks(queries):
        nearest = np.array([best[q] for q in qids.tolist()])
        for i in range(0, len(seeds), SEEDS_A_PASS):
            one = frequent_at_nearest(objects, qids, qx, nearest, params, list(seeds[i : i + SEEDS_A_PASS]))
            trials = one if trials is None else trials.unionByName(one)
    if trials is None:
        return objects.sparkSession.createDataFrame([], "seed int, p1 double, p2 double, joint double, c_answers double, c2_answers double")
    per = trials.groupBy("seed", "qid").agg(F.max("hit").alias("hit"), F.sum("false").alias("false"), F.min("near").alias("near"), F.first("best").alias("best"))
    p1, p2 = F.col("hit"), F.col("false") < params.beta * n
    close = lambda times: F.coalesce(F.col("near") <= times * F.col("best") * (1 + 1e-9), F.lit(False))
    share = lambda ok: F.avg(ok.cast("double"))
    return per.groupBy("seed").agg(share(p1).alias("p1"), share(p2).alias("p2"), share(p1 & p2).alias("joint"), share(close(c)).alias("c_answers"), share(close(c * c)).alias("c2_answers"))


def frequent_at_nearest(objects: DataFrame, qids: np.ndarray, qx: np.ndarray, best: np.ndarray, params: Params, seeds: list[int]) -> DataFrame:
    """(seed, qid, best, hit, false, near) of each task: frequent objects at the nearest distance as radius, by all seeds in one pass."""
    from .lines import draw_lines
    from .search import as_matrix, distances, rows_true

    dims = qx.shape[1]
    # half the bucket's width at level 0
    halves = np.array([replace(params, r0=b or 1e-9).half_widths(1)[0] for b in best.tolist()])

    def one(arrow):
        import pyarrow as pa

        lines = [draw_lines(params.m, dims, seed) for seed in seeds]
        hit = np.zeros((len(seeds), len(qids)), bool)
        false = np.zeros((len(seeds), len(qids)), np.int64)
        near = np.full((len(seeds), len(qids)), np.inf)
        for batch in arrow:
            for start in range(0, batch.num_rows, 1_024):
                x = as_matrix(batch.slice(start, 1_024).column(1), dims)
                for s, a in enumerate(lines):
                    places, first, width = bucket_places(x @ a.T, qx @ a.T, halves)
                    for j, q in enumerate(qx):
                        # below the first place the difference wraps around to a large number
                        frequent = np.flatnonzero(rows_true(places - first[j][:, None] < width[j][:, None]) >= params.l)
                        if len(frequent):
                            d = distances(x[frequent], q)
                            hit[s, j] |= bool((d <= best[j] * (1 + 1e-9)).any())
                            false[s, j] += int((d > params.c * best[j]).sum())
                            near[s, j] = min(near[s, j], d.min())
        for s, seed in enumerate(seeds):
            k = len(qids)
            columns = [np.full(k, seed, np.int32), qids, best, hit[s], false[s], near[s]]
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in columns], names=["seed", "qid", "best", "hit", "false", "near"])

    return objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "seed int, qid long, best double, hit boolean, false long, near double")


def bucket_places(h: np.ndarray, asked: np.ndarray, halves: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places (line, object) of at most 65,535 objects in the order of each line, and by query and line the first place in
    its bucket and their number: small whole numbers are compared in a tenth of the time of projections."""
    order = np.argsort(h, axis=0, kind="stable")
    places = np.empty(h.shape[::-1], np.uint16)
    np.put_along_axis(places, order.T, np.arange(len(h), dtype=np.uint16)[None, :], axis=1)
    first, width = np.empty(asked.shape, np.uint16), np.empty(asked.shape, np.uint16)
    for i in range(h.shape[1]):
        line = h[order[:, i], i]
        begin = np.searchsorted(line, asked[:, i] - halves, "left")
        first[:, i], width[:, i] = begin, np.searchsorted(line, asked[:, i] + halves, "right") - begin
    return places, first, width


def index_size(spark, path: str) -> int:
    """Bytes of the files under path."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def delete(spark, path: str) -> None:
    """Deletes the files under path."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def timed(run) -> tuple[object, float]:
    start = time.perf_counter()
    out = run()
    return out, time.perf_counter() - start


def spark_metrics(spark, after: int = -1) -> dict[str, int]:
    """Tasks, input and shuffle bytes of the stages after that number, and the last stage's number. Spark forgets stages
    beyond spark.ui.retainedStages, so a run should be measured by itself."""
    out = {"tasks": 0, "input_bytes": 0, "shuffle_bytes": 0, "last": after}
    sc = spark.sparkContext
    none = sc._jvm.java.util.ArrayList()
    stages = sc._jsc.sc().statusStore().stageList(none, False, False, sc._gateway.new_array(sc._jvm.double, 0), none)
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() > after:
            out["tasks"] += s.numCompleteTasks()
            out["input_bytes"] += s.inputBytes()
            out["shuffle_bytes"] += s.shuffleWriteBytes()
            out["last"] = max(out["last"], s.stageId())
    return out


def gaps_on_lines(index: DataFrame) -> DataFrame:
    """Distances between neighbours on each line of a long index (line, proj, id)."""
    w = Window.partitionBy("line").orderBy("proj", "id")
    return index.withColumn("gap", F.col("proj") - F.lag("proj").over(w))


