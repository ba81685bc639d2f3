"""Similarity join by bands of the lines: every row of one set asks for its approximate neighbours in another.

The rounds of a search for all rows at once, as joins. In a round, each open row's two half-rings of every line meet
the entries of that line by an equality join on bins as wide as a half-ring; meetings are counted by pair and added to
the counts of the rounds before. Pairs that have become frequent are verified on the vectors. Rows with k good
neighbours, or with as many candidates as the cap, are done after their round. Work grows with the pairs that share
buckets at the radii needed, not with all pairs; nothing but numbers of rows and of hits comes to the driver.

Once the hits of a round, a row each, cost more than comparing all pairs, the open rows and the others are dealt out in
blocks, and lines are counted where two blocks meet: of a row and level, a block gives how many objects arrive at it
and the k nearest of them, which is all that a search that ends with its round takes.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import l2
from .index import long_rows, project
from .lines import draw_lines
from .operators import range_join
from .params import Params
from .search import LAST, ROWS, Kernel, distances, meet_in_blocks, plain, rows_true
from .session import written

#: Comparisons of numbers that cost as much as a hit that is joined, shuffled and counted.
PER_HIT = 1_000
#: Rows that are compared with a batch of objects together.
TOGETHER = 256


def band_join(left: DataFrame, right: DataFrame, k: int, params: Params | None = None, c: float = 2.0, r0: float = 1.0, seed: int = 42) -> DataFrame:
    """(qid, rank, id, dist, level): as search.ann_join with every radius visited and searches that end with their round.

    Bins that hold very many rows are split by adaptive skew joins; r0 should be about the nearest distances, so that
    bins are narrow."""
    first, spark = right.first(), right.sparkSession
    n = right.count()
    if first is None or left.isEmpty():
        return spark.createDataFrame([], "qid long, rank int, id long, dist double, level int")
    params = params or Params.anchored(n, c, r0=r0)
    lines = draw_lines(params.m, len(first["vec"]), seed)
    entries = written(long_rows(project(right, lines)), "band-entries")
    asked = written(long_rows(project(left, lines)).select(F.col("id").alias("qid"), "line", F.col("proj").alias("q")), "band-asks")
    halves, good, cap = params.half_widths(LAST + 1), params.good_distances(LAST + 1), params.cap(k)
    x = plain(left).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    open_ = written(left.select(F.col("id").cast("long").alias("qid")).distinct(), "band-open")
    counts, found, ended, rest = None, [], [], None
    for level in range(LAST + 1):
        inner, outer = halves[level - 1] if level else -1.0, halves[level]
        asks = asked.join(open_, "qid", "left_semi")
        if PER_HIT * hits(entries, asks, outer) > open_.count() * n * len(lines):
            rest = by_blocks(left.join(open_.select(F.col("qid").alias("id")), "id", "left_semi"), right, k, params, Kernel(params, len(first["vec"]), seed))
            break
        new = rings(entries, asks, inner, outer).groupBy("qid", "id").agg(F.count("*").alias("n"), F.lit(0).cast("long").alias("old"))
        if counts is not None:
            old = counts.join(open_, "qid", "left_semi").select("qid", "id", "n", F.col("n").alias("old"))
            new = new.unionByName(old).groupBy("qid", "id").agg(F.sum("n").alias("n"), F.sum("old").alias("old"))
        last, counts = counts, written(new, "band-counts")
        arrived = counts.where((F.col("n") >= params.l) & (F.col("old") < params.l)).select("qid", "id")
        pairs = arrived.join(plain(right), "id").join(x, "qid").select("qid", "id", l2(F.col("vec"), F.col("qvec")).alias("dist"))
        found.append(written(pairs, "band-found"))
        so_far = reduce(DataFrame.unionByName, found).join(open_, "qid", "left_semi").groupBy("qid")
        state = so_far.agg(F.count("*").alias("n"), F.count_if(F.col("dist") <= good[level]).alias("good"))
        done = (F.col("good") >= k) | (F.col("n") >= cap) | ((F.col("n") >= n) & F.lit(n < k))
        ended.append(written(state.where(done).select("qid", F.lit(level).alias("level")), "band-ended"))
        before, open_ = open_, written(open_.join(ended[-1], "qid", "left_anti"), "band-open")
        before.discard()
        if last is not None:
            last.discard()
        if open_.isEmpty():
            break
    else:
        ended.append(open_.select("qid", F.lit(LAST).alias("level")))
    for table in (entries, asked, counts):
        if table is not None:
            table.discard()
    if not ended:
        return rest
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))
    best = reduce(DataFrame.unionByName, found).withColumn("rank", rank).where(F.col("rank") <= k)
    best = best.join(reduce(DataFrame.unionByName, ended), "qid").select("qid", "rank", "id", "dist", "level")
    return best if rest is None else best.unionByName(rest)


def hits(entries: DataFrame, asked: DataFrame, half: float) -> float:
    """About how many entries lie within half of the asking rows, over all lines: by bins of that width."""
    at = lambda x: F.floor(F.col(x) / half)
    held = entries.groupBy("line", at("proj").alias("bin")).agg(F.count("*").alias("n"))
    near = asked.groupBy("line", at("q").alias("own")).agg(F.count("*").alias("asks")).withColumn("bin", F.explode(F.array(*[F.col("own") + i for i in (-1, 0, 1)])))
    return held.join(near, ["line", "bin"]).agg(F.sum(F.col("n") * F.col("asks").cast("double"))).first()[0] or 0.0


class Levels:
    """By row and level, how many of the objects added so far arrive at it, and the k nearest of these; up to the level that
    the search can't go beyond, as far as these objects tell."""

    def __init__(self, kernel: Kernel, qids: np.ndarray, qx: np.ndarray, k: int) -> None:
        self.kernel, self.qids, self.qx, self.k, self.cap = kernel, qids, qx, k, kernel.params.cap(k)
        self.qh, self.norms = kernel.project(qx), (qx * qx).sum(1)
        self.last = np.full(len(qids), LAST)
        self.n: list[dict[int, int]] = [{} for _ in qids]
        self.near: list[dict[int, tuple[np.ndarray, np.ndarray]]] = [{} for _ in qids]

    def add(self, ids: np.ndarray, x: np.ndarray) -> None:
        h, squares = np.ascontiguousarray(self.kernel.project(x).T), (x * x).sum(1)
        far = np.maximum(h.max(1) - self.qh, self.qh - h.min(1)).max(1)
        top = np.minimum(self.last, np.searchsorted(self.kernel.halves, far))
        delta = np.empty_like(h)
        for start in range(0, len(self.qids), TOGETHER):
            rough = squares - 2 * self.qx[start : start + TOGETHER] @ x.T
            for j in range(start, min(start + TOGETHER, len(self.qids))):
                np.abs(np.subtract(h, self.qh[j][:, None], out=delta), out=delta)
                self.arrive(j, delta, int(top[j]), ids, x, rough[j - start], 1e-9 * (1 + squares.max() + self.norms[j]))

    def arrive(self, j: int, delta: np.ndarray, top: int, ids: np.ndarray, x: np.ndarray, rough: np.ndarray, slack: float) -> None:
        l, halves, ended = self.kernel.params.l, self.kernel.halves, False  # noqa: E741
        rows = np.flatnonzero(rows_true(delta <= halves[top]) >= l)
        for level in range(top, -1, -1):
            if not len(rows):
                break
            if level:
                some = delta if 2 * len(rows) > delta.shape[1] else delta[:, rows]
                inner = rows_true(some <= halves[level - 1]) >= l
                inner = inner[rows] if some is delta else inner
            else:
                inner = np.zeros(len(rows), bool)
            own, rows = rows[~inner], rows[inner]
            if len(own):
                ended = True
                self.n[j][level] = self.n[j].get(level, 0) + len(own)
                if len(own) > self.k:
                    r = rough[own]
                    own = own[r <= np.partition(r, self.k - 1)[self.k - 1] + slack]
                self.keep(j, level, distances(x[own], self.qx[j]), ids[own])
        if ended:
            self.last[j] = end_of(self.n[j], self.near[j], self.k, self.cap, self.kernel.good)

    def keep(self, j: int, level: int, dist: np.ndarray, ids: np.ndarray) -> None:
        if level in self.near[j]:
            dist, ids = np.concatenate([self.near[j][level][0], dist]), np.concatenate([self.near[j][level][1], ids])
        order = np.lexsort((ids, dist))[: self.k]
        self.near[j][level] = dist[order], ids[order]

    def table(self):
        import pyarrow as pa

        rows = [(qid, a, self.n[j][a], *self.near[j][a]) for j, qid in enumerate(self.qids.tolist()) for a in self.n[j] if a <= self.last[j]]
        sizes = [len(r[3]) for r in rows]
        flat = lambda i, kind: np.concatenate([np.zeros(0, kind), *(r[i] for r in rows)])
        # the number stands on the first row of its level
        n = np.zeros(sum(sizes), np.int64)
        n[np.cumsum([0, *sizes[:-1]]) if rows else []] = [r[2] for r in rows]
        columns = [np.repeat(np.array([r[0] for r in rows], np.int64), sizes), np.repeat(np.array([r[1] for r in rows], np.int32), sizes), n, flat(4, np.int64), flat(3, float)]
        return pa.Table.from_arrays([pa.array(c) for c in columns], names=["qid", "a", "n", "id", "dist"])


def end_of(n: dict[int, int], near: dict[int, tuple[np.ndarray, np.ndarray]], k: int, cap: int, good: np.ndarray, all_of: int | None = None) -> int:
    """The level after which a search ends: cap objects have arrived, k of them are good, or there are no k and all have."""
    so_far, best = 0, np.zeros(0)
    for level in sorted(n):
        so_far, best = so_far + n[level], np.sort(np.concatenate([best, near[level][0]]))[:k]
        if so_far >= cap or so_far == all_of:
            return level
        if len(best) == k:  # good at this level, or at a later one before others arrive
            later = min((a for a in n if a > level), default=LAST + 1)
            at = max(level, int(np.searchsorted(good, best[-1])))
            if at < later:
                return min(at, LAST)
    return LAST


def by_blocks(left: DataFrame, right: DataFrame, k: int, params: Params, kernel: Kernel) -> DataFrame:
    """As band_join, from blocks of both sides that meet pair by pair."""
    n, cap = right.count(), params.cap(k)
    shared = right.sparkSession.sparkContext.broadcast(kernel)

    def meet(ids, x, others, y):
        held = Levels(shared.value, ids, x, k)
        for i in range(0, len(others), ROWS):
            held.add(others[i : i + ROWS], y[i : i + ROWS])
        return held.table()

    def finish(key, table):
        import pyarrow as pa

        level, number, ids, dist = (table.column(c).to_numpy() for c in ("a", "n", "id", "dist"))
        own = {int(a): level == a for a in np.unique(level)}
        end = end_of({a: int(number[at].sum()) for a, at in own.items()}, {a: (dist[at], ids[at]) for a, at in own.items()}, k, cap, shared.value.good, n if n < k else None)
        ids, dist = ids[level <= end], dist[level <= end]
        order = np.lexsort((ids, dist))[:k]
        of = lambda x, kind: pa.array(np.full(len(order), x, kind))
        return pa.Table.from_arrays([of(key[0].as_py(), np.int64), pa.array(np.arange(1, len(order) + 1, dtype=np.int32)), pa.array(ids[order]), pa.array(dist[order]), of(end, np.int32)], names=["qid", "rank", "id", "dist", "level"])

    met = meet_in_blocks(left, right, kernel.dims, meet, "qid long, a int, n long, id long, dist double")
    return met.groupBy("qid").applyInArrow(finish, "qid long, rank int, id long, dist double, level int")


def rings(entries: DataFrame, asked: DataFrame, inner: float, outer: float) -> DataFrame:
    """(qid, id) a line on which the entry lies within the outer and not the inner half width of the query."""
    if inner < 0:
        sides = F.array(F.struct((F.col("q") - outer).alias("lo"), (F.col("q") + outer).alias("hi")))
        width = 2 * outer
    else:
        sides = F.array(F.struct((F.col("q") - outer).alias("lo"), (F.col("q") - inner).alias("hi")), F.struct((F.col("q") + inner).alias("lo"), (F.col("q") + outer).alias("hi")))
        width = outer - inner
    ranges = asked.select("qid", "line", "q", F.explode(sides).alias("side")).select("qid", "line", "q", "side.lo", "side.hi")
    met = range_join(entries, ranges, "proj", "lo", "hi", width, ["line"])
    delta = F.abs(F.col("proj") - F.col("q"))
    return met.where((delta > inner) & (delta <= outer)).select("qid", "id")
