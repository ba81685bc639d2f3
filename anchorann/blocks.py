"""Arrivals of many queries that don't meet all objects.

Objects are dealt into cells and, in a task, into small blocks of neighbours. An object that arrives at a distance shares at
least l lines with the query at it, so a block of which fewer than l lines reach within that distance of the query holds none. Blocks near
a query give it a first distance at which the cap is reached; nothing beyond it can count. The rows are those of search.arrivals.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .params import Params
from .search import ARRIVAL_NAMES, ARRIVALS, LAST, Kernel, as_matrix, distances, merged, rows_true
from .session import written

#: Rows of a block, and blocks that are looked at together first.
BLOCK, GROUP = 128, 16
#: Projections that a task holds at a time.
AT_ONCE = 1 << 22
#: Queries that a task projects at a time.
ASKED = 1 << 12
#: Pairs of objects and queries up to which one pass over all of them takes less time than cells.
FEW_PAIRS = 1 << 26
#: Rows that place the cells' borders, and bytes of them or of the queries of one pass at most.
BORDERS, SENT = 1 << 16, 1 << 23
SLACK = 1e-9


def halved(x: np.ndarray) -> tuple[int, float] | None:
    """Dimension and value that halve the rows best, from the widest dimension on; None if all are equal."""
    for d in np.argsort(-x.std(0), kind="stable"):
        at = float(np.median(x[:, d]))
        if not (x[:, d] > at).any():  # half the rows and more are the largest: the others go left
            below = x[x[:, d] < at, d]
            at = float(below.max()) if len(below) else np.nan
        if 0 < (x[:, d] <= at).sum() < len(x):
            return int(d), at
    return None


def cut(x: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the rows, neighbours together, and where each block of at most so many different rows begins."""
    parts, todo = [], [np.arange(len(x))]
    while todo:
        rows = todo.pop()
        at = halved(x[rows]) if len(rows) > most else None
        if at is None:
            parts.append(rows)
            continue
        left = x[rows, at[0]] <= at[1]
        todo += [rows[~left], rows[left]]
    return np.concatenate(parts), np.cumsum([0, *map(len, parts[:-1])])


def borders(x: np.ndarray, cells: int) -> list:
    """A tree of cuts with about so many leaves: a cell's number, or [dimension, value, tree up to it, tree beyond it]."""
    count = iter(range(1 << 30))

    def grow(x, cells):
        at = halved(x) if cells > 1 and len(x) > 1 else None
        if at is None:
            return next(count)
        left = x[:, at[0]] <= at[1]
        return [*at, grow(x[left], cells // 2), grow(x[~left], cells - cells // 2)]

    return grow(x, cells)


def cell_of(tree, x: np.ndarray) -> np.ndarray:
    out, todo = np.zeros(len(x), np.int32), [(tree, np.arange(len(x)))]
    while todo:
        node, rows = todo.pop()
        if isinstance(node, int):
            out[rows] = node
            continue
        left = x[rows, node[0]] <= node[1]
        todo += [(node[2], rows[left]), (node[3], rows[~left])]
    return out


class Blocks:
    """Objects in blocks, with the ends of the blocks on all lines."""

    def __init__(self, kernel: Kernel, ids: np.ndarray, x: np.ndarray) -> None:
        order, self.starts = cut(x, BLOCK)
        self.kernel, self.ids, self.x = kernel, ids[order], x[order]
        self.ends = np.append(self.starts[1:], len(x))
        self.h = np.ascontiguousarray(kernel.project(self.x).T)
        self.lo, self.hi = np.minimum.reduceat(self.h, self.starts, axis=1), np.maximum.reduceat(self.h, self.starts, axis=1)
        self.groups = np.arange(0, len(self.starts), GROUP)
        # what rounding can take from a difference
        self.slack = SLACK * (1 + float(np.abs(self.h).max()))

    def reached(self, lo: np.ndarray, hi: np.ndarray, q: np.ndarray, within: np.ndarray | float) -> np.ndarray:
        """Whether l lines of a block reach within that distance; a row a line, a column a block or a query."""
        far = within * (1 + SLACK) + self.slack
        return rows_true((lo - far <= q) & (q <= hi + far)) >= self.kernel.params.l

    def rows(self, blocks: np.ndarray) -> np.ndarray:
        return np.concatenate([np.arange(self.starts[b], self.ends[b]) for b in blocks]) if len(blocks) else np.zeros(0, np.int64)

    def first(self, qx: np.ndarray, qh: np.ndarray, cap: int) -> np.ndarray:
        """By query a distance within which at least cap objects arrive; infinite if there are fewer."""
        low, high = np.minimum.reduceat(self.x, self.starts, axis=0), np.maximum.reduceat(self.x, self.starts, axis=0)
        out, l = np.full(len(qx), np.inf), self.kernel.params.l  # noqa: E741
        for j, q in enumerate(qx):
            gap = (np.maximum(0, np.maximum(low - q, q - high)) ** 2).sum(1)
            near = np.argsort(gap, kind="stable")
            some = self.rows(near[: int(np.searchsorted(np.cumsum((self.ends - self.starts)[near]), 4 * cap)) + 1])
            if len(some) >= cap:
                rho = np.partition(np.abs(self.h[:, some] - qh[j][:, None]).T.copy(), l - 1, axis=1)[:, l - 1]
                out[j] = np.partition(rho, cap - 1)[cap - 1]
        return out

    def arrive(self, qx: np.ndarray, qh: np.ndarray, within: np.ndarray, cap: int):
        """(query, level, key, ids, distances) of the first arrivals, up to the cap, within each query's distance."""
        met, across = np.zeros((len(self.groups), len(qx)), bool), np.ascontiguousarray(qh.T)
        for i, b in enumerate(self.groups):
            lo, hi = self.lo[:, b : b + GROUP].min(1), self.hi[:, b : b + GROUP].max(1)
            met[i] = self.reached(lo[:, None], hi[:, None], across, within)
        for j in np.flatnonzero(met.any(0)):
            near = np.concatenate([np.arange(b, min(b + GROUP, len(self.starts))) for b in self.groups[met[:, j]]])
            rows = self.rows(near[self.reached(self.lo[:, near], self.hi[:, near], qh[j][:, None], within[j])])
            if not len(rows):
                continue
            at, level, key = self.kernel.arrive(self.h[:, rows], qh[j], "closest", within[j])
            at = rows[at]
            if len(at) > cap:
                first = np.lexsort((self.ids[at], key, level))[:cap]
                at, level, key = at[first], level[first], key[first]
            if len(at):
                yield j, level, key, self.ids[at], distances(self.x[at], qx[j])


def chunks(arrow, dims: int, most: int):
    """(ids, vectors) of so many rows at a time."""
    ids, x, n = [], [], 0
    for batch in arrow:
        for i in range(0, batch.num_rows, most):
            part = batch.slice(i, most)
            ids.append(part.column(0).to_numpy())
            x.append(as_matrix(part.column(1), dims))
            n += len(ids[-1])
            if n >= most:
                yield np.concatenate(ids), np.concatenate(x)
                ids, x, n = [], [], 0
    if n:
        yield np.concatenate(ids), np.concatenate(x)


def in_cells(rows: DataFrame, tree, dims: int) -> DataFrame:
    """(id, vec, cell)."""
    shared = rows.sparkSession.sparkContext.broadcast(tree)

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            cells = cell_of(shared.value, as_matrix(batch.column(1), dims)) if batch.num_rows else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cells)], names=["id", "vec", "cell"])

    return rows.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "id long, vec array<double>, cell int")


def settled(bits: np.ndarray, top: int, stat: str) -> bool:
    """Whether enough lines hold each level up to the top that a search visits them all: more objects don't change that."""
    enough = {"median": -(-len(bits) // 2), "min": 1, "max": len(bits)}[stat]
    return bool(((bits[:, None] >> np.arange(1, top + 1) & 1).sum(0) >= enough).all())


def arrivals(objects: DataFrame, queries: DataFrame, params: Params, k: int, schedule: str = "skip", stat: str = "median", seed: int = 42) -> DataFrame:
    """As search.arrivals by the lines of params (anchored), for objects of different vectors. Lines' bitmaps are complete
    where the skip rule could need them; of a query that visits every level up to its end, one line stands for all."""
    spark, cap = objects.sparkSession, params.cap(k)
    one = objects.first()
    if one is None or queries.first() is None:
        return spark.createDataFrame([], ARRIVALS)
    dims, n = len(one["vec"]), objects.count()
    kernel = Kernel(params, dims, seed)
    most = max(BLOCK, AT_ONCE // params.m)
    parts = max(1, -(-n // most))
    table = objects.select(F.col("vec").cast("array<double>"), "id").orderBy(F.xxhash64("id"), "id").limit(max(1, min(BORDERS, SENT // (8 * dims)))).toArrow()
    some = as_matrix(table.column(0).combine_chunks(), dims)
    tree = borders(some, min(4 * parts, 1_024))
    shared = spark.sparkContext.broadcast((kernel, some))
    held = written(in_cells(objects, tree, dims), "cells")

    def home(own, asked):
        import pyarrow as pa

        kernel, some = shared.value
        ids, qx = asked.column("id").to_numpy(), as_matrix(asked.column("vec").combine_chunks(), dims) if asked.num_rows else np.zeros((0, dims))
        within = np.full(len(ids), np.inf)
        qh = kernel.project(qx)
        if len(ids):
            for x_ids, x in chunks(own.select(["id", "vec"]).to_batches(), dims, most):
                blocks = Blocks(kernel, x_ids, x)
                within = np.minimum(within, blocks.first(qx, qh, cap))
                for j, _, key, _, _ in blocks.arrive(qx, qh, within, cap):
                    if len(key) >= cap:
                        within[j] = min(within[j], key.max())
        done = np.zeros(len(ids), bool)
        if len(ids) and schedule != "static":
            bits = kernel.occupied(np.ascontiguousarray(kernel.project(some).T), qh)
            top = np.searchsorted(kernel.halves, within)
            done = np.array([t <= LAST and settled(b, int(t), stat) for b, t in zip(bits, top, strict=True)])
        return pa.Table.from_arrays([pa.array(ids), asked.column("vec").combine_chunks(), pa.array(within), pa.array(done | (schedule == "static"))], names=["id", "vec", "within", "done"])

    asks = in_cells(queries, tree, dims)
    bounds = written(held.groupBy("cell").cogroup(asks.groupBy("cell")).applyInArrow(home, "id long, vec array<double>, within double, done boolean"), "bounds")
    placed = held.repartitionByRange(parts, "cell").sortWithinPartitions("cell").select("id", "vec")
    out = bounds.where("done").select(F.lit(1).alias("kind"), F.col("id").alias("qid"), F.lit(0).cast("long").alias("id"), F.lit(0).alias("a"), F.lit(0.0).alias("key"), F.lit(0.0).alias("dist"), F.lit(0).alias("g"), F.lit(0).alias("line"), F.lit((1 << (LAST + 1)) - 1).alias("bits"))
    for qids, qx, within, _ in asked_blocks(bounds, dims):
        out = out.unionByName(near(placed, kernel, qids, qx, within, cap, most))
    for qids, qx, _, _ in asked_blocks(bounds.where("not done"), dims):
        out = out.unionByName(levels(held.select("id", "vec"), kernel, qids, qx, most))
    return merged(out, cap, parts)


def asked_blocks(bounds: DataFrame, dims: int) -> list[tuple]:
    """(ids, vectors, distances) of the queries, those of SENT bytes a pass, neighbours together."""
    table, step = bounds.toArrow().combine_chunks(), max(1, SENT // (8 * dims))
    out = []
    for i in range(0, table.num_rows, step):
        part = table.slice(i, step).combine_chunks()
        out.append((part.column(0).to_numpy(), as_matrix(part.column(1).combine_chunks(), dims), part.column(2).to_numpy(), part.column(3).to_numpy()))
    return out


def near(placed: DataFrame, kernel: Kernel, qids: np.ndarray, qx: np.ndarray, within: np.ndarray, cap: int, most: int) -> DataFrame:
    """ARRIVALS of kind 0: each task's first arrivals within the queries' distances."""
    shared = placed.sparkSession.sparkContext.broadcast((kernel, qids, qx, within))

    def one(arrow):
        import pyarrow as pa

        kernel, qids, qx, within = shared.value
        within = within.copy()
        for ids, x in chunks(arrow, kernel.dims, most):
            blocks = Blocks(kernel, ids, x)
            for i in range(0, len(qids), ASKED):
                own, rows = within[i : i + ASKED], []
                for j, level, key, found, dist in blocks.arrive(qx[i : i + ASKED], kernel.project(qx[i : i + ASKED]), own, cap):
                    if len(key) >= cap:
                        own[j] = min(own[j], key.max())
                    rows.append((np.full(len(found), qids[i + j]), found, level, key, dist))
                if not rows:
                    continue
                qid, found, level, key, dist = map(np.concatenate, zip(*rows, strict=True))
                none, good = np.zeros(len(qid), np.int32), np.searchsorted(kernel.good, dist)
                columns = [none, qid, found, level.astype(np.int32), key, dist, good.astype(np.int32), none, none.astype(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=ARRIVAL_NAMES)

    return placed.mapInArrow(one, ARRIVALS)


def levels(objects: DataFrame, kernel: Kernel, qids: np.ndarray, qx: np.ndarray, most: int) -> DataFrame:
    """ARRIVALS of kind 1: the levels that each task's objects occupy on the lines."""
    shared = objects.sparkSession.sparkContext.broadcast((kernel, qids, qx))

    def one(arrow):
        import pyarrow as pa

        kernel, qids, qx = shared.value
        bits = np.zeros((len(qx), kernel.params.m), np.int64)
        for _, x in chunks(arrow, kernel.dims, most):
            h = np.ascontiguousarray(kernel.project(x).T)
            for i in range(0, len(qx), ASKED):
                bits[i : i + ASKED] |= kernel.occupied(h, kernel.project(qx[i : i + ASKED]))
        for i in range(0, len(qx), ASKED):
            part = bits[i : i + ASKED]
            qid, line = np.repeat(qids[i : i + ASKED], part.shape[1]), np.tile(np.arange(part.shape[1], dtype=np.int32), len(part))
            none, zero = np.zeros(len(qid), np.int32), np.zeros(len(qid))
            columns = [none + np.int32(1), qid, none.astype(np.int64), none, zero, zero, none, line, part.ravel()]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=ARRIVAL_NAMES)

    return objects.mapInArrow(one, ARRIVALS)
