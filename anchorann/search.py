"""Searches as a function of three numbers a pair of object and query.

An object's arrival level is the first round in which it shares enough buckets with the query, its
goodness level the first round whose radius, times c, reaches it. A search for k objects ends in the
first visited round in which k candidates are good or the cap of candidates is reached. One pass over
the objects therefore answers all rounds: each task keeps, for each query, the first arrivals that the
cap allows and, for each line, a bitmap of the levels at which objects lie. Methods differ in their
kernel, which gives arrival levels; the rest is shared. Rows of very many tasks meet in groups before
they meet by query, so that no task holds more than FANOUT times the cap of a query's rows.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .lines import draw_lines, draw_shifts
from .params import Params

#: Levels 0 to LAST; LAST also stands for "beyond".
LAST = 62
#: Queries of one pass over the objects (what is broadcast: vectors and projections of so many).
MOST_QUERIES = 2_048
NEVER = LAST + 1
#: Objects that are compared with a query at a time.
ROWS = 2_048

ARRIVALS = "kind int, qid long, id long, a int, key double, dist double, g int, line int, bits long"
ARRIVAL_NAMES = [c.split()[0] for c in ARRIVALS.split(", ")]


class Kernel:
    """Arrival levels of a batch of objects for the queries."""

    def __init__(self, params: Params, dims: int, seed: int = 42, shift_span: float | None = None) -> None:
        self.params, self.dims, self.seed = params, dims, seed
        self.lines = draw_lines(params.m, dims, seed)
        self.halves = np.array(params.half_widths(LAST + 1))
        self.good = np.array(params.good_distances(LAST + 1))
        self.shifts = draw_shifts(params.m, shift_span if shift_span is not None else params.w, seed) if params.kind == "static" else None

    def project(self, x: np.ndarray) -> np.ndarray:
        return x @ self.lines.T

    def arrive(self, h: np.ndarray, q: np.ndarray, order: str, within: float | None = None, ids: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(rows, arrival levels, keys that order arrivals) of the objects, or of those that arrive at a key of `within` or
        before; h: a row a line, a column an object."""
        l, m = self.params.l, len(h)  # noqa: E741
        if within is None:
            rows, delta = np.arange(h.shape[1]), np.abs(h - q[:, None])
        else:
            # of l lines, so many lie in the first half: most objects are out after it
            half = m // 2
            near = np.abs(h[:half] - q[:half, None]) <= within
            so_far = near.sum(0, dtype=np.uint16)
            rows = np.flatnonzero(so_far >= l - (m - half))
            rest = h[half:] if 2 * len(rows) > len(so_far) else h[half:, rows]
            near = np.abs(rest - q[half:, None]) <= within
            all_of = near.sum(0, dtype=np.uint16) + (so_far if rest.shape[1] == len(so_far) else so_far[rows])
            there = np.flatnonzero(all_of >= l)
            rows = there if rest.shape[1] == len(so_far) else rows[there]
            delta = np.abs(h[:, rows] - q[:, None])
        rho = np.partition(np.ascontiguousarray(delta.T), l - 1, axis=1)[:, l - 1]
        level = np.searchsorted(self.halves, rho)
        if order == "line_order":  # lines are read one after the other: the line of the l-th hit decides
            reach = np.append(self.halves, np.inf)[level]
            return rows, level, np.argmax(np.cumsum(delta <= reach, axis=0) >= l, axis=0).astype(float)
        return rows, level, rho

    def prepare(self, h: np.ndarray):
        """What arrive takes of a batch of objects (a row a line)."""
        return h

    def last_key(self, level: int, key: float, ident: int, order: str) -> float:
        """The largest distance on the l-th line at which an object can still come before one of this level and key."""
        return key if order == "closest" else float(np.append(self.halves, np.inf)[level])

    def occupied(self, h: np.ndarray, qh: np.ndarray) -> np.ndarray | None:
        """(query, line): bitmap of the levels at which the objects lie, from the lines' sorted projections (a row a line)."""
        s = np.sort(h, axis=1)
        far = max(float(np.abs(s[:, -1] - qh).max()), float(np.abs(s[:, 0] - qh).max()))
        levels = min(LAST, int(np.searchsorted(self.halves, far)))  # from here on every bucket holds everything
        ends = self.halves[:levels]
        bits = np.zeros(qh.shape, np.int64)
        for i in range(qh.shape[1]):
            up = np.searchsorted(s[i], (qh[:, i, None] + ends).ravel(), "right")
            down = np.searchsorted(s[i], (qh[:, i, None] - ends).ravel(), "left")
            inside = (up - down).reshape(len(qh), levels)
            more = np.diff(inside, axis=1, prepend=0, append=h.shape[1]) > 0
            bits[:, i] = (more.astype(np.int64) << np.arange(levels + 1)).sum(1)
        return bits


class GridKernel(Kernel):
    """Pre-cut buckets: two objects collide at radius c**j if their bucket numbers, cut by it, are equal.

    Every radius is visited in turn, so no bitmaps of occupied levels are needed. Buckets that agree at a radius agree at
    every larger one, so levels are found from the last one that can count downwards."""

    def project(self, x: np.ndarray) -> np.ndarray:
        return np.floor((x @ self.lines.T / self.params.r0 + self.shifts) / self.params.w)

    def prepare(self, h: np.ndarray) -> list[np.ndarray]:
        return [narrow(a) for a in self.cuts(h)]

    def cuts(self, h: np.ndarray) -> list[np.ndarray]:
        """The buckets at each level, up to the first at which all are 0 or -1, which stay so at larger radii."""
        out = [h]
        while len(out) <= LAST and ((out[-1] != 0) & (out[-1] != -1)).any():
            out.append(np.floor(out[-1] / self.params.c))
        return out

    def arrive(self, h: list[np.ndarray] | np.ndarray, q: np.ndarray, order: str, within: tuple[int, int] | None = None, ids: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """As Kernel.arrive; h: as it comes, or prepared. within: level and id of the last arrival that may count."""
        l, held = self.params.l, h if isinstance(h, list) else self.prepare(h)  # noqa: E741
        asked = self.cuts(q)
        n, top = held[0].shape[1], max(len(held), len(asked)) - 1
        at = lambda parts, j: parts[min(j, len(parts) - 1)]
        together = lambda j, rows: agreeing(at(held, j) if rows is None else at(held, j)[:, rows], at(asked, j)) >= l
        last = NEVER if within is None else within[0]
        begin = min(last - 1, top)  # objects of the last level itself count by their ids only
        level = np.full(n, NEVER)
        rows = np.flatnonzero(together(begin, None)) if begin >= 0 else np.zeros(0, np.int64)
        level[rows] = begin
        for j in range(begin - 1, -1, -1):
            rows = rows[together(j, None if 2 * len(rows) > n else rows)[rows if 2 * len(rows) > n else slice(None)]]
            if not len(rows):
                break
            level[rows] = j
        if within is None:
            return np.arange(n), level, np.zeros(n)
        rest = np.flatnonzero((level == NEVER) & (ids < within[1]))
        if last <= top and len(rest):
            rest = rest[together(last, rest)]
            level[rest] = last
        rows = np.sort(np.concatenate([np.flatnonzero(level < last), rest[level[rest] == last]]))
        return rows, level[rows], np.zeros(len(rows))

    def last_key(self, level: int, key: float, ident: int, order: str) -> tuple[int, int]:
        return level, ident

    def occupied(self, h: np.ndarray, qh: np.ndarray) -> np.ndarray | None:
        return None


def narrow(a: np.ndarray) -> np.ndarray:
    """Whole numbers in the smallest type that holds them and one more below; others as they are."""
    if a.size and np.isfinite(a).all():
        lo, hi = a.min() - 1, a.max()
        for kind in (np.int8, np.int16, np.int32):
            if np.iinfo(kind).min <= lo and hi <= np.iinfo(kind).max:
                return a.astype(kind)
    return a


def equal(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether the rows of a, from narrow, equal a number each."""
    if a.dtype.kind == "i":  # what the type can't hold is nowhere in a
        ends = np.iinfo(a.dtype)
        fits = (b >= ends.min) & (b <= ends.max)
        b = (b if fits.all() or not a.size else np.where(fits, b, a.min() - 1)).astype(a.dtype)
    return a == b[:, None]


def agreeing(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """By column of a the number of rows in which it equals b; a: from narrow."""
    return rows_true(equal(a, b))


def rows_true(met: np.ndarray) -> np.ndarray:
    """By column of a table of booleans the number of rows that are true."""
    out = np.zeros(met.shape[1], np.uint32)
    for i in range(0, len(met), 255):  # so many fit a byte
        out += np.add.reduce(met[i : i + 255].view(np.uint8), axis=0, dtype=np.uint8)
    return out


def distances(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    return np.sqrt(((x - q) ** 2).sum(1))


def as_matrix(column, dims: int) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False)
    if len(x) != len(column) * dims:
        raise ValueError("vectors of different lengths")
    return x.reshape(len(column), dims)


class Collector:
    """First arrivals of some queries among the objects added so far, and the levels occupied on the lines.

    cap: arrivals that may count; None (a search that ends with its round): all up to the level beyond which
    `steps`, the schedule and its statistic, cannot take the search, as far as the objects so far tell."""

    def __init__(self, kernel: Kernel, qids: np.ndarray, qx: np.ndarray, qh: np.ndarray, cap: int | None, order: str = "closest", ends: tuple[int, str, str] | None = None) -> None:
        self.kernel, self.qids, self.qx, self.qh, self.cap, self.order, self.ends = kernel, qids, qx, qh, cap, order, ends
        self.kept: list[list[np.ndarray] | None] = [None] * len(qids)
        self.bits = np.zeros(qh.shape, np.int64)
        self.within: list = [None] * len(qids)

    def add(self, ids: np.ndarray, x: np.ndarray) -> None:
        if not len(ids) or not len(self.qids):
            return
        h = np.ascontiguousarray(self.kernel.project(x).T)
        occupied = self.kernel.occupied(h, self.qh)
        if occupied is not None:
            self.bits |= occupied
        h = self.kernel.prepare(h)
        for j in range(len(self.qids)):
            at, level, key = self.kernel.arrive(h, self.qh[j], self.order, self.within[j], ids)
            if not len(at) and self.kept[j] is not None:
                continue
            rows = [level, key, ids[at], at]
            if self.cap is not None and len(at) > self.cap:
                first = np.lexsort((ids[at], key, level))[: self.cap]
                rows = [r[first] for r in rows]
            rows[3] = distances(x[rows[3]], self.qx[j])
            if self.kept[j] is not None:
                rows = [np.concatenate(p) for p in zip(self.kept[j], rows, strict=True)]
            if self.cap is not None and len(rows[0]) >= self.cap:
                first = np.lexsort((rows[2], rows[1], rows[0]))[: self.cap]
                rows = [r[first] for r in rows]
                self.within[j] = self.kernel.last_key(int(rows[0][-1]), float(rows[1][-1]), int(rows[2][-1]), self.order)
            elif self.cap is None:
                rows = self.before_the_end(j, rows)
            self.kept[j] = rows

    def before_the_end(self, j: int, rows: list[np.ndarray]) -> list[np.ndarray]:
        """Rows up to the last level that the search can reach: the one that it visits at or after the cap-th arrival's."""
        if self.ends is None or len(rows[0]) < self.ends[0]:
            return rows
        cap, schedule, stat = self.ends
        last = int(np.partition(rows[0], cap - 1)[cap - 1])
        if schedule != "static" and last:
            # more objects only bring occupied levels nearer
            step = next_level([int(b) for b in self.bits[j]], last - 1, stat, beyond=False)
            last = LAST if step is None else max(last, step)
        keep = rows[0] <= last if last < LAST else np.ones(len(rows[0]), bool)
        return [r[keep] for r in rows]

    def batches(self):
        """Record batches of ARRIVALS: kind 0, arrivals; kind 1, occupied levels of a line."""
        import pyarrow as pa

        for j, rows in enumerate(self.kept):
            if rows is None:
                continue
            level, key, ids, near = rows
            n, m = len(ids), 0 if isinstance(self.kernel, GridKernel) else self.kernel.params.m
            good = np.searchsorted(self.kernel.good, near)
            none = np.zeros
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.repeat([0, 1], [n, m]).astype(np.int32)),
                    pa.array(np.full(n + m, self.qids[j])),
                    pa.array(np.concatenate([ids, none(m, np.int64)])),
                    pa.array(np.concatenate([level, none(m)]).astype(np.int32)),
                    pa.array(np.concatenate([key, none(m)])),
                    pa.array(np.concatenate([near, none(m)])),
                    pa.array(np.concatenate([good, none(m)]).astype(np.int32)),
                    pa.array(np.concatenate([none(n), np.arange(m)]).astype(np.int32)),
                    pa.array(np.concatenate([none(n, np.int64), self.bits[j][:m]])),
                ],
                names=ARRIVAL_NAMES,
            )


def empty_arrivals():
    import pyarrow as pa

    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}
    return pa.schema([(name, kinds[kind]) for name, kind in (c.split() for c in ARRIVALS.split(", "))]).empty_table()


def passes(objects: DataFrame, qids: np.ndarray, qx: np.ndarray, kernel: Kernel, cap: int | None, order: str, ends: tuple[int, str, str] | None = None) -> DataFrame:
    """Tagged rows of one pass over the objects, a few a query and task; what is sent to the tasks is a broadcast variable."""
    shared = objects.sparkSession.sparkContext.broadcast((kernel, qids, qx, kernel.project(qx)))

    def one(arrow):
        kernel, qids, qx, qh = shared.value
        held = Collector(kernel, qids, qx, qh, cap, order, ends)
        for batch in arrow:
            for i in range(0, batch.num_rows, ROWS):
                part = batch.slice(i, ROWS)
                held.add(part.column(0).to_numpy(), as_matrix(part.column(1), kernel.dims))
        yield from held.batches()

    return plain(objects).mapInArrow(one, ARRIVALS)


def arrival_widths(objects: DataFrame, queries: DataFrame, params: Params, seed: int = 42) -> DataFrame:
    """(qid, id, key, a) of all pairs: the distance on the l-th nearest line, and its level. Any number of queries."""
    out = None
    for qids, qx in query_blocks(queries):
        kernel = Kernel(params, qx.shape[1], seed)
        shared = objects.sparkSession.sparkContext.broadcast((kernel, qids, kernel.project(qx)))

        def one(arrow, shared=shared):
            import pyarrow as pa

            kernel, qids, qh = shared.value
            for batch in arrow:
                for i in range(0, batch.num_rows, ROWS):
                    part = batch.slice(i, ROWS)
                    h = kernel.project(as_matrix(part.column(1), kernel.dims))
                    delta = np.empty_like(h)
                    for q, x in zip(qids, qh, strict=True):
                        np.abs(np.subtract(h, x, out=delta), out=delta)  # in place: fresh tables of this size cost more than the work
                        delta.partition(kernel.params.l - 1, axis=1)
                        rho = delta[:, kernel.params.l - 1].copy()
                        level = np.searchsorted(kernel.halves, rho)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rho), q)), part.column(0), pa.array(rho), pa.array(level.astype(np.int32))], names=["qid", "id", "key", "a"])

        some = plain(objects).mapInArrow(one, "qid long, id long, key double, a int")
        out = some if out is None else out.unionByName(some)
    return objects.sparkSession.createDataFrame([], "qid long, id long, key double, a int") if out is None else out


def plain(rows: DataFrame) -> DataFrame:
    return rows.select(F.col("id").cast("long"), F.col("vec").cast("array<double>"))


def next_level(bits: list[int], j: int, stat: str, beyond: bool = True) -> int | None:
    """The level that the skip rule goes to from level j; None if no line has objects farther out. beyond: where too few
    lines have more, to the farthest level of all."""
    further = sorted((b >> (j + 1) & -(b >> (j + 1))).bit_length() + j if b >> (j + 1) else NEVER + 1 for b in bits)
    at = {"median": -(-len(bits) // 2) - 1, "min": 0, "max": len(bits) - 1}[stat]
    if further[at] <= LAST:
        return further[at]
    top = max(b.bit_length() - 1 for b in bits)  # too few lines have more: take all that is left at once
    return top if top > j and beyond else None


def visited_levels(bits: list[int], stop: int, schedule: str, stat: str = "median") -> list[int]:
    """Levels that a search visits when it would stop at the first one from `stop` on."""
    if schedule == "static":
        return list(range(stop + 1))
    bits = [int(b) & ((1 << (LAST + 1)) - 1) for b in bits]
    seen = [0]
    while seen[-1] < stop:
        step = next_level(bits, seen[-1], stat)
        if step is None:
            if stop > LAST:  # the stop lies beyond the bitmaps: take all that is left
                seen.append(NEVER)
            break
        seen.append(step)
    return seen


RESOLVED = "qid long, id long, a int, key double, dist double, g int, place int, good_place int, stop_level int, rounds int, levels array<int>, reason string"
#: Tasks whose rows of a query meet in one task; with more tasks they meet in groups of so many first.
FANOUT = 256


def first_rows(table, cap: int | None):
    """Of one query's arrivals: columns of the first `cap`, in order, and the union of the bitmaps by line."""
    kind = table.column("kind").to_numpy()
    level, key, ids = (table.column(c).to_numpy()[kind == 0] for c in ("a", "key", "id"))
    order = np.lexsort((ids, key, level))[:cap]
    columns = {c: table.column(c).to_numpy()[kind == 0][order] for c in ("id", "a", "key", "dist", "g")}
    lines, bits = table.column("line").to_numpy()[kind == 1], table.column("bits").to_numpy()[kind == 1]
    joined = np.zeros(int(lines.max()) + 1 if len(lines) else 0, np.int64)
    np.bitwise_or.at(joined, lines, bits)
    return columns, joined


def merged(arrivals: DataFrame, cap: int | None, tasks: int) -> DataFrame:
    """The arrivals of all tasks, those of groups of FANOUT tasks cut to the cap first where there are more tasks."""
    while cap is not None and tasks > FANOUT:
        tasks = -(-tasks // FANOUT)

        def trim(key, table):
            import pyarrow as pa

            columns, bits = first_rows(table, cap)
            n, m = len(columns["id"]), len(bits)
            none = np.zeros
            of = lambda c, t: np.concatenate([columns[c], none(m)]).astype(t)
            out = [np.repeat([0, 1], [n, m]).astype(np.int32), np.full(n + m, key[0].as_py()), of("id", np.int64), of("a", np.int32), of("key", float), of("dist", float), of("g", np.int32)]
            return pa.Table.from_arrays([*map(pa.array, out), pa.array(np.concatenate([none(n), np.arange(m)]).astype(np.int32)), pa.array(np.concatenate([none(n, np.int64), bits]))], names=ARRIVAL_NAMES)

        arrivals = arrivals.groupBy("qid", F.pmod(F.spark_partition_id(), F.lit(tasks)).alias("part")).applyInArrow(trim, ARRIVALS)
    return arrivals


def tasks_of(objects: DataFrame) -> int:
    """About the number of tasks of a scan, from the size that the optimiser expects."""
    size = int(objects._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    part = objects.sparkSession._jsparkSession.sessionState().conf().filesMaxPartitionBytes()
    return max(1, min(size // int(part), 1 << 24))


def resolve(arrivals: DataFrame, params: Params, k: int, stop: str = "mid_round", schedule: str = "skip", stat: str = "median") -> DataFrame:
    """Arrivals with their place, the query's stop level and visited levels; one shuffle by query.

    Adds: place, good_place, stop_level, rounds (visited levels), levels, reason (T1, T2, exhausted)."""
    return resolve_each(arrivals, params, [k], stop, schedule, stat).drop("k")


def resolve_each(arrivals: DataFrame, params: Params, ks: list[int], stop: str = "mid_round", schedule: str = "skip", stat: str = "median") -> DataFrame:
    """As resolve, for searches for several numbers of objects (column k) from the arrivals for the largest."""
    mid, columns = stop == "mid_round", [c.split()[0] for c in RESOLVED.split(", ")]

    def one(key, table):
        import pyarrow as pa

        first, bits = first_rows(table, params.cap(max(ks)) if mid else None)
        bits, parts = [int(b) for b in bits], []
        for k in ks:
            cap = params.cap(k)
            got = {c: x[:cap] for c, x in first.items()} if mid else first
            a, g, n = got["a"], got["g"], len(got["id"])
            # the k-th good one and the cap-th arrival end the search
            both = np.maximum(a, g)
            by_good = np.lexsort((got["id"], got["key"], a, both))
            good_place = np.empty(n, np.int32)
            good_place[by_good] = np.arange(1, n + 1)
            t1 = int(both[by_good[k - 1]]) if n >= k else None
            t2 = int(a[cap - 1]) if n >= cap else None
            end, reason = int(a.max()) if n else 0, "exhausted"
            if t1 is not None or t2 is not None:
                reason = "T1" if t2 is None or (t1 is not None and t1 <= t2) else "T2"
                end = min(t for t in (t1, t2) if t is not None)
            levels = visited_levels(bits, end, schedule, stat)
            full = lambda x: np.full(n, x, np.int32)  # noqa: B023, E731
            out = [full(k), np.full(n, key[0].as_py()), *(got[c] for c in ("id", "a", "key", "dist", "g")), np.arange(1, n + 1, dtype=np.int32), good_place, full(levels[-1]), full(len(levels))]
            lists = pa.array([levels], pa.list_(pa.int32())).take(pa.array(full(0)))
            parts.append(pa.Table.from_arrays([*map(pa.array, out), lists, pa.array([reason] * n, pa.string())], names=["k", *columns]))
        return pa.concat_tables(parts)

    return arrivals.groupBy("qid").applyInArrow(one, "k int, " + RESOLVED)


def candidates(resolved: DataFrame) -> DataFrame:
    return resolved.where(F.col("a") <= F.col("stop_level"))


def answer_each(resolved: DataFrame) -> DataFrame:
    """(k, qid, rank, id, dist, level) from resolve_each."""
    rank = F.row_number().over(Window.partitionBy("k", "qid").orderBy("dist", "id"))
    return candidates(resolved).withColumn("rank", rank).where("rank <= k").select("k", "qid", "rank", "id", "dist", F.col("stop_level").alias("level"))


def answer(resolved: DataFrame, k: int) -> DataFrame:
    """(qid, rank, id, dist, level) from resolved arrivals."""
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))
    return candidates(resolved).withColumn("rank", rank).where(F.col("rank") <= k).select("qid", "rank", "id", "dist", F.col("stop_level").alias("level"))


def query_blocks(queries: DataFrame) -> list[tuple[np.ndarray, np.ndarray]]:
    """Query ids and vectors, MOST_QUERIES at a time; a query set is small beside the objects."""
    table = queries.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).orderBy("id").toArrow()
    out = []
    for i in range(0, table.num_rows, MOST_QUERIES):
        part = table.slice(i, MOST_QUERIES).combine_chunks()
        ids = part.column(0).to_numpy()
        x = part.column(1).combine_chunks()
        out.append((ids, x.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)))
    return out


def arrivals(objects: DataFrame, queries: DataFrame, params: Params, k: int, stop: str = "mid_round", order: str = "closest", seed: int = 42, make: Callable | None = None, ends: tuple[str, str] | None = None, **kernel_args) -> DataFrame:
    """All queries' passes together. ends: schedule and statistic, for searches that end with their round."""
    out = None
    cap = params.cap(k)
    for qids, qx in query_blocks(queries):
        kernel = (make or (GridKernel if params.kind == "static" else Kernel))(params, qx.shape[1], seed, **kernel_args)
        one = passes(objects, qids, qx, kernel, cap if stop == "mid_round" else None, order, (cap, *ends) if ends else None)
        out = one if out is None else out.unionByName(one)
    if out is None:
        return objects.sparkSession.createDataFrame([], ARRIVALS)
    return merged(out, cap if stop == "mid_round" else None, tasks_of(objects))


def knn_approx(
    objects: DataFrame,
    queries: DataFrame,
    k: int = 10,
    params: Params | None = None,
    c: float = 2.0,
    r0: float = 1.0,
    schedule: str = "skip",
    skip_stat: str = "median",
    stop: str = "mid_round",
    arrival: str = "closest",
    where=None,
    seed: int = 42,
    engine: str = "onepass",
) -> DataFrame:
    """c-approximate k nearest objects: (qid, rank, id, dist, level). engine: onepass, sql or rounds."""
    if where is not None:
        objects = objects.where(where)
    if params is None:
        params = Params.anchored(objects.count(), c, r0=r0)
    if engine == "rounds":
        from .rounds import knn_rounds

        return knn_rounds(objects, queries, k, params, schedule, skip_stat, stop, seed)
    if engine == "sql":
        from .sqlengine import arrivals_sql

        found = arrivals_sql(objects, queries, params, seed, params.cap(k) if stop == "mid_round" else None)
    else:
        found = arrivals(objects, queries, params, k, stop, arrival, seed, ends=(schedule, skip_stat))
    return answer(resolve(found, params, k, stop, schedule, skip_stat), k)


def ann(objects: DataFrame, queries: DataFrame, **more) -> DataFrame:
    return knn_approx(objects, queries, k=1, **more)


def knn_repeated(objects: DataFrame, queries: DataFrame, k: int = 10, params: Params | None = None, c: float = 2.0, r0: float = 1.0, schedule: str = "skip", skip_stat: str = "median", seed: int = 42) -> DataFrame:
    """As knn_approx, for tables in which many rows have equal vectors: different vectors meet once.

    Rows of one vector arrive together, by their ids, so of each only the first ids that the cap allows can count, and as
    a vector stands at its smallest id, the first cap vectors hold the first cap rows. A query's answer serves its copies."""
    from . import blocks
    from .session import written

    params = params or Params.anchored(objects.count(), c, r0=r0)
    cap = params.cap(k)
    place = F.row_number().over(Window.partitionBy("vec").orderBy("id"))
    first = plain(objects).withColumn("place", place).where(F.col("place") <= cap)  # cut where the rows are, so hot vectors don't gather
    held = written(first.groupBy("vec").agg(F.sort_array(F.collect_list("id")).alias("ids")).select(F.col("ids")[0].alias("id"), "vec", "ids"), "held")
    asks = written(plain(queries).groupBy("vec").agg(F.min("id").alias("id")).select("id", "vec"), "asks")
    many = held.count() * asks.count() > blocks.FEW_PAIRS
    found = written(blocks.arrivals(held, asks, params, k, schedule, skip_stat, seed) if many else arrivals(held, asks, params, k, seed=seed), "arrivals")
    met = found.where("kind = 0").join(held.select("id", F.size("ids").alias("n")), "id")
    # rows of the vectors before it
    before = F.sum("n").over(Window.partitionBy("qid").orderBy("a", "key")) - F.sum("n").over(Window.partitionBy("qid", "a", "key"))
    few = met.withColumn("before", before).where(F.col("before") < cap).drop("n", "before")
    rows = few.join(held.select("id", "ids"), "id").withColumn("id", F.explode("ids")).select(*ARRIVAL_NAMES)
    out = answer(resolve(rows.unionByName(found.where("kind = 1")), params, k, schedule=schedule, stat=skip_stat), k)
    copies = plain(queries).join(asks.withColumnRenamed("id", "asked"), "vec").select("id", "asked")
    return out.withColumnRenamed("qid", "asked").join(copies.withColumnRenamed("id", "qid"), "asked").select("qid", "rank", "id", "dist", "level")


def decide_rc_nn(objects: DataFrame, queries: DataFrame, radius: float, params: Params, seed: int = 42) -> DataFrame:
    """(qid, found, id, dist): whether one of the first frequent objects at this radius lies within c times it."""
    at = Params(**{**params.__dict__, "r0": radius})
    found = arrivals(objects, queries, at, 1, seed=seed)
    place = F.row_number().over(Window.partitionBy("qid").orderBy("key", "id"))
    first = found.where("kind = 0 and a = 0").withColumn("place", place).where(F.col("place") <= at.cap(1))
    best = first.groupBy("qid").agg(F.min(F.struct("dist", "id")).alias("best"))
    yes = F.coalesce(F.col("best.dist") <= at.c * radius, F.lit(False))
    asked = queries.select(F.col("id").alias("qid"))
    out = asked.join(best, "qid", "left").withColumn("found", yes)
    return out.select("qid", "found", F.when(F.col("found"), F.col("best.id")).alias("id"), F.when(F.col("found"), F.col("best.dist")).alias("dist"))


#: Bytes of vectors in a block of a join's side.
JOIN_BLOCK = 1 << 24


def ann_join(left: DataFrame, right: DataFrame, k: int, params: Params | None = None, c: float = 2.0, r0: float = 1.0, schedule: str = "skip", skip_stat: str = "median", seed: int = 42, block: int | None = None) -> DataFrame:
    """For every row of left its approximate neighbours in right, as by knn_approx: (qid, rank, id, dist, level).

    Both sides are dealt out into blocks and every pair of blocks is a task; nothing comes to the driver. For sets in
    which near objects are much nearer than most, index.band_join does the same without meeting all blocks."""
    first = right.first()
    if first is None:
        return right.sparkSession.createDataFrame([], "qid long, rank int, id long, dist double, level int")
    dims, n = len(first["vec"]), right.count()
    params = params or Params.anchored(n, c, r0=r0)
    kernel, cap = Kernel(params, dims, seed), params.cap(k)
    shared = right.sparkSession.sparkContext.broadcast(kernel)

    def meet(qids, qx, ids, x):
        import pyarrow as pa

        found = Collector(shared.value, qids, qx, shared.value.project(qx), cap)
        for i in range(0, len(ids), ROWS):
            found.add(ids[i : i + ROWS], x[i : i + ROWS])
        batches = list(found.batches())
        return pa.Table.from_batches(batches) if batches else empty_arrivals()

    block = block or max(1, JOIN_BLOCK // (8 * dims))
    met = meet_in_blocks(left, right, dims, meet, ARRIVALS, block)
    return answer(resolve(merged(met, cap, max(1, -(-n // block))), params, k, schedule=schedule, stat=skip_stat), k)


def meet_in_blocks(left: DataFrame, right: DataFrame, dims: int, meet: Callable, schema: str, block: int | None = None) -> DataFrame:
    """The tables that meet(ids, vectors, ids, vectors) makes of every pair of blocks of the two sides, a task each.

    block: rows of a block; None: as few as give each core some pairs, within JOIN_BLOCK bytes."""
    n, most = right.count(), max(1, JOIN_BLOCK // (8 * dims))
    asks = left.count()
    parts = math.ceil(math.sqrt(4 * right.sparkSession.sparkContext.defaultParallelism))
    size = lambda rows: block or min(most, max(1_024, -(-rows // parts)))
    runs, blocks = max(1, -(-asks // size(asks))), max(1, -(-n // size(n)))
    dealt = lambda rows, into: plain(rows).withColumn("own", F.pmod(F.xxhash64("id"), F.lit(into)).cast("int"))
    numbers = lambda x: F.explode(F.sequence(F.lit(0), F.lit(x - 1)))
    asked = dealt(left, runs).withColumnRenamed("own", "run").withColumn("block", numbers(blocks))
    held = dealt(right, blocks).withColumnRenamed("own", "block").withColumn("run", numbers(runs))

    def pair(one, other):
        matrix = lambda t: as_matrix(t.column("vec").combine_chunks(), dims) if len(t) else np.zeros((0, dims))
        return meet(one.column("id").to_numpy(), matrix(one), other.column("id").to_numpy(), matrix(other))

    return asked.groupBy("run", "block").cogroup(held.groupBy("run", "block")).applyInArrow(pair, schema)
