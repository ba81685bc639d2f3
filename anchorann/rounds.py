"""The literal engine: round by round from the stored lists, for the queries still open.

A round reads, on every line, the two half-rings that it adds to the query's bucket; nothing is read twice. Entries
are counted by query and object and added to the counts of the rounds before. Objects that have become frequent are
looked up by id and verified; queries with enough good ones, or with as many candidates as the cap, are done. Where
the schedule skips, the next object outside the bucket is looked up on every line between two kept places.

A round whose buckets hold so much of the lines that a row a hit costs more than comparing all objects (`wide`) reads the
vectors instead, and so do all later ones: lines are counted where the object is, and no hit is shuffled.

The driver holds what belongs to queries: their projections and levels, and the candidates of a search, which the
cap bounds. Counts are a table in the shared folder. Queries come MOST_QUERIES at a time.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .index import SHUFFLED, AnchoredIndex
from .params import Params
from .search import LAST, NEVER, Kernel, as_matrix, distances, query_blocks, rows_true
from .session import scratch, written

#: A little more than a half width is read, and what was read is compared exactly.
SLACK = 1e-9


@dataclass
class Walk:
    """State of a search for one query."""

    level: int = 0
    seen: list[int] = field(default_factory=lambda: [0])
    #: (arrival level, key, id, distance, goodness level) of the candidates; of searches that end with their round the nearest.
    found: list[tuple] = field(default_factory=list)
    frequent: int = 0


class Rounds:
    """One block of queries against an index of long layout."""

    def __init__(self, held: AnchoredIndex, qids: np.ndarray, qx: np.ndarray, k: int, schedule: str, stat: str, stop: str) -> None:
        self.held, self.qids, self.qx, self.k, self.schedule, self.stat, self.stop = held, qids, qx, k, schedule, stat, stop
        self.params, self.spark = held.params, held.spark
        self.kernel = Kernel(held.params, qx.shape[1], held.manifest["seed"])
        self.qh = self.kernel.project(qx)
        self.ends = np.append(self.kernel.halves, np.inf)
        self.walks = [Walk() for _ in qids]
        self.cap = held.params.cap(k)
        #: One row a round: open queries, entries of lists read (of all attempts of the tasks), objects verified.
        self.report: list[tuple[int, int, int]] = []
        self.counts: DataFrame | None = None
        #: The vectors that count, for rounds that read them all; of an index with changes a table for the search.
        self.live: DataFrame | None = None
        #: Whether rounds read the vectors by now, and what the last such round saw beyond the buckets by query and line.
        self.swept, self.beyond = False, np.full(self.qh.shape, np.inf)

    def run(self) -> None:
        open_, n = list(range(len(self.qids))), self.held.count()
        fences = self.held.fences()
        before = np.full(len(self.qids), -1.0)  # half widths that have been read
        while open_:
            half = np.array([self.ends[self.walks[i].level] for i in open_])
            # counts of a round that read the vectors are not kept, so all later ones read them too
            self.swept = self.swept or self.wide(open_, half, fences)
            newly = (self.sweep if self.swept else self.advance)(open_, before[open_], half)
            before[open_] = half
            for i in open_:
                self.add(i, newly.get(int(self.qids[i])))
            open_ = [i for i in open_ if not self.done(self.walks[i], n)]
            if open_:
                self.next_levels(open_, fences)
                open_ = [i for i in open_ if self.walks[i].level >= 0]

    def wide(self, open_: list[int], half: np.ndarray, fences: list[np.ndarray]) -> bool:
        """Whether the buckets' entries, a row each, cost more than comparing all objects."""
        share = lambda places, x, side: np.searchsorted(places, x, side) / max(1, len(places))
        qh = self.qh[open_]
        return SHUFFLED * np.mean([share(p, qh[:, i] + half, "right") - share(p, qh[:, i] - half, "left") for i, p in enumerate(fences)]) >= 1

    def sweep(self, open_: list[int], inner: np.ndarray, outer: np.ndarray) -> dict:
        """As advance, by a pass over the vectors: each task keeps the newly frequent objects that may count, and the distance
        of the next object outside the bucket by query and line."""
        mid, skips, columns = self.stop == "mid_round", self.schedule != "static", "qid long, id long, key double, dist double, n long, far array<double>"
        most = self.cap if mid else self.k
        shared = self.spark.sparkContext.broadcast((self.kernel, self.qids[open_], self.qx[open_], self.qh[open_], inner, outer))

        def one(arrow):
            import pyarrow as pa

            kernel, qids, qx, qh, inner, outer = shared.value
            l, reach = kernel.params.l, outer.copy()  # noqa: E741
            none = (np.zeros(0, np.int64), np.zeros(0), np.zeros(0))
            kept, seen, beyond = [none] * len(qids), np.zeros(len(qids), np.int64), np.full(qh.shape, np.inf)
            for batch in arrow:
                for start in range(0, batch.num_rows, 1_024):
                    part = batch.slice(start, 1_024)
                    ids, x = part.column(0).to_numpy(), as_matrix(part.column(1), kernel.dims)
                    h = np.ascontiguousarray(kernel.project(x).T)
                    order = np.argsort(h, axis=1, kind="stable")
                    places = np.empty(h.shape, np.uint16)
                    np.put_along_axis(places, order, np.arange(h.shape[1], dtype=np.uint16)[None, :], axis=1)
                    ascending = np.take_along_axis(h, order, axis=1)
                    # below the first place the difference wraps around to a large number
                    near, far = bounds(ascending, qh, inner), bounds(ascending, qh, outer)
                    if skips:
                        beyond = np.minimum(beyond, next_outside(ascending, qh, *far))
                    if (reach < outer).any():
                        far = bounds(ascending, qh, reach)
                    met = lambda ends, j: rows_true(places - ends[0][j][:, None] < ends[1][j][:, None]) >= l  # noqa: B023, E731
                    for j in range(len(qids)):
                        new = met(far, j)
                        if not new.any():
                            continue
                        at = np.flatnonzero(new & ~met(near, j) if inner[j] >= 0 else new)
                        if not len(at):
                            continue
                        seen[j] += len(at)
                        rho = np.partition(np.abs(h[:, at] - qh[j][:, None]), l - 1, axis=0)[l - 1]
                        rows = [np.concatenate(c) for c in zip(kept[j], (ids[at], rho, distances(x[at], qx[j])), strict=True)]
                        first = np.lexsort((rows[0], rows[1 if mid else 2]))[:most]
                        kept[j] = tuple(c[first] for c in rows)
                        if mid and len(first) == most:  # later ones count up to this key; seen is at least the cap
                            reach[j] = min(reach[j], kept[j][1][-1])
            for qid, n, (i, rho, dist), away in zip(qids, seen, kept, beyond.tolist(), strict=True):
                yield rows_of(qid, int(n), i, rho, dist, away if skips else None)

        def first(key, table):
            ids, rho, dist = (c.drop_null().to_numpy() for c in (table.column(x) for x in ("id", "key", "dist")))
            order = np.lexsort((ids, rho if mid else dist))[:most]
            away = np.min([f for f in table.column("far").to_pylist() if f is not None], axis=0).tolist() if skips else None
            return pa_table([rows_of(key[0].as_py(), sum(n for n in table.column("n").to_pylist() if n is not None), ids[order], rho[order], dist[order], away)])

        if self.live is None:
            self.live = live_vectors(self.held)
        rows = self.live.mapInArrow(one, columns)
        got = rows.groupBy("qid").applyInArrow(first, columns).toArrow()  # queries times the cap
        away = got.filter(got.column("far").is_valid())
        at = np.argsort(self.qids)[np.searchsorted(np.sort(self.qids), away.column("qid").to_numpy())]
        if len(at):
            self.beyond[at] = np.array(away.column("far").to_pylist())
        there = got.filter(got.column("id").is_valid())
        out, total = self.collected(there.drop_columns(["n", "far"])), {q: n for q, n in zip(got.column("qid").to_pylist(), got.column("n").to_pylist(), strict=True) if n is not None}
        out = {q: (total[q], found) for q, found in out.items()}
        self.report.append((len(open_), 0, sum(n for n, _ in out.values())))
        return out

    def advance(self, open_: list[int], inner: np.ndarray, outer: np.ndarray) -> dict:
        """Reads the rings, adds to the counts and verifies what has become frequent: (number, rows) by query."""
        seen = self.spark.sparkContext.accumulator(0)
        hits = self.hits(open_, inner, outer, seen)
        new = hits.groupBy("qid", "id").agg(F.count("*").alias("n"), F.lit(0).cast("long").alias("old"))
        if self.counts is not None:
            old = self.counts.where(F.col("qid").isin([int(self.qids[i]) for i in open_]))  # MOST_QUERIES at most
            new = new.unionByName(old.select("qid", "id", "n", F.col("n").alias("old"))).groupBy("qid", "id").agg(F.sum("n").alias("n"), F.sum("old").alias("old"))
        last, self.counts = self.counts, written(new, "round-counts")
        if last is not None:
            last.discard()
        arrived = self.counts.where((F.col("n") >= self.params.l) & (F.col("old") < self.params.l)).select("qid", "id")
        out = self.verify(arrived)
        self.report.append((len(open_), int(seen.value), sum(n for n, _ in out.values())))
        return out

    def hits(self, open_: list[int], inner: np.ndarray, outer: np.ndarray, seen) -> DataFrame:
        """(qid, id) a line on which the object lies within the outer and not the inner half width of the query."""
        qids, qh = self.qids[open_], self.qh[open_]
        reach = SLACK * (1 + np.abs(qh))
        a, b = np.maximum(inner, 0)[:, None], outer[:, None]
        left, right = (qh - b - reach, qh - a + reach), (qh + a - reach, qh + b + reach)
        rows = self.held.slices(np.concatenate([left[0], right[0]]), np.concatenate([left[1], right[1]]))
        shared = self.spark.sparkContext.broadcast((qids, qh, inner, outer, left, right))

        def one(arrow):
            import pyarrow as pa

            qids, qh, inner, outer, left, right = shared.value
            for line, proj, ids in by_line(arrow):
                seen.add(len(ids))
                # where both halves overlap, as in the first round, the second begins where the first ends
                first = np.searchsorted(proj, left[0][:, line], "left")
                mid = np.searchsorted(proj, left[1][:, line], "right")
                again = np.maximum(np.searchsorted(proj, right[0][:, line], "left"), mid)
                last = np.maximum(np.searchsorted(proj, right[1][:, line], "right"), again)
                for begin, end in ((first, np.maximum(mid, first)), (again, last)):
                    for i in range(0, len(qids), 64):
                        n = (end - begin)[i : i + 64]
                        q = np.repeat(np.arange(i, i + len(n)), n)
                        at = np.repeat(begin[i : i + 64] - np.cumsum(n) + n, n) + np.arange(n.sum())
                        delta = np.abs(proj[at] - qh[q, line])
                        inside = (delta > inner[q]) & (delta <= outer[q])
                        if inside.any():
                            yield pa.RecordBatch.from_arrays([pa.array(qids[q[inside]]), pa.array(ids[at[inside]])], names=["qid", "id"])

        return rows.mapInArrow(one, "qid long, id long")

    def verify(self, arrived: DataFrame) -> dict:
        """By query: the number of objects and (arrival level, key, id, distance, goodness level) of those that may count."""
        asked = arrived.groupBy("id").agg(F.collect_list("qid").alias("qids"))  # MOST_QUERIES ids at most
        ids = np.array([r["id"] for r in asked.select("id").limit(10_001).collect()], np.int64)
        if not len(ids):
            return {}
        # a few candidates are looked up in the ranges of their ids, many by a pass over the vectors
        rows = self.held.vectors(ids) if len(ids) <= 10_000 else self.held.objects().select("id", "vec")
        kernel, l = self.kernel, self.params.l  # noqa: E741
        shared = self.spark.sparkContext.broadcast((kernel, self.qids, self.qx, self.qh))

        def one(arrow):
            import pyarrow as pa

            kernel, qids, qx, qh = shared.value
            order = np.argsort(qids)
            for batch in arrow:
                for start in range(0, batch.num_rows, 1_024):
                    part = batch.slice(start, 1_024)
                    x = as_matrix(part.column(1), kernel.dims)
                    sizes = np.diff(part.column(2).offsets.to_numpy())
                    q = order[np.searchsorted(qids[order], part.column(2).flatten().to_numpy())]
                    at = np.repeat(np.arange(len(x)), sizes)
                    h = kernel.project(x)
                    for i in range(0, len(q), 4_096):
                        a, b = at[i : i + 4_096], q[i : i + 4_096]
                        rho = np.partition(np.abs(h[a] - qh[b]), l - 1, axis=1)[:, l - 1]
                        yield pa.RecordBatch.from_arrays([pa.array(qids[b]), pa.array(part.column(0).to_numpy()[a]), pa.array(rho), pa.array(distances(x[a], qx[b]))], names=["qid", "id", "key", "dist"])

        each = rows.join(asked, "id").select("id", "vec", "qids").mapInArrow(one, "qid long, id long, key double, dist double")
        first, most = (["key", "id"], self.cap) if self.stop == "mid_round" else (["dist", "id"], self.k)
        all_of = Window.partitionBy("qid")
        kept = each.withColumn("place", F.row_number().over(all_of.orderBy(*first))).withColumn("n", F.count("*").over(all_of)).where(F.col("place") <= most)
        got = kept.select("qid", "n", "id", "key", "dist").toArrow()  # queries times the cap
        total = dict(zip(got.column(0).to_pylist(), got.column(1).to_pylist(), strict=True))
        return {q: (total[q], found) for q, found in self.collected(got).items()}

    def collected(self, got) -> dict:
        key, dist = (got.column(c).to_numpy() for c in ("key", "dist"))
        level, good = np.searchsorted(self.kernel.halves, key).tolist(), np.searchsorted(self.kernel.good, dist).tolist()
        out: dict = {}
        for qid, *row in zip(got.column("qid").to_pylist(), level, key.tolist(), got.column("id").to_pylist(), dist.tolist(), good, strict=True):
            out.setdefault(qid, []).append(tuple(row))
        return out

    def add(self, i: int, newly: tuple[int, list] | None) -> None:
        if newly is None:
            return
        walk = self.walks[i]
        walk.frequent += newly[0]
        if self.stop == "mid_round":
            walk.found = sorted(walk.found + newly[1])[: self.cap]
        else:
            walk.found = sorted(walk.found + newly[1], key=lambda r: (r[3], r[2]))[: self.k]

    def done(self, walk: Walk, n: int) -> bool:
        good = sum(max(r[0], r[4]) <= walk.level for r in walk.found)
        return good >= self.k or walk.frequent >= self.cap or walk.level > LAST or n < self.k and walk.frequent >= n

    def next_levels(self, open_: list[int], fences) -> None:
        if self.schedule == "static":
            for i in open_:
                self.step(i, self.walks[i].level + 1)
            return
        outside = np.sort(self.beyond[open_] if self.swept else self.outside(open_, fences), axis=1)
        m = outside.shape[1]
        pick = outside[:, {"median": -(-m // 2) - 1, "min": 0, "max": m - 1}[self.stat]]
        ends = None
        for i, x, nearest in zip(open_, pick, outside[:, 0], strict=True):
            if np.isfinite(x):
                self.step(i, int(np.searchsorted(self.kernel.halves, x)))
            elif np.isfinite(nearest):  # too few lines have more: to the farthest object of all
                if ends is None:
                    rows = self.held.long().groupBy("line").agg(F.min("proj").alias("a"), F.max("proj").alias("b")).orderBy("line").collect()
                    ends = np.array([(r["a"], r["b"]) for r in rows])
                far = np.abs(ends.T - self.qh[i]).max()
                self.step(i, max(self.walks[i].level + 1, min(LAST, int(np.searchsorted(self.kernel.halves, far)))))
            else:
                self.walks[i].level = -1  # nothing is left

    def step(self, i: int, level: int) -> None:
        self.walks[i].level = min(level, NEVER)
        self.walks[i].seen.append(self.walks[i].level)

    def outside(self, open_: list[int], fences) -> np.ndarray:
        """Distance of the next object outside the bucket by query and line, inf where there is none.

        Looked up from the bucket's ends to the next kept place, then, where nothing was there, to the one after twice as
        many, and so on to the line's end."""
        qh = self.qh[open_]
        half = np.array([self.ends[self.walks[i].level] for i in open_])
        out = np.full(qh.shape, np.inf)
        todo, step = np.ones((2, *qh.shape), bool), 1  # above and below
        while todo.any():
            lo, hi = np.full(todo.shape, np.inf), np.full(todo.shape, -np.inf)
            to_end = np.zeros(todo.shape, bool)
            for line, places in enumerate(fences):
                above, below = qh[:, line] + half, qh[:, line] - half
                at = np.searchsorted(places, above, "right") + step - 1
                to_end[0, :, line] = at >= len(places)
                hi[0, :, line] = np.where(at < len(places), places[np.minimum(at, len(places) - 1)] if len(places) else np.inf, np.inf)
                lo[0, :, line] = above - SLACK * (1 + np.abs(above))
                at = np.searchsorted(places, below, "left") - step
                to_end[1, :, line] = at < 0
                lo[1, :, line] = np.where(at >= 0, places[np.maximum(at, 0)] if len(places) else -np.inf, -np.inf)
                hi[1, :, line] = below + SLACK * (1 + np.abs(below))
            lo, hi = np.where(todo, lo, np.inf), np.where(todo, hi, -np.inf)
            found = self.nearest(qh, half, lo.reshape(-1, qh.shape[1]), hi.reshape(-1, qh.shape[1]))
            out = np.minimum(out, found.min(0))
            todo &= ~(np.isfinite(found) | to_end)
            step *= 2
        return out

    def nearest(self, qh: np.ndarray, half: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """(side, query, line): least distance beyond the half width above and below among the entries within the ranges."""
        rows = self.held.slices(lo, hi)
        shared = self.spark.sparkContext.broadcast((qh, half))

        def one(arrow):
            import pyarrow as pa

            qh, half = shared.value
            best: dict[int, np.ndarray] = {}
            for line, proj, _ in by_line(arrow):
                q = qh[:, line]
                up = np.searchsorted(proj, q + half, "right")
                down = np.searchsorted(proj, q - half, "left") - 1
                # the ends themselves are compared as distances
                far = np.full((2, len(q)), np.inf)
                for turn in range(-1, 2):
                    for side, at in ((0, up + turn), (1, down + turn)):
                        inside = (at >= 0) & (at < len(proj))
                        delta = np.abs(np.where(inside, proj[np.clip(at, 0, len(proj) - 1)], np.inf) - q)
                        on_side = np.where(inside, proj[np.clip(at, 0, len(proj) - 1)] > q, False) == (side == 0)
                        far[side] = np.minimum(far[side], np.where(inside & on_side & (delta > half), delta, np.inf))
                best[line] = np.minimum(best.get(line, np.inf), far)
            for line, far in best.items():
                side, q = np.nonzero(np.isfinite(far))
                yield pa.RecordBatch.from_arrays([pa.array(side.astype(np.int32)), pa.array(q.astype(np.int32)), pa.array(np.full(len(q), line, np.int32)), pa.array(far[side, q])], names=["side", "q", "line", "d"])

        got = rows.mapInArrow(one, "side int, q int, line int, d double").groupBy("side", "q", "line").agg(F.min("d").alias("d")).toArrow()
        out = np.full((2, *qh.shape), np.inf)
        out[tuple(got.column(c).to_numpy() for c in ("side", "q", "line"))] = got.column("d").to_numpy()
        return out

    def answers(self) -> list[tuple]:
        """(qid, rank, id, dist, level) of all queries."""
        out = []
        for qid, walk in zip(self.qids.tolist(), self.walks, strict=True):
            last = walk.seen[-1]
            best = sorted((r[3], r[2]) for r in walk.found if r[0] <= last)[: self.k]
            out += [(qid, rank + 1, i, dist, last) for rank, (dist, i) in enumerate(best)]
        return out


def bounds(ascending: np.ndarray, qh: np.ndarray, half: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first place, number) by query and line of the entries at most half a width from the query, compared as distances;
    ascending: a row a line."""
    first, width = np.empty(qh.shape, np.uint16), np.empty(qh.shape, np.uint16)
    last = ascending.shape[1] - 1
    for i, line in enumerate(ascending):
        q = qh[:, i]
        begin, end = np.searchsorted(line, q - half, "left"), np.searchsorted(line, q + half, "right")
        inside = lambda at: np.abs(line[np.clip(at, 0, last)] - q) <= half  # noqa: B023, E731
        for turn in (-1, 1):  # outwards, then inwards, where a sum was rounded
            while True:
                b = (begin > 0) & inside(begin - 1) if turn < 0 else (begin < end) & ~inside(begin)
                e = (end <= last) & inside(end) if turn < 0 else (begin < end) & ~inside(end - 1)
                if not (b.any() or e.any()):
                    break
                begin, end = begin + turn * b, end - turn * e
        first[:, i], width[:, i] = begin, np.maximum(end - begin, 0)
    return first, width


def next_outside(ascending: np.ndarray, qh: np.ndarray, first: np.ndarray, width: np.ndarray) -> np.ndarray:
    """Distance of the next entry on either side of the bucket, by query and line; inf where there is none."""
    out, last = np.empty(qh.shape), ascending.shape[1] - 1
    for i, line in enumerate(ascending):
        below, above = first[:, i].astype(np.int64) - 1, first[:, i].astype(np.int64) + width[:, i]
        away = lambda at, there: np.where(there, np.abs(line[np.clip(at, 0, last)] - qh[:, i]), np.inf)  # noqa: B023, E731
        out[:, i] = np.minimum(away(below, below >= 0), away(above, above <= last))
    return out


def rows_of(qid: int, n: int, ids: np.ndarray, rho: np.ndarray, dist: np.ndarray, away: list[float] | None):
    """A record batch of a query's objects, at least one row; number and distances stand in the first."""
    import pyarrow as pa

    size = max(1, len(ids))
    pad = lambda x: pa.array(x) if len(x) else pa.nulls(1, pa.array(x).type)
    of = lambda x, kind: pa.array([x] + [None] * (size - 1), kind)
    return pa.RecordBatch.from_arrays([pa.array(np.full(size, qid)), pad(ids), pad(rho), pad(dist), of(n, pa.int64()), of(away, pa.list_(pa.float64()))], names=["qid", "id", "key", "dist", "n", "far"])


def pa_table(batches: list):
    import pyarrow as pa

    return pa.Table.from_batches(batches)


def by_line(arrow):
    """(line, projections in ascending order, ids) for the runs of a line in batches of (line, proj, id)."""
    for batch in arrow:
        if not batch.num_rows:
            continue
        line, proj, ids = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(3))
        cuts = np.flatnonzero(np.diff(line)) + 1
        for a, b in zip([0, *cuts], [*cuts, len(line)], strict=True):
            p, i = proj[a:b], ids[a:b]
            if (np.diff(p) < 0).any():
                order = np.argsort(p, kind="stable")
                p, i = p[order], i[order]
            yield int(line[a]), p, i


def rounds(held: AnchoredIndex, queries: DataFrame, k: int, schedule: str = "skip", skip_stat: str = "median", stop: str = "mid_round") -> list[Rounds]:
    """The finished searches, a block of queries each."""
    if held.manifest["layout"] != "long":
        raise ValueError("rounds read the lists of a long layout")
    if held.params.kind != "anchored":
        raise ValueError("the lists hold projections, not pre-cut buckets")
    out, live = [], None
    try:
        for qids, qx in query_blocks(queries):
            out.append(Rounds(held, qids, qx, k, schedule, skip_stat, stop))
            out[-1].live = live
            out[-1].run()
            live = out[-1].live
            if out[-1].counts is not None:
                out[-1].counts.discard()
    finally:
        if hasattr(live, "discard"):
            live.discard()
    return out


def live_vectors(held: AnchoredIndex) -> DataFrame:
    """(id, vec) of the objects that count. Deltas and tombstones are joined once a search, not once a round, and the rows
    dealt out evenly, as what the joins leave lies in a few tasks."""
    rows = held.objects().select("id", "vec")
    if held.changes() is None:
        return rows
    return written(rows.repartition(4 * held.spark.sparkContext.defaultParallelism, "id"), "live-vectors")


def knn_from_lists(held: AnchoredIndex, queries: DataFrame, k: int, schedule: str = "skip", skip_stat: str = "median", stop: str = "mid_round") -> DataFrame:
    """(qid, rank, id, dist, level), as by search.knn_approx."""
    rows = [r for done in rounds(held, queries, k, schedule, skip_stat, stop) for r in done.answers()]
    return held.spark.createDataFrame(rows, "qid long, rank int, id long, dist double, level int")


def knn_rounds(objects: DataFrame, queries: DataFrame, k: int, params: Params, schedule: str = "skip", stat: str = "median", stop: str = "mid_round", seed: int = 42) -> DataFrame:
    """The same for objects without an index: lists are written for this search alone."""
    held = AnchoredIndex.build(objects, scratch(objects.sparkSession, "lists"), params, "long", seed)
    try:
        return knn_from_lists(held, queries, k, schedule, stat, stop)
    finally:
        held.drop()
