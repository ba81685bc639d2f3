"""The stored index: sorted projections by line, with updates; buckets and rings as range filters.

long layout: a list (line, proj, id) in that order, cut into ranges, so that the files' and row groups' limits do
what the upper levels of a tree do; vectors apart, in the order of their ids. Some places of each line, FENCES of
them, are kept with the manifest: they bound the look-up of a line's next object and tell how full buckets are.
wide layout: vectors with all their projections. Parts written later (deltas, tombstones) carry a growing number; of
an id the newest part counts. One writer at a time."""

from __future__ import annotations

import json
import re
import sys
import uuid
from dataclasses import asdict
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .lines import draw_lines
from .params import Params

#: Places of a line that are kept with the manifest.
FENCES = 1_024
#: Ranges of a line, and of ids, that one filter asks for; nearer ones are joined.
RANGES, ID_RANGES = 4, 64
LARGEST = sys.float_info.max
#: Comparisons of numbers that cost as much as a row shuffled.
SHUFFLED = 20
#: Bytes of a row group of a list.
LIST_GROUP = 8 << 20


def project(objects: DataFrame, lines: np.ndarray) -> DataFrame:
    """(id, vec, proj): projections on all lines, one matrix product a batch."""

    def one(arrow):
        import pyarrow as pa

        for batch in arrow:
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, lines.shape[1])
            h = x @ lines.T
            offsets = pa.array(np.arange(0, h.size + 1, len(lines)), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.ListArray.from_arrays(offsets, pa.array(h.ravel()))], names=["id", "vec", "proj"])

    return objects.select(F.col("id").cast("long"), F.col("vec").cast("array<double>")).mapInArrow(one, "id long, vec array<double>, proj array<double>")


def long_rows(projected: DataFrame) -> DataFrame:
    return projected.select("id", F.posexplode("proj").alias("line", "proj"))


def write_lists(projected: DataFrame, path: str, files: int) -> None:
    """The sorted lists (line, proj, id) of all lines that rows of project have."""
    ordered = long_rows(projected).repartitionByRange(files, "line", "proj").sortWithinPartitions("line", "proj", "id")
    ordered.write.option("parquet.block.size", LIST_GROUP).parquet(path)


def anchor_bucket(index: DataFrame, line: int, q: float, w: float, radius: float) -> DataFrame:
    """Objects of one line within w * radius / 2 of q, ends included: a filter that reaches the files."""
    half = w * radius / 2
    return index.where((F.col("line") == line) & F.col("proj").between(q - half, q + half))


def bucket_ring(index: DataFrame, line: int, q: float, w: float, radius_from: float, radius_to: float) -> DataFrame:
    """What the bucket at radius_to adds to the one at radius_from: one half-ring on either side."""
    a, b = w * radius_from / 2, w * radius_to / 2
    left = (F.col("proj") >= q - b) & (F.col("proj") < q - a)
    right = (F.col("proj") > q + a) & (F.col("proj") <= q + b)
    return index.where((F.col("line") == line) & (left | right))


def collision_counts(index: DataFrame, queries: DataFrame, w: float, radius: float) -> DataFrame:
    """(qid, id, n) from long rows of objects and queries, as a binned range join by line."""
    from .operators import range_join

    half = w * radius / 2
    q = queries.select(F.col("id").alias("qid"), "line", (F.col("proj") - half).alias("lo"), (F.col("proj") + half).alias("hi"))
    return range_join(index.select("id", "line", "proj"), q, "proj", "lo", "hi", 2 * half, ["line"]).groupBy("qid", "id").agg(F.count("*").alias("n"))


def counted_pairs(objects: DataFrame, queries: DataFrame, ask, held, meets, least: int = 1) -> DataFrame:
    """(qid, id, n): on how many lines object and query meet, for pairs that do on `least` lines.

    An object's places on all lines come with it, so lines are counted where the object is and no meeting is shuffled.
    ask and held: from vectors (a row each) to places on the lines; meets: from places (line, object) and one query's
    to whether they meet."""
    from .search import ROWS, as_matrix, plain, query_blocks, rows_true

    out = None
    for qids, qx in query_blocks(queries):
        shared = objects.sparkSession.sparkContext.broadcast((qids, ask(qx)))

        def one(arrow, shared=shared, dims=qx.shape[1]):
            import pyarrow as pa

            qids, qh = shared.value
            for batch in arrow:
                for i in range(0, batch.num_rows, ROWS):
                    part = batch.slice(i, ROWS)
                    ids, h = part.column(0).to_numpy(), held(as_matrix(part.column(1), dims))
                    for q, x in zip(qids, qh, strict=True):
                        n = rows_true(meets(h, x))
                        at = np.flatnonzero(n >= least)
                        if len(at):
                            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), q)), pa.array(ids[at]), pa.array(n[at].astype(np.int64))], names=["qid", "id", "n"])

        some = plain(objects).mapInArrow(one, "qid long, id long, n long")
        out = some if out is None else out.unionByName(some)
    return objects.sparkSession.createDataFrame([], "qid long, id long, n long") if out is None else out


def collisions(objects: DataFrame, queries: DataFrame, lines: np.ndarray, w: float, radius: float, least: int = 1) -> DataFrame:
    """As collision_counts, from (id, vec)."""
    half, turned = w * radius / 2, np.ascontiguousarray(lines.T)
    return counted_pairs(objects, queries, lambda x: x @ turned, lambda x: np.ascontiguousarray((x @ turned).T), lambda h, q: np.abs(h - q[:, None]) <= half, least)


def joined_ranges(lo: np.ndarray, hi: np.ndarray, most: int) -> list[tuple[float, float]]:
    """At most `most` ranges that take in all of the given ones: those with the smallest gaps between them are joined."""
    order = np.argsort(lo, kind="stable")
    lo, hi = lo[order], np.maximum.accumulate(hi[order])
    gaps = lo[1:] - hi[:-1]
    cuts = np.flatnonzero(gaps > 0)
    if len(cuts) >= most:
        cuts = np.sort(cuts[np.argsort(-gaps[cuts], kind="stable")[: most - 1]])
    begins, ends = np.concatenate([[0], cuts + 1]), np.concatenate([cuts, [len(lo) - 1]])
    return [(lo[b].item(), hi[e].item()) for b, e in zip(begins, ends, strict=True)]


def between(column: str, ranges: list[tuple]) -> str:
    """SQL condition that the column lies in one of the ranges; of floats, whole numbers or texts."""

    def literal(x) -> str:
        if isinstance(x, str):
            return f"'{x}'"
        # infinite ends: the largest doubles
        return f"{min(max(x, -LARGEST), LARGEST)!r}D" if isinstance(x, float) else f"{x}L"

    return "(" + " OR ".join(f"{column} BETWEEN {literal(a)} AND {literal(b)}" for a, b in ranges) + ")"


def any_of(conditions: list[str]) -> F.Column:
    return F.expr(" OR ".join(conditions) or "false")


def frequent(counts: DataFrame, l: int) -> DataFrame:  # noqa: E741
    return counts.where(F.col("n") >= l)


class AnchoredIndex:
    """A stored index: vectors with projections (wide) or sorted lists by line (long), deltas and tombstones."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        self.manifest = json.loads(spark.read.text(f"{self.path}/manifest", wholetext=True).first()[0])
        self.params = Params(**self.manifest["params"])
        self.lines = draw_lines(self.params.m, self.manifest["dims"], self.manifest["seed"])

    @classmethod
    def build(cls, objects: DataFrame, path: str, params: Params, layout: str = "wide", seed: int = 42, files_per_line: int = 1) -> AnchoredIndex:
        """objects: (id, vec) with ids that don't repeat."""
        spark, first = objects.sparkSession, objects.first()
        dims = len(first["vec"]) if first else 1
        lines = draw_lines(params.m, dims, seed)
        projected = project(objects, lines)
        if layout == "wide":
            projected.write.parquet(f"{path}/wide/base")
        else:
            # by id, so that candidates are looked up in a few row groups
            projected.select("id", "vec").repartitionByRange("id").sortWithinPartitions("id").write.parquet(f"{path}/wide/base")
            write_lists(projected, f"{path}/long/base", params.m * files_per_line)
            steps = F.array(*[F.lit(i / FENCES) for i in range(FENCES + 1)])
            fences = spark.read.parquet(f"{path}/long/base").groupBy("line").agg(F.count("*").alias("n"), F.array_distinct(F.percentile_approx("proj", steps, 8 * FENCES)).alias("places"))
            fences.coalesce(1).write.parquet(f"{path}/fences")
        manifest = {"params": asdict(params), "dims": dims, "seed": seed, "layout": layout, "n": spark.read.parquet(f"{path}/wide/base").count()}
        cls.put(spark, path, manifest)
        return cls(spark, path)

    @staticmethod
    def put(spark: SparkSession, path: str, manifest: dict) -> None:
        spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    # parts ------------------------------------------------------------------------------------------
    def parts(self, folder: str) -> dict[str, int]:
        """Names of the parts of a folder that came after the base, and their numbers."""
        p = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{folder}")
        fs = p.getFileSystem(self.spark._jsc.hadoopConfiguration())
        found = [f.getPath().getName() for f in fs.listStatus(p)] if fs.exists(p) else []
        return {m[2]: int(m[1]) for m in (re.fullmatch(r"(\d{9})-(.*)", name) for name in found) if m}

    def number(self, name: str, folder: str) -> int:
        """The number of a new part; a part of that name keeps its own, so that it replaces itself, even one half written."""
        known = {f: self.parts(f) for f in ("wide", "long", "tombstones")}
        own = [known[f][name] for f in ("wide", "long") if name in known[f]] if folder == "wide" else [n for m, n in known[folder].items() if m == name]
        return own[0] if own else 1 + max([0, *(n for f in known.values() for n in f.values())])

    def read(self, folder: str, parts: dict[str, int]) -> DataFrame:
        return self.spark.read.parquet(*[f"{self.path}/{folder}/{n:09d}-{name}" for name, n in parts.items()])

    def changes(self) -> DataFrame | None:
        """(id, seq, live): for every id in a later part, the newest one's number and whether it has the object."""
        late, gone = self.parts("wide"), self.parts("tombstones")
        rows = [self.read(f, p).select("id", "seq", F.lit(live).alias("live")) for f, p, live in (("wide", late, True), ("tombstones", gone, False)) if p]
        if not rows:
            return None
        return reduce(DataFrame.unionByName, rows).groupBy("id").agg(F.max("seq").alias("seq"), F.max_by("live", "seq").alias("live"))

    def current(self, folder: str, where=None) -> DataFrame:
        """The rows of a folder's base and later parts that count. where: a condition for all of them, for the files."""
        keep = (lambda df: df if where is None else df.where(where))
        base, changes = keep(self.spark.read.parquet(f"{self.path}/{folder}/base")), self.changes()
        if changes is None:
            return base
        rows = base.join(changes, "id", "left_anti")
        if late := self.parts(folder):
            newest = changes.where("live").select("id", "seq")
            rows = rows.unionByName(keep(self.read(folder, late)).join(newest, ["id", "seq"], "left_semi").drop("seq"))
        return rows

    def objects(self) -> DataFrame:
        """(id, vec, ...) without deleted ones; of repeated ids the last one written counts."""
        return self.current("wide")

    def long(self, where=None) -> DataFrame:
        """(line, proj, id) of the objects that count; where: a condition that reaches the files of a long layout."""
        if self.manifest["layout"] == "long":
            return self.current("long", where).select("line", "proj", "id")
        rows = long_rows(self.objects()).select("line", "proj", "id")
        return rows if where is None else rows.where(where)

    def append(self, objects: DataFrame, name: str | None = None) -> None:
        """New objects, or new vectors of known ones, as a delta; of an id repeated in it the greatest vector counts. A
        delta of the same name replaces itself (replays change nothing)."""
        name = name or uuid.uuid4().hex
        seq = self.number(name, "wide")
        once = objects.groupBy(F.col("id").cast("long").alias("id")).agg(F.max(F.col("vec").cast("array<double>")).alias("vec"))
        projected = project(once, self.lines).withColumn("seq", F.lit(seq).cast("long"))
        part = f"{seq:09d}-{name}"
        if self.manifest["layout"] == "wide":
            projected.write.mode("overwrite").parquet(f"{self.path}/wide/{part}")
        else:
            lists = projected.select("id", F.posexplode("proj").alias("line", "proj"), "seq")
            lists.sortWithinPartitions("line", "proj", "id").write.mode("overwrite").parquet(f"{self.path}/long/{part}")
            # last, as its name makes the delta count
            projected.select("id", "vec", "seq").write.mode("overwrite").parquet(f"{self.path}/wide/{part}")

    def delete(self, ids: DataFrame, name: str | None = None) -> None:
        """Objects that are there so far; one that is appended later counts again."""
        name = name or uuid.uuid4().hex
        seq = self.number(name, "tombstones")
        ids.select(F.col("id").cast("long"), F.lit(seq).cast("long").alias("seq")).write.mode("overwrite").parquet(f"{self.path}/tombstones/{seq:09d}-{name}")

    def drop(self) -> None:
        p = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)

    def count(self) -> int:
        return self.manifest["n"] if self.changes() is None else self.objects().count()

    def needs_refresh(self) -> bool:
        """Whether the number of objects has doubled, so that m and l should be derived anew."""
        return self.count() >= 2 * self.manifest["n"]

    def compact(self, path: str, refresh: bool = True) -> AnchoredIndex:
        """The live objects as a new index; with new parameters if asked (more lines are drawn, old ones stay)."""
        rows = self.objects().select("id", "vec")
        params = self.params
        if refresh:
            params = Params.derive(params.kind, self.count(), params.c, params.w, params.delta, r0=params.r0)
        return AnchoredIndex.build(rows, path, params, self.manifest["layout"], self.manifest["seed"])

    # look-ups in the lists --------------------------------------------------------------------------
    def fences(self) -> list[np.ndarray]:
        """Some places of each line, ascending; first and last object of the base included."""
        rows = self.spark.read.parquet(f"{self.path}/fences").collect()  # m rows of FENCES numbers
        out = [np.zeros(0)] * self.params.m
        for r in rows:
            out[r["line"]] = np.asarray(r["places"])
        return out

    def slices(self, lo: np.ndarray, hi: np.ndarray) -> DataFrame:
        """List entries within ranges of each line (arrays of a row a range and a column a line; empty where lo > hi).

        A line's ranges are joined to at most RANGES, whose bounds reach the files; more may be read than was asked."""
        conditions = []
        for i in range(lo.shape[1]):
            some = lo[:, i] <= hi[:, i]
            if some.any():
                ranges = joined_ranges(lo[some, i], hi[some, i], RANGES)
                conditions.append(f"line = {i} AND {between('proj', ranges)}")
        return self.long(any_of(conditions))

    def vectors(self, ids: np.ndarray) -> DataFrame:
        """(id, vec) of the objects with ids in the ranges that the given ones make; join with the ids themselves."""
        if not len(ids):
            return self.objects().select("id", "vec").where("false")
        ids = np.unique(ids)
        return self.current("wide", any_of([between("id", joined_ranges(ids, ids, ID_RANGES))])).select("id", "vec")

    # searches ---------------------------------------------------------------------------------------
    def knn_approx(self, queries: DataFrame, k: int, engine: str = "auto", **more) -> DataFrame:
        """As search.knn_approx. engine: rounds (buckets and rings of the lists), onepass (all vectors), or auto."""
        from .rounds import knn_from_lists
        from .search import knn_approx

        if engine == "auto":
            engine = self.choose_engine(queries, k) if not set(more) - {"schedule", "skip_stat", "stop"} else "onepass"
        if engine == "rounds":
            return knn_from_lists(self, queries, k, **more)
        return knn_approx(self.objects(), queries, k, self.params, seed=self.manifest["seed"], engine=engine, **more)

    def decide(self, queries: DataFrame, radius: float) -> DataFrame:
        from .search import decide_rc_nn

        return decide_rc_nn(self.objects(), queries, radius, self.params, self.manifest["seed"])

    def line_statistics(self) -> DataFrame:
        """(line, n, min, max, sketch): a KLL sketch of each line's projections."""
        return self.long().groupBy("line").agg(F.count("*").alias("n"), F.min("proj").alias("min"), F.max("proj").alias("max"), F.kll_sketch_agg_double("proj").alias("sketch"))

    def bucket_shares(self, queries: DataFrame, radii: list[float]) -> list[float]:
        """Mean share of a line's objects in the queries' buckets at each radius, as the kept places tell."""
        from .search import query_blocks

        blocks, fences = query_blocks(queries), self.fences()
        if not blocks:
            return [0.0] * len(radii)
        qh = np.concatenate([qx for _, qx in blocks]) @ self.lines.T
        share = lambda places, x, side: np.searchsorted(places, x, side) / max(1, len(places))
        out = []
        for radius in radii:
            half = self.params.w * radius / 2
            out.append(float(np.mean([share(p, qh[:, i] + half, "right") - share(p, qh[:, i] - half, "left") for i, p in enumerate(fences)])))
        return out

    def bucket_share(self, queries: DataFrame, radius: float) -> float:
        return self.bucket_shares(queries, [radius])[0]

    def choose_engine(self, queries: DataFrame, k: int = 1) -> str:
        """rounds if the buckets that a search can't do without hold so small a share of the lists that counting their entries
        is cheaper than a pass over the vectors: those of the level at which as many objects as the cap lie in one, and of the next.

        An entry that is counted for a query is a row shuffled; in a pass it is one of the comparisons of numbers, SHUFFLED
        times as many of which cost as much; the pass also reads the vectors."""
        if self.manifest["layout"] != "long":
            return "onepass"
        p = self.params
        shares = self.bucket_shares(queries, [p.r0 * p.c**j for j in range(64)])
        level = next((j for j, s in enumerate(shares) if s * self.manifest["n"] >= p.cap(k)), 63)
        counted = queries.count() * p.m
        return "rounds" if shares[min(63, level + 1)] * counted * SHUFFLED < counted + self.manifest["dims"] else "onepass"
