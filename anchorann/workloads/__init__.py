"""The experiments re-expressed: corpora, sweeps and reports (ratio, recall, pages, bytes, seconds)."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import index, metrics, search, sources, vectors
from ..baselines import fixed_grid, linear, zforest
from ..functions import level_in
from ..lines import draw_lines
from ..params import Params, auto_width_anchored, auto_width_static, base_size, forest_size, index_bytes, scan_pages, sensitivity
from ..session import scratch, written

QUERIES: dict = {}
TWINS: dict = {}
#: name: dimension, base radius, page
CORPORA = {"S1": (64, 0.1, 4096), "S2": (50, 1.0, 4096), "S3": (512, 1.0, 8192), "S4": (4096, 1.0, 65536), "S5": (5, 0.01, 4096)}
MEASURES = "corpus string, method string, c double, k int, w double, m int, l int, ratio double, recall double, find_pages double, verify_pages double, scan_pages long, index_bytes long, cap_share double, seconds double"


def query(twin: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if twin is not None:
            TWINS[f.__name__] = twin
        return f

    return add


def corpus(spark: SparkSession, sf_dir: str, name: str, whole: bool = False) -> DataFrame:
    """(id, vec) of one of the stand-in sets. whole: documents without a label stay in S4."""
    if name == "S1":
        return vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings"))
    if name == "S5":
        rows = sources.load(spark, sf_dir, "lineitem").withColumn("days", F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")))
        rows = rows.withColumn("id", F.xxhash64(*rows.columns)).dropDuplicates(["id"])
        return vectors.numeric_features(rows, "id", ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "days"])
    docs = sources.load(spark, sf_dir, "documents")
    if name == "S4" and not whole:  # records with missing values go, as do repeated texts
        docs = docs.join(sources.load(spark, sf_dir, "labels"), "doc_id", "left_semi")
    rows = vectors.hashed_text(docs.groupBy("text").agg(F.min("doc_id").alias("doc_id")), "doc_id", "text", 4096 if name == "S4" else 512)
    return vectors.top_variance(rows, 50)[0] if name == "S2" else rows


#: Objects asked for in the sweeps over k, and queries of an experiment.
KS, ASKED = [1, *range(10, 101, 10)], 100


class Run:
    """One corpus with held-out queries and exact neighbours, measured method by method."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, q: int = ASKED, most_k: int = max(KS), whole: bool = False) -> None:
        self.spark, self.name, self.most_k = spark, name, most_k
        self.dims, self.r0, self.page = CORPORA[name]
        group = max(1, vectors.AT_ONCE // (8 * self.dims))
        if name == "S2":  # the texts' vectors serve twice: the dimensions are chosen first
            texts = written(corpus(spark, sf_dir, "S3"), "texts", max(1, vectors.AT_ONCE // (8 * CORPORA["S3"][0])))
            rows = written(vectors.top_variance(texts, self.dims)[0], "corpus", group)
            texts.discard()
        else:
            rows = written(corpus(spark, sf_dir, name, whole), "corpus", group)
        o, queries = sources.split_queries(rows, q)
        self.o, self.q = written(o, "objects", group), written(queries, "queries", group)
        rows.discard()
        self.n = self.o.count()
        self.truth = written(linear.knn_exact(self.o, self.q, most_k), "truth")
        search.knn_approx(self.o, self.q.limit(1), 1, self.params("anchored")).collect()  # workers are up before times are taken

    def params(self, kind: str, c: float = 2.0, w: float | None = None) -> Params:
        return (Params.anchored if kind == "anchored" else Params.static)(self.n, c, w=w, r0=self.r0)

    def measure(self, method: str, ks: list[int] = (10,), c: float = 2.0, params: Params | None = None) -> list[tuple]:
        """One row for each k. One pass over the objects serves all; its time counts in each row, warm, over the queries."""
        ks = list(ks)
        if method == "forest":
            trees = forest_size(self.n, self.dims, self.page)
            start = time.perf_counter()
            rows = written(zforest.candidates_each(self.o, self.q, ks, trees, None, 12, 4.0, None, self.r0, self.page, 42), "candidates")
            rank = F.row_number().over(Window.partitionBy("k", "qid").orderBy("dist", "id"))
            found = written(rows.withColumn("rank", rank).where("rank <= k").select("k", "qid", "rank", "id", "dist"), "answers")
            seconds = time.perf_counter() - start
            w, m, l, caps = 4.0, trees, 0, dict.fromkeys(ks, 0.0)  # noqa: E741
            size = trees * self.n * (4 * self.dims + 12)
            per_page = self.page // (4 * self.dims + 12) or 1
            # the leaves hold the coordinates; each cursor begins with a page of its own
            seen = rows.groupBy("k", "qid").count().groupBy("k").agg(F.avg("count").alias("n"))
            pages = {r["k"]: (max(1.0, r["n"] / per_page) + 2 * trees, 0.0) for r in seen.collect()}
        else:
            p = params or self.params(method, c)
            schedule = "skip" if p.kind == "anchored" else "static"
            start = time.perf_counter()
            rows = written(search.resolve_each(search.arrivals(self.o, self.q, p, max(ks)), p, ks, schedule=schedule), "resolved")
            found = written(search.answer_each(rows), "answers")
            seconds = time.perf_counter() - start
            w, m, l, caps = p.w, p.m, p.l, {k: p.cap(k) / max(1, self.n) for k in ks}  # noqa: E741
            size = index_bytes(self.n, m, self.page)
            cost = metrics.page_cost_each(self.o, self.q, rows, p, self.dims, self.page).groupBy("k").agg(F.avg("find_pages").alias("f"), F.avg("verify_pages").alias("v"))
            pages = {r["k"]: (float(r["f"]), float(r["v"])) for r in cost.collect()}
        accuracy = {r["k"]: (r["ratio"], r["recall"]) for r in metrics.accuracy_each(found, self.truth, ks).collect()}
        rows.discard()
        found.discard()
        scan = scan_pages(self.n, self.dims, self.page)
        return [(self.name, method, float(c), k, float(w), int(m), int(l), *accuracy.get(k, (None, None)), *pages.get(k, (None, None)), scan, int(size), float(caps[k]), seconds / max(1, self.q.count())) for k in ks]

    def frame(self, rows: list[tuple]) -> DataFrame:
        return self.spark.createDataFrame(rows, MEASURES)


def sweep(run: Run, cases: list[dict]) -> DataFrame:
    return run.frame([row for case in cases for row in run.measure(**case)])


def over(spark, sf_dir, names: list[str], cases, whole: bool = False) -> DataFrame:
    """The sweeps of several corpora; cases: from a run to its cases."""
    out = []
    for name in names:
        run = Run(spark, sf_dir, name, whole=whole)
        out.append(sweep(run, cases(run)))
    return reduce(DataFrame.unionByName, out)


#: Objects of a corpus, as SQL on the tables.
WORDS = "len(list_filter(string_split_regex(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')) > 0"
SIZES = f"""(SELECT 'S1' AS corpus, count(*) AS n, 64 AS d, 4096 AS page FROM embeddings
UNION ALL SELECT 'S2', count(DISTINCT text), 50, 4096 FROM documents WHERE {WORDS}
UNION ALL SELECT 'S3', count(DISTINCT text), 512, 8192 FROM documents WHERE {WORDS}
UNION ALL SELECT 'S4', count(DISTINCT text), 4096, 65536 FROM documents WHERE {WORDS} AND doc_id IN (SELECT doc_id FROM labels)
UNION ALL SELECT 'S5', count(*), 5, 4096 FROM (SELECT DISTINCT * FROM lineitem) WHERE l_quantity + l_extendedprice + l_discount + l_tax IS NOT NULL AND l_shipdate IS NOT NULL)"""


def lines_sql(kind: str, w: float, n: str = "n") -> str:
    """Number of lines for n objects at c = 2 and an error of 1 / e."""
    _, p1, p2 = sensitivity(kind, 2, w)
    return f"ceil(power(sqrt(ln(2 / least(0.999, 100.0::DOUBLE / {n}))) + 1, 2) / {2 * (p1 - p2) ** 2!r})::INTEGER"


def bytes_sql(m: str) -> str:
    return f"({m} * ceil(n / floor(page / 12.0))::BIGINT * page)::BIGINT"


def size_twin(kind: str, widths: list[float]) -> str:
    each = " UNION ALL ".join(f"SELECT corpus, {w!r}::DOUBLE AS w, n, page, {lines_sql(kind, w)} AS m FROM {SIZES}" for w in widths)
    return f"SELECT corpus, w, n, m, {bytes_sql('m')} AS index_bytes FROM ({each})"


ANCHORED_WIDTHS, GRID_WIDTHS = [1.0, 2.0, 2.719, 3.0, 4.0], [1.0, 2.0, 2.184, 3.0, 4.0]


@query(size_twin("anchored", ANCHORED_WIDTHS))
def w3_index_size_by_width(spark, sf_dir):
    return size_by_width(spark, sf_dir, "anchored", ANCHORED_WIDTHS)


@query(size_twin("static", GRID_WIDTHS))
def w4_grid_size_by_width(spark, sf_dir):
    return size_by_width(spark, sf_dir, "static", GRID_WIDTHS)


def size_by_width(spark, sf_dir, kind: str, widths: list[float]) -> DataFrame:
    rows = []
    for name, (_, _, page) in CORPORA.items():
        n = corpus(spark, sf_dir, name).count()
        for w in widths:
            _, p1, p2 = sensitivity(kind, 2, w)
            m = base_size(p1, p2, min(0.999, 100 / n), 0.36787944117144233)
            rows.append((name, w, n, m, index_bytes(n, m, page)))
    return spark.createDataFrame(rows, "corpus string, w double, n long, m int, index_bytes long")


@query()
def w5_quality_by_width(spark, sf_dir):
    def cases(run):
        return [{"method": kind, "params": run.params(kind, w=w)} for kind, widths in (("anchored", ANCHORED_WIDTHS), ("static", GRID_WIDTHS)) for w in widths]

    return over(spark, sf_dir, ["S1", "S2"], cases)


TREES = "ceil(sqrt(d * n / (page / 4.0)))::INTEGER"


@query(
    f"""SELECT corpus, 'forest' AS method, {TREES} AS tables, ({TREES} * n * (4 * d + 12))::BIGINT AS index_bytes FROM {SIZES}
UNION ALL SELECT corpus, 'static', m, {bytes_sql("m")} FROM (SELECT *, {lines_sql("static", auto_width_static(2))} AS m FROM {SIZES})
UNION ALL SELECT corpus, 'anchored', m, {bytes_sql("m")} FROM (SELECT *, {lines_sql("anchored", auto_width_anchored(2))} AS m FROM {SIZES})"""
)
def w6_table_sizes(spark, sf_dir):
    rows = []
    for name, (d, _, page) in CORPORA.items():
        n = corpus(spark, sf_dir, name).count()
        trees = forest_size(n, d, page)
        rows.append((name, "forest", trees, trees * n * (4 * d + 12)))
        for kind, w in (("static", auto_width_static(2)), ("anchored", None)):
            p = Params.derive(kind, n, 2, w) if w else Params.anchored(n, 2)
            rows.append((name, kind, p.m, index_bytes(n, p.m, page)))
    return spark.createDataFrame(rows, "corpus string, method string, tables int, index_bytes long")


#: Bytes, before compression, of the sorted tables that the experiment on indexing writes at a time.
AT_A_TIME = 1 << 28
#: Whether Spark deletes a job's shuffle files at its end.
CLEANED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def in_parts(tables: int, n: int, entry: int) -> list[range]:
    """The numbers of the tables, of n entries of so many bytes each, that are written together."""
    step = max(1, AT_A_TIME // max(1, n * entry))
    return [range(i, min(i + step, tables)) for i in range(0, tables, step)]


@query()
def w7_indexing_time(spark, sf_dir):
    """Seconds to write, and bytes of, each method's sorted tables. All are written, AT_A_TIME of them together, and deleted
    once measured, as together they take a hundred times the space of the objects."""
    rows, kept = [], spark.conf.get(CLEANED, None)
    spark.conf.set(CLEANED, "true")
    for name in ("S1", "S2", "S3", "S5"):
        dims, r0, page = CORPORA[name]
        o = written(corpus(spark, sf_dir, name), "corpus")
        n = o.count()
        p, g = Params.anchored(n, 2, r0=r0), Params.static(n, 2, r0=r0)
        lines = draw_lines(p.m, dims)
        forest = zforest.Forest(dims, forest_size(n, dims, page), r0=r0)
        some = zforest.border_vectors(o)
        builds = {
            "anchored": (in_parts(p.m, n, 20), lambda path, own, o=o, lines=lines: index.write_lists(index.project(o, lines[own.start : own.stop]), path, len(own))),
            "static": (in_parts(g.m, n, 20), lambda path, own, o=o, g=g: fixed_grid.bucket_ids(o, g, own=own).repartitionByRange(len(own), "line", "bid").sortWithinPartitions("line", "bid").write.parquet(path)),
            "forest": (in_parts(forest.trees, n, 8 * dims + 60), lambda path, own, o=o, forest=forest, some=some: zforest.write_trees(o, forest, path, own, some)),
        }
        for method, (parts, build) in builds.items():
            seconds = size = 0
            for own in parts:
                path = scratch(spark, "index")
                _, s = metrics.timed(lambda: build(path, own))  # noqa: B023
                seconds, size = seconds + s, size + metrics.index_size(spark, path)
                metrics.delete(spark, path)
            rows.append((name, method, n, parts[-1].stop, float(seconds), size))
        o.discard()
    if kept is None:
        spark.conf.unset(CLEANED)
    else:
        spark.conf.set(CLEANED, kept)
    return spark.createDataFrame(rows, "corpus string, method string, n long, tables int, seconds double, bytes long")


@query()
def w8_measures_by_k(spark, sf_dir):
    """Ratio, pages and time against k on four corpora (three experiments share the sweep)."""
    return over(spark, sf_dir, ["S1", "S2", "S3", "S4"], lambda run: [{"method": m, "ks": KS} for m in ("anchored", "static", "forest")])


@query()
def w11_measures_by_c(spark, sf_dir):
    return over(spark, sf_dir, ["S2", "S4"], lambda run: [{"method": "anchored", "c": c, "ks": KS, "params": run.params("anchored", c)} for c in (1.5, 2.0, 2.5, 3.0)])


@query()
def w12_equal_sizes(spark, sf_dir):
    """Either method with its own lines and threshold and with the other's."""

    def cases(run):
        a, g = run.params("anchored"), run.params("static")
        return [{"method": m, "ks": KS, "params": p} for m, p in (("anchored", a), ("static", g.borrowed(a)), ("anchored", a.borrowed(g)), ("static", g))]

    return over(spark, sf_dir, ["S2", "S4"], cases)


@query()
def w13_query_set_sizes(spark, sf_dir):
    return reduce(DataFrame.unionByName, [sweep(Run(spark, sf_dir, "S1", q, 10), [{"method": m} for m in ("anchored", "static")]).withColumn("queries", F.lit(q)) for q in (50, 100, 200)])


@query(f"SELECT corpus, n, ceil(n / floor(page / (4.0 * d)))::BIGINT AS pages FROM {SIZES}")
def w14_scan_pages(spark, sf_dir):
    rows = [(name, n := corpus(spark, sf_dir, name).count(), scan_pages(n, d, page)) for name, (d, _, page) in CORPORA.items()]
    return spark.createDataFrame(rows, "corpus string, n long, pages long")


@query()
def w15_dimensions(spark, sf_dir):
    """The same documents in 50, 512 and 4,096 dimensions."""
    return over(spark, sf_dir, ["S2", "S3", "S4"], lambda run: [{"method": m} for m in ("anchored", "static", "forest")], whole=True)


#: A small first radius, so that the search has levels to skip.
SKIP_R0 = 1e-4


@query()
def w16_skip_example(spark, sf_dir):
    """Vector 0 asks all others on two lines: the levels that the skip rule and the static one visit until ten objects are
    frequent, and how many are so far."""
    rows = vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings"))
    q = rows.where("id = 0").first()
    params = Params("anchored", 0, 2.0, 2.0, 2, 2, 1.0, 0.5, 0.3, SKIP_R0)
    kernel = search.Kernel(params, len(q["vec"]))
    level = [F.least(level_in(F.abs(F.col("proj")[i] - F.lit(float(x))), list(kernel.halves)), F.lit(search.LAST)) for i, x in enumerate(kernel.project(np.array([q["vec"]]))[0])]
    each = index.project(rows.where("id <> 0"), kernel.lines).select(F.greatest(*level).alias("a"), *[F.call_function("shiftleft", F.lit(1).cast("long"), x).alias(f"bit{i}") for i, x in enumerate(level)])
    found = each.groupBy("a").agg(F.count("*").alias("n"), *[F.expr(f"bit_or(bit{i})").alias(f"bits{i}") for i in (0, 1)]).collect()  # a row a level
    bits = [int(np.bitwise_or.reduce([r[f"bits{i}"] for r in found])) for i in (0, 1)]
    upto = lambda j: sum(r["n"] for r in found if r["a"] <= j)
    stop = next((j for j in range(search.LAST + 1) if upto(j) >= 10), max(r["a"] for r in found))
    out = [(s, j, upto(j)) for s in ("static", "skip") for j in search.visited_levels(bits, stop, s)]
    return spark.createDataFrame(out, "schedule string, level int, frequent long")


@query()
def rollup_report(spark, sf_dir):
    """Means by method, c and k with all subtotals."""
    run = Run(spark, sf_dir, "S1", most_k=10)
    rows = sweep(run, [{"method": "anchored", "c": c, "ks": [1, 10], "params": run.params("anchored", c)} for c in (1.5, 2.0)])
    return rows.rollup("method", "c", "k").agg(F.avg("ratio").alias("ratio"), F.avg("recall").alias("recall"))
