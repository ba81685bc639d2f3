"""Searches, their steps and their baselines on the embeddings table."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import index, lines, metrics, search, sources, vectors
from ..baselines import compound, fixed_grid, linear, zforest
from ..params import (
    Params,
    auto_width_anchored,
    auto_width_static,
    forest_size,
    gap,
    index_bytes,
    scan_pages,
    sensitivity,
)
from ..session import scratch, written
from . import twins

R0 = 0.1
QUERIES: dict = {}
TWINS: dict = {}


def query(twin: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if twin is not None:
            TWINS[f.__name__] = twin
        return f

    return add


def s1(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Every vector with an id divisible by 20 asks all others."""
    return sources.split_every(vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings")))


def tidy(df: DataFrame) -> DataFrame:
    return df.withColumn("dist", F.round("dist", 4))


def grid(values: list, name: str, cast: str) -> str:
    return "(SELECT unnest([" + ", ".join(map(str, values)) + f"])::{cast} AS {name})"


# parameters ---------------------------------------------------------------------------------------
WIDTHS = [x / 2 for x in range(1, 21)]
SIMPSON = """(0.5 + {x} / 200 / 3 * (exp(0.0) / 2.5066282746310002 + exp(-{x} * {x} / 2) / 2.5066282746310002
 + list_sum(list_transform(range(1, 200), lambda i: (CASE WHEN i % 2 = 1 THEN 4.0 ELSE 2.0 END) * exp(-(i * {x} / 200) * (i * {x} / 200) / 2) / 2.5066282746310002))))"""


#: By label: number and dimension of the vectors, their mean distance r from vector 0, and the ratio c of that to the least.
GROUPS = """g AS (SELECT label, count(*) AS n, max(len(embedding)) AS d, greatest(0.001, coalesce(round(avg(s), 3), 0)) AS r,
  coalesce(round(greatest(1.01, avg(s) / min(CASE WHEN s > 0 THEN s END)), 3), 1.01) AS c
  FROM (SELECT label, embedding, list_distance(embedding::DOUBLE[], (SELECT embedding::DOUBLE[] FROM embeddings WHERE vec_id = 0)) AS s FROM embeddings) GROUP BY label)"""
PAGE = 4096


def groups(spark, sf_dir) -> list:
    """The rows of GROUPS: few, one a label."""
    from ..functions import l2

    rows = sources.load(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("vec"))
    from_zero = rows.where("vec_id = 0").select(F.col("vec").alias("zero"))
    each = rows.join(F.broadcast(from_zero), how="left").withColumn("s", l2(F.col("vec"), F.col("zero")))  # one row
    mean, least = F.avg("s"), F.min(F.when(F.col("s") > 0, F.col("s")))
    r = F.greatest(F.lit(0.001), F.coalesce(F.round(mean, 3), F.lit(0.0)))
    c = F.coalesce(F.round(F.greatest(F.lit(1.01), mean / least), 3), F.lit(1.01))
    return each.groupBy("label").agg(F.count("*").alias("n"), F.max(F.size("vec")).alias("d"), r.alias("r"), c.alias("c")).collect()


def by_label(spark, sf_dir, schema: str, row) -> DataFrame:
    """A table of a row, or of several, a label."""
    return spark.createDataFrame([(g["label"], *x) for g in groups(spark, sf_dir) for x in row(g)], "label int, " + schema)


def probabilities_sql() -> str:
    """At the mean distance of a label's vectors and at c times that, by widths."""
    cdf = lambda x: SIMPSON.format(x=f"least({x}, 9.0)")
    p = lambda s: f"(2 * {cdf(f'(w / r / (2.0 * {s}))')} - 1)"
    x = lambda s: f"(2 * {cdf(f'(w / r / {s})')} - 1 - 2.0 * {s} / (2.5066282746310002 * (w / r)) * (1 - exp(-(w / r) * (w / r) / (2.0 * {s} * {s}))))"
    return f"SELECT label, k.c, w, {p('1.0')} AS p1, {p('k.c')} AS p2, {x('1.0')} AS x1, {x('k.c')} AS x2 FROM g, {grid([2, 3], 'c', 'DOUBLE')} k, {grid(WIDTHS, 'w', 'DOUBLE')}"


@query(f"WITH {GROUPS} SELECT label, c, w, round(p1, 6) AS p1, round(p2, 6) AS p2, round(x1, 6) AS x1, round(x2, 6) AS x2 FROM ({probabilities_sql()})")
def collision_curve(spark, sf_dir):
    curve = lambda g: [(float(c), w, *[round(x, 6) for k in ("anchored", "static") for x in sensitivity(k, c, w / g["r"])[1:]]) for c in (2, 3) for w in WIDTHS]
    return by_label(spark, sf_dir, "c double, w double, p1 double, p2 double, x1 double, x2 double", curve)


@query(f"WITH {GROUPS} SELECT label, c, w, round(p1 - p2, 6) AS anchored_gap, round(x1 - x2, 6) AS static_gap FROM ({probabilities_sql()})")
def collision_gap(spark, sf_dir):
    gaps = lambda g: [(float(c), w, *[round(gap(k, c, w / g["r"]), 6) for k in ("anchored", "static")]) for c in (2, 3) for w in WIDTHS]
    return by_label(spark, sf_dir, "c double, w double, anchored_gap double, static_gap double", gaps)


@query(f"WITH {GROUPS} SELECT label, c, round(sqrt(8 * c * c * ln(c) / (c * c - 1)), 6) AS w FROM g")
def auto_width(spark, sf_dir):
    return by_label(spark, sf_dir, "c double, w double", lambda g: [(g["c"], round(auto_width_anchored(g["c"]), 6))])


def size_sql(what: str) -> str:
    parts = []
    for kind, w in (("anchored", auto_width_anchored(2)), ("static", 2.184)):
        _, p1, p2 = sensitivity(kind, 2, w)
        sb = "sqrt(ln(2 / least(0.999, 100.0::DOUBLE / n)))"
        parts.append(f"SELECT '{kind}' AS kind, label, n, d, ceil(power({sb} + 1, 2) / {2 * (p1 - p2) ** 2!r})::INTEGER AS m, ({sb} * {p1!r} + {p2!r}) / (1 + {sb}) AS alpha FROM g")
    return f"WITH {GROUPS} SELECT {what} FROM ({' UNION ALL '.join(parts)})"


def sizes(g) -> list[tuple]:
    """(kind, n, m, l) of both methods for as many vectors as the label has."""
    return [(p.kind, p.n, p.m, p.l) for p in (Params.anchored(g["n"], 2.0), Params.static(g["n"], 2, w=2.184))]


@query(size_sql("label, kind, n, m"))
def base_size_table(spark, sf_dir):
    return by_label(spark, sf_dir, "kind string, n long, m int", lambda g: [x[:3] for x in sizes(g)])


@query(size_sql("label, kind, n, ceil(alpha * m)::INTEGER AS l"))
def threshold_table(spark, sf_dir):
    return by_label(spark, sf_dir, "kind string, n long, l int", lambda g: [(a, b, d) for a, b, _, d in sizes(g)])


@query(f"WITH {GROUPS} SELECT label, n, ceil(sqrt(d * n / ({PAGE} / 4.0)))::INTEGER AS trees FROM g")
def forest_size_table(spark, sf_dir):
    return by_label(spark, sf_dir, "n long, trees int", lambda g: [(g["n"], forest_size(g["n"], g["d"], PAGE))])


@query(f"WITH {GROUPS} SELECT label, n, ceil(n / floor({PAGE} / (4.0 * d)))::BIGINT AS pages FROM g")
def scan_pages_table(spark, sf_dir):
    return by_label(spark, sf_dir, "n long, pages long", lambda g: [(g["n"], scan_pages(g["n"], g["d"], PAGE))])


@query(size_sql(f"label, n, m, m * ceil(n / floor({PAGE} / 12.0))::BIGINT * {PAGE} AS bytes") + " WHERE kind = 'anchored'")
def index_size_model(spark, sf_dir):
    return by_label(spark, sf_dir, "n long, m int, bytes long", lambda g: [(n, m, index_bytes(n, m, PAGE)) for _, n, m, _ in sizes(g)[:1]])


def sized(what: str) -> str:
    """By label at c = 2, from n, d, m, l and beta."""
    return f"SELECT label, n, {what} FROM ({size_sql('label, n, d, m, ceil(alpha * m)::DOUBLE AS l, least(0.999, 100.0::DOUBLE / n) AS beta, kind')}) WHERE kind = 'anchored'"


@query(sized("round(m * d::DOUBLE, 3) AS project, round(m * log2(greatest(2, n)), 3) AS locate, round(l * n, 3) AS count, round(beta * n * d, 3) AS verify, (n * d)::DOUBLE AS data, (m * n)::DOUBLE AS index"))
def cost_estimates(spark, sf_dir):
    """Terms of a query's time and of the space, as numbers of operations and entries."""
    terms = ("project", "locate", "count", "verify", "data", "index")

    def row(g):
        cost = Params.anchored(g["n"], 2.0).cost_estimate(g["d"])
        return [(g["n"], *[round(float(cost[x]), 3) for x in terms])]

    return by_label(spark, sf_dir, "n long, " + ", ".join(f"{x} double" for x in terms), row)


@query(sized("m, (2 * m)::INTEGER AS buffer_pages, round(0.5 - exp(-1), 6) AS success, 4.0::DOUBLE AS ratio_bound"))
def bounds_table(spark, sf_dir):
    def row(g):
        p = Params.anchored(g["n"], 2.0)
        return [(p.n, p.m, p.buffer_pages, round(p.success_probability, 6), float(p.ratio_bound))]

    return by_label(spark, sf_dir, "n long, m int, buffer_pages int, success double, ratio_bound double", row)


# steps ----------------------------------------------------------------------------------------------
STEPS = "WITH RECURSIVE " + ",\n".join([twins.embeddings(), twins.parameters("anchored", 2.0, 10), twins.anchored_arrivals(2.0, R0)])


def anchored(spark, sf_dir, c=2.0, **more) -> tuple[DataFrame, DataFrame, Params]:
    o, q = s1(spark, sf_dir)
    return o, q, Params.anchored(o.count(), c, r0=R0, **more)


@query(STEPS + "\nSELECT i::INTEGER AS i, (u - 1)::INTEGER AS j, a[u] AS x FROM lines, (SELECT unnest(range(1, 65)) AS u)")
def lines_sample(spark, sf_dir):
    _, _, p = anchored(spark, sf_dir)
    return lines.as_frame(spark, lines.draw_lines(p.m, 64)).select("i", F.posexplode("a").alias("j", "x"))


@query(STEPS + "\nSELECT id, i::INTEGER AS line, round(h, 6) AS proj FROM op")
def project_embeddings(spark, sf_dir):
    o, _, p = anchored(spark, sf_dir)
    return index.long_rows(index.project(o, lines.draw_lines(p.m, 64))).select("id", "line", F.round("proj", 6).alias("proj"))


def long_index(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    a = lines.draw_lines(p.m, 64)
    return index.long_rows(index.project(o, a)), index.long_rows(index.project(q, a)), p


HELD: dict[tuple[str, str], str] = {}


def stored(spark, sf_dir) -> index.AnchoredIndex:
    """The index of the embeddings, written once a session and data set."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in HELD:
        o, _, p = anchored(spark, sf_dir)
        HELD[key] = index.AnchoredIndex.build(o, scratch(spark, "index"), p, "long").path
    return index.AnchoredIndex(spark, HELD[key])


@query(STEPS + "\nSELECT i::INTEGER AS line, id, (row_number() OVER (PARTITION BY i ORDER BY h, id) - 1)::INTEGER AS rank FROM op")
def hash_table_sorted(spark, sf_dir):
    from pyspark.sql import Window

    o = stored(spark, sf_dir).long()
    return o.select("line", "id", (F.row_number().over(Window.partitionBy("line").orderBy("proj", "id")) - 1).alias("rank"))


@query(STEPS + f"\nSELECT id FROM delta WHERE qid = 0 AND i = 0 AND x <= {auto_width_anchored(2)!r} * {R0!r} * 4 / 2")
def anchor_bucket(spark, sf_dir):
    _, q, p = long_index(spark, sf_dir)
    at = q.where("id = 0 and line = 0").first()["proj"]
    return index.anchor_bucket(stored(spark, sf_dir).long(), 0, at, p.w, p.r0 * 4).select("id")


@query(STEPS + f"\nSELECT id FROM delta WHERE qid = 0 AND i = 0 AND x <= {auto_width_anchored(2)!r} * {R0!r} * 8 / 2 AND x > {auto_width_anchored(2)!r} * {R0!r} * 4 / 2")
def bucket_ring(spark, sf_dir):
    _, q, p = long_index(spark, sf_dir)
    at = q.where("id = 0 and line = 0").first()["proj"]
    return index.bucket_ring(stored(spark, sf_dir).long(), 0, at, p.w, p.r0 * 4, p.r0 * 8).select("id")


@query(STEPS + f"\nSELECT qid, id, count(*) AS n FROM delta WHERE x <= {auto_width_anchored(2)!r} * {R0!r} * 4 / 2 GROUP BY qid, id")
def collision_counts(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return index.collisions(o, q, lines.draw_lines(p.m, 64), p.w, p.r0 * 4)


@query(STEPS + f"\nSELECT qid, id, count(*) AS n FROM delta WHERE x <= {auto_width_anchored(2)!r} * {R0!r} * 8 / 2 GROUP BY qid, id HAVING count(*) >= (SELECT l FROM p)")
def frequent_objects(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return index.frequent(index.collisions(o, q, lines.draw_lines(p.m, 64), p.w, p.r0 * 8, p.l), p.l)


@query(STEPS + "\nSELECT qid, id, round(key, 6) AS rho, a AS level FROM arr")
def arrival_width(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return search.arrival_widths(o, q, p).select("qid", "id", F.round("key", 6).alias("rho"), F.col("a").alias("level"))


@query(STEPS + "\nSELECT qid, i::INTEGER AS line, sum(1::BIGINT << j)::BIGINT AS bits FROM occ GROUP BY qid, i")
def level_bitmaps(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return search.arrivals(o, q, p, 10).where("kind = 1").groupBy("qid", "line").agg(F.expr("bit_or(bits)").alias("bits"))


def decide_sql(radius: float) -> str:
    head = "WITH RECURSIVE " + ",\n".join([twins.embeddings(), twins.parameters("anchored", 2.0, 1), twins.anchored_arrivals(2.0, radius)])
    return f"""{head},
first AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY key, id) AS place FROM arr WHERE a = 0) WHERE place <= (SELECT cap FROM p)),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS r FROM first) WHERE r = 1)
SELECT q.id AS qid, coalesce(dist <= {2 * radius!r}, FALSE) AS found, CASE WHEN dist <= {2 * radius!r} THEN best.id END AS id, CASE WHEN dist <= {2 * radius!r} THEN round(dist, 4) END AS dist FROM queries q LEFT JOIN best ON best.qid = q.id"""


@query(decide_sql(0.55))
def decide_rc_nn(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return tidy(search.decide_rc_nn(o, q, 0.55, p))


# searches -------------------------------------------------------------------------------------------
def register_search(name: str, c: float = 2.0, k: int = 10, engine: str = "onepass", **how) -> None:
    twin = {"schedule": how.get("schedule", "skip"), "stop": how.get("stop", "mid_round"), "stat": how.get("skip_stat", "median"), "w": how.get("w")}

    def run(spark, sf_dir):
        o, q, p = anchored(spark, sf_dir, c, **({"w": how["w"]} if "w" in how else {}))
        return tidy(search.knn_approx(o, q, k, p, engine=engine, **{x: y for x, y in how.items() if x != "w"}))

    run.__name__ = name
    # below a ratio of 1.5 the twin's lines are so many that it takes a minute; a test compares the engines there
    query(twins.knn(c, k, R0, **twin) + twins.ANSWER if c >= 1.5 else None)(run)


register_search("ann_static", k=1, schedule="static")
register_search("ann_skip", k=1)
register_search("knn_static_k10", schedule="static")
register_search("knn_skip_k10")
register_search("knn_sql_engine", engine="sql")
register_search("knn_rounds_engine", engine="rounds")
register_search("knn_c12_k10", c=1.2)
register_search("knn_c15_k10", c=1.5)
register_search("knn_c3_k10", c=3.0)
register_search("knn_end_of_round", stop="end_of_round")
register_search("knn_k100", k=100)
register_search("skip_min", skip_stat="min")
register_search("skip_max", skip_stat="max")
for width in (1.0, 2.0, 3.0, 4.0):
    register_search(f"knn_width_{width:.0f}", w=width)


@query(twins.knn(2.0, 10, R0, order="line_order") + twins.ANSWER)
def knn_line_order(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return tidy(search.knn_approx(o, q, 10, p, arrival="line_order"))


def counted_sql(kind: str) -> str:
    """m or l of the other method's parameters at this n, for equal index sizes."""
    w = auto_width_anchored(2) if kind == "anchored" else auto_width_static(2)
    _, p1, p2 = sensitivity(kind, 2, w)
    return f"ceil(power(sb + 1, 2) / {2 * (p1 - p2) ** 2!r})::INTEGER", f"ceil((sb * {p1!r} + {p2!r}) / (1 + sb) * m)::INTEGER"


def with_borrowed(kind: str, other: str) -> str:
    m, l = counted_sql(other)  # noqa: E741
    return twins.knn(2, 10, R0, kind, "skip" if kind == "anchored" else "static", m=m, l="(SELECT " + l + " FROM p2)")


@query(with_borrowed("anchored", "static") + twins.ANSWER)
def knn_borrowed_params(spark, sf_dir):
    o, q, p = anchored(spark, sf_dir)
    return tidy(search.knn_approx(o, q, 10, p.borrowed(Params.static(p.n, 2, r0=R0))))


@query(twins.knn(2.0, 5, R0, source=twins.embeddings("label = 3")) + twins.ANSWER)
def knn_filtered_by_label(spark, sf_dir):
    rows = sources.load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"), "label")
    o, q = sources.split_every(rows)
    return tidy(search.knn_approx(o, q, 5, r0=R0, where="label = 3"))


@query(twins.knn(1.5, 10, 1.0, source=twins.hashed_documents(512)) + twins.ANSWER)
def knn_documents(spark, sf_dir):
    rows = written(vectors.hashed_text(sources.load(spark, sf_dir, "documents"), "doc_id", "text", 512), "document-vectors")
    o, q = sources.split_every(rows)
    return tidy(search.knn_approx(o, q, 10, c=1.5))


@query(twins.knn(2.0, 2, R0, source=twins.SELF) + twins.ANSWER)
def ann_self_join(spark, sf_dir):
    """All vectors ask all vectors, themselves included."""
    rows = vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings"))
    return tidy(search.ann_join(rows, rows, 2, r0=R0))


@query(twins.knn(2.0, 2, R0, schedule="static", stop="end_of_round", source=twins.SELF) + twins.ANSWER)
def ann_band_join(spark, sf_dir):
    """The same by joins on bands of the lines, round by round."""
    from ..bandjoin import band_join

    rows = vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings"))
    return tidy(band_join(rows, rows, 2, r0=R0))


# baselines ------------------------------------------------------------------------------------------
EXACT = "WITH " + twins.embeddings() + ", dist AS (SELECT q.id AS qid, o.id, list_distance(o.v, q.v) AS dist FROM corpus o, queries q)"


@query(EXACT + " SELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank, id, dist FROM dist) WHERE rank <= 10")
def knn_exact(spark, sf_dir):
    return tidy(linear.knn_exact(*s1(spark, sf_dir), 10))


@query(TWINS["knn_exact"])
def knn_exact_sql_engine(spark, sf_dir):
    return tidy(linear.knn_exact(*s1(spark, sf_dir), 10, engine="sql"))


GRID = "WITH RECURSIVE " + ",\n".join([twins.embeddings(), twins.parameters("static", 2, 10), twins.grid_arrivals(2, R0)])


def static(spark, sf_dir):
    o, q = s1(spark, sf_dir)
    return o, q, Params.static(o.count(), 2, r0=R0)


@query(GRID + "\nSELECT i::INTEGER AS line, id, h::BIGINT AS bid FROM op")
def fixed_grid_ids(spark, sf_dir):
    o, _, p = static(spark, sf_dir)
    return fixed_grid.bucket_ids(o, p)


@query(GRID + "\nSELECT qid, id, count(*) AS n FROM delta WHERE x <= 2 GROUP BY qid, id")
def fixed_grid_counts(spark, sf_dir):
    o, q, p = static(spark, sf_dir)
    return fixed_grid.collisions(o, q, p, 4)


@query(twins.knn(2, 10, R0, "static", "static") + twins.ANSWER)
def fixed_grid_knn(spark, sf_dir):
    return tidy(fixed_grid.knn_approx(*s1(spark, sf_dir), 10, r0=R0))


@query(with_borrowed("static", "anchored") + twins.ANSWER)
def fixed_grid_borrowed(spark, sf_dir):
    o, q, p = static(spark, sf_dir)
    return tidy(fixed_grid.knn_approx(o, q, 10, p.borrowed(Params.anchored(p.n, 2.0, r0=R0))))


for width in (1.0, 2.184, 2.0, 3.0, 4.0):

    def run(spark, sf_dir, width=width):
        o, q = s1(spark, sf_dir)
        return tidy(fixed_grid.knn_approx(o, q, 10, Params.static(o.count(), 2, w=width, r0=R0)))

    run.__name__ = f"fixed_grid_width_{str(width).replace('.', '_')}"
    query(twins.knn(2, 10, R0, "static", "static", w=width) + twins.ANSWER)(run)


@query(twins.knn(2, 10, R0, "static", "static", widths=2**10) + twins.ANSWER)
def fixed_grid_wide_shift(spark, sf_dir):
    o, q, p = static(spark, sf_dir)
    return tidy(fixed_grid.knn_approx(o, q, 10, p, shift_span=p.w * 2**10))


K, TABLES = 3, 6
COMPOUND = f"""WITH {twins.embeddings()},
lines AS (SELECT i, list(z ORDER BY j) AS a FROM (SELECT i, j, {twins.normal("42", "i || ':' || j")} AS z FROM (SELECT unnest(range(0, {K * TABLES})) AS i), (SELECT unnest(range(0, 64)) AS j)) GROUP BY i),
cell AS (SELECT side, id, i, floor((list_dot_product(v, a) / 0.25 + round((('0x' || substr(md5('42:' || i || ':b:0'), 1, 13))::BIGINT + 0.5) / 4503599627370496 * 4.0, 6)) / 4.0)::BIGINT AS g FROM (SELECT 0 AS side, * FROM corpus UNION ALL SELECT 1, * FROM queries), lines),
keys AS (SELECT side, id, i // {K} AS t, string_agg(g::VARCHAR, ',' ORDER BY i) AS key FROM cell GROUP BY side, id, i // {K}),
cand AS (SELECT DISTINCT q.id AS qid, o.id FROM keys q JOIN keys o ON q.side = 1 AND o.side = 0 AND q.t = o.t AND q.key = o.key)"""


@query(COMPOUND + " SELECT qid, id FROM cand")
def compound_candidates(spark, sf_dir):
    return compound.candidate_pairs(*s1(spark, sf_dir), K, TABLES, r0=0.25)


@query(COMPOUND + " SELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank, id, dist FROM (SELECT qid, c.id, list_distance(o.v, q.v) AS dist FROM cand c JOIN corpus o ON o.id = c.id JOIN queries q ON q.id = c.qid)) WHERE rank <= 10")
def compound_knn(spark, sf_dir):
    return tidy(compound.knn_approx(*s1(spark, sf_dir), 10, K, TABLES, r0=0.25))


PROBES, RADIUS = 4, 0.3
#: The queries themselves and points at a distance from them, all under the query's id.
PERTURBED = f"""moves AS (SELECT p, list({RADIUS!r} * z / s ORDER BY j) AS mv FROM (SELECT p, j, z, sqrt(sum(z * z) OVER (PARTITION BY p)) AS s FROM (SELECT p, j, {twins.normal("43", "p || ':' || j")} AS z FROM (SELECT unnest(range(0, {PROBES})) AS p), (SELECT unnest(range(0, 64)) AS j))) GROUP BY p),
asked AS (SELECT id, v FROM queries UNION ALL SELECT id, list_transform(list_zip(v, mv), lambda x: x[1] + x[2]) FROM queries, moves),"""


@query(COMPOUND.replace("lines AS (", PERTURBED + "\nlines AS (", 1).replace("SELECT 1, * FROM queries", "SELECT 1, * FROM (SELECT row_number() OVER () * 1000000 + id AS id, v FROM asked)").replace("cand AS (SELECT DISTINCT q.id AS qid", "cand AS (SELECT DISTINCT q.id % 1000000 AS qid") + " SELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank, id, dist FROM (SELECT qid, c.id, list_distance(o.v, q.v) AS dist FROM cand c JOIN corpus o ON o.id = c.id JOIN queries q ON q.id = c.qid)) WHERE rank <= 10")
def perturbed_probing(spark, sf_dir):
    return tidy(compound.knn_approx(*s1(spark, sf_dir), 10, K, TABLES, r0=0.25, probes=PROBES, probe_radius=RADIUS))


@query()
def compound_mllib(spark, sf_dir):
    """The library's own class on the same vectors (one hash a table, unit lines): an overlap check."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    o, q = s1(spark, sf_dir)
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=0.5, numHashTables=TABLES, seed=42).fit(o.select("id", array_to_vector("vec").alias("v")))
    pairs = model.approxSimilarityJoin(q.select("id", array_to_vector("vec").alias("v")), o.select("id", array_to_vector("vec").alias("v")), 1.2, "dist")
    return pairs.select(F.col("datasetA.id").alias("qid"), F.col("datasetB.id").alias("id"), F.round("dist", 4).alias("dist"))


U, V = 5, 12


def forest_sql(trees: str, u: int, v: int, budget: str) -> str:
    return f"""WITH {twins.embeddings()},
lines AS (SELECT i, list(z ORDER BY j) AS a FROM (SELECT i, j, {twins.normal("42", "i || ':' || j")} AS z FROM (SELECT unnest(range(0, {u} * {trees})) AS i), (SELECT unnest(range(0, 64)) AS j)) GROUP BY i),
cell AS (SELECT side, id, i // {u} AS t, i % {u} AS u, greatest(0, least({2**v - 1}, floor((list_dot_product(v, a) / {R0!r} + round((('0x' || substr(md5('42:' || i || ':b:0'), 1, 13))::BIGINT + 0.5) / 4503599627370496 * 4.0, 6)) / 4.0)::BIGINT + {2 ** (v - 1)})) AS g FROM (SELECT 0 AS side, * FROM corpus UNION ALL SELECT 1, * FROM queries), lines),
keys AS (SELECT side, id, t, string_agg(((g >> ({v - 1} - b)) & 1)::VARCHAR, '' ORDER BY b, u) AS key FROM cell, (SELECT unnest(range(0, {v})) AS b) GROUP BY side, id, t),
pre AS (SELECT q.id AS qid, o.id, max((SELECT coalesce(min(s - 1), {u * v}) FROM (SELECT unnest(range(1, {u * v + 1})) AS s) WHERE substr(q.key, s, 1) <> substr(o.key, s, 1))) AS prefix FROM keys q JOIN keys o ON q.side = 1 AND o.side = 0 AND q.t = o.t GROUP BY q.id, o.id),
placed AS (SELECT * FROM (SELECT qid, id, prefix, row_number() OVER (PARTITION BY qid ORDER BY prefix DESC, id)::INTEGER AS place FROM pre) WHERE place <= {budget})"""


FOREST = forest_sql("4", U, V, "60")
#: As many trees as the formula asks, 7 coordinates for 64 dimensions; the search ends where the k-th best is near enough.
FOREST_TREES = "(SELECT ceil(sqrt(64 * count(*) / 1024.0))::INTEGER FROM corpus)"
FOREST_KNN = forest_sql(FOREST_TREES, 7, V, f"greatest(20, 64 * {FOREST_TREES})") + f""",
near AS (SELECT placed.*, list_distance(o.v, q.v) AS dist FROM placed JOIN corpus o ON o.id = placed.id JOIN queries q ON q.id = placed.qid),
best AS (SELECT *, list_sort(list(dist) OVER (PARTITION BY qid ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))[10] AS kth FROM near),
over AS (SELECT qid, min(place) AS stop FROM best WHERE kth <= 2 * {R0!r} * 4.0 * power(2, {V} - prefix // 7) GROUP BY qid)
SELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT n.qid, row_number() OVER (PARTITION BY n.qid ORDER BY dist, n.id)::INTEGER AS rank, n.id, dist FROM near n LEFT JOIN over ON over.qid = n.qid WHERE place < coalesce(stop, 1000000)) WHERE rank <= 10"""


@query(FOREST + " SELECT id, t::INTEGER AS tree, key FROM keys WHERE side = 0")
def zorder_keys(spark, sf_dir):
    o, _ = s1(spark, sf_dir)
    forest = zforest.Forest(64, 4, U, V, r0=R0)

    def one(arrow):
        import numpy as np
        import pyarrow as pa

        for batch in arrow:
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, 64)
            bits = np.unpackbits(forest.keys(forest.cells(x)), axis=2)[:, :, : U * V]
            text = ["".join(map(str, t)) for row in bits.tolist() for t in row]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column(0).to_numpy(), 4)), pa.array(np.tile(np.arange(4, dtype=np.int32), len(x))), pa.array(text, pa.string())], names=["id", "tree", "key"])

    return o.select("id", "vec").mapInArrow(one, "id long, tree int, key string")


@query(FOREST + " SELECT qid, place, id, prefix::BIGINT AS prefix FROM placed")
def zforest_candidates(spark, sf_dir):
    o, q = s1(spark, sf_dir)
    return zforest.candidates(o, q, 10_000, 4, U, V, 4.0, 60, R0, 4096, 42).select("qid", "place", "id", "prefix")


@query(FOREST_KNN)
def zforest_knn(spark, sf_dir):
    return tidy(zforest.knn_approx(*s1(spark, sf_dir), 10, r0=R0))


@query(FOREST_KNN)
def zforest_trees(spark, sf_dir):
    """The same search in the sorted trees."""
    o, q = s1(spark, sf_dir)
    held = zforest.ForestIndex.build(o, scratch(spark, "forest"), r0=R0)
    return tidy(held.knn_approx(q, 10))


# measures -------------------------------------------------------------------------------------------
BASE = twins.knn(2.0, 10, R0)


def resolved(spark, sf_dir, c=2.0, k=10):
    o, q, p = anchored(spark, sf_dir, c)
    return o, q, p, search.resolve(search.arrivals(o, q, p, k), p, k)


RATIO = "SELECT qid, avg(CASE WHEN t.dist > 0 THEN a.dist / t.dist WHEN a.dist = 0 THEN 1.0 END) AS ratio, count(a.dist) / {k}.0 AS returned, count(*) FILTER (t.dist = 0 AND a.dist > 0) AS left_out FROM truth t LEFT JOIN answer a USING (qid, rank) GROUP BY qid"


@query(BASE + f"\nSELECT round(avg(ratio), 6) AS ratio, round(avg(returned), 6) AS returned, sum(left_out)::BIGINT AS left_out FROM ({RATIO.format(k=10)})")
def overall_ratio(spark, sf_dir):
    o, q, _, r = resolved(spark, sf_dir)
    out = metrics.overall_ratio(search.answer(r, 10), linear.knn_exact(o, q, 10), 10)
    return out.select(F.round("ratio", 6).alias("ratio"), F.round("returned", 6).alias("returned"), "left_out")


@query(BASE + "\nSELECT round(count(a.id) / count(*), 6) AS recall FROM truth t LEFT JOIN answer a USING (qid, id)")
def recall_at_k(spark, sf_dir):
    o, q, _, r = resolved(spark, sf_dir)
    return metrics.recall_at_k(search.answer(r, 10), linear.knn_exact(o, q, 10), 10).select(F.round("recall", 6).alias("recall"))


@query(BASE + "\nSELECT t.qid, round(count(a.id) / count(*), 6) AS recall FROM truth t LEFT JOIN answer a USING (qid, id) GROUP BY t.qid")
def recall_by_query(spark, sf_dir):
    """By a grouped-aggregate function."""
    from ..functions import share_of

    o, q, _, r = resolved(spark, sf_dir)
    met = linear.knn_exact(o, q, 10).select("qid", "id").join(search.answer(r, 10).select("qid", "id", F.lit(1.0).alias("hit")), ["qid", "id"], "left")
    return met.groupBy("qid").agg(F.round(share_of(F.coalesce("hit", F.lit(0.0))), 6).alias("recall"))


@query(
    BASE
    + f""", ends2 AS (SELECT qid, stop_level, {auto_width_anchored(2)!r} * {R0!r} / 2 * power(2.0, stop_level) AS half FROM stops),
ranks AS (SELECT qid, i, count(*) FILTER (op.h < qp.h - half) AS lo, count(*) FILTER (op.h <= qp.h + half) AS hi FROM op JOIN qp USING (i) JOIN ends2 USING (qid) GROUP BY qid, i)
SELECT qid, sum(CASE WHEN hi > lo THEN (hi - 1) // 341 - lo // 341 + 1 ELSE 1 END)::BIGINT AS find_pages, (SELECT count(*) FROM cand c WHERE c.qid = ranks.qid)::BIGINT AS verify_pages FROM ranks GROUP BY qid"""
)
def page_cost(spark, sf_dir):
    o, q, p, r = resolved(spark, sf_dir)
    return metrics.page_cost(o, q, r, p, 64)


@query(BASE + "\nSELECT qid, rounds, stop_level, reason FROM stops JOIN ends USING (qid)")
def rounds_visited(spark, sf_dir):
    return metrics.rounds_visited(resolved(spark, sf_dir)[3])


@query(BASE + f"\nSELECT qid, count(*) AS candidates, count(*) FILTER (dist > 2.0 * {R0!r} * power(2.0, stop_level)) AS false_positives FROM cand GROUP BY qid")
def false_positives(spark, sf_dir):
    _, _, p, r = resolved(spark, sf_dir)
    return metrics.false_positives(r, p)


@query(
    BASE
    + f""", steps AS (SELECT walk.qid, walk.s AS level, stop_level, reason, {auto_width_anchored(2)!r} * {R0!r} / 2 * power(2.0, walk.s) AS half FROM walk JOIN stops USING (qid) JOIN ends USING (qid)),
ranks AS (SELECT qid, level, i, count(*) FILTER (op.h < qp.h - half) AS lo, count(*) FILTER (op.h <= qp.h + half) AS hi FROM op JOIN qp USING (i) JOIN steps USING (qid) GROUP BY qid, level, i),
pages AS (SELECT qid, level, sum(CASE WHEN hi > lo THEN (hi - 1) // 341 - lo // 341 + 1 ELSE 1 END)::BIGINT AS pages_find FROM ranks GROUP BY qid, level)
SELECT s.qid, s.level::INTEGER AS level, {R0!r} * power(2.0, s.level) AS R, f AS frequent_so_far, g AS good_so_far, pages_find, f AS pages_verify, CASE WHEN s.level = stop_level THEN reason END AS stop_reason
FROM (SELECT steps.*, (SELECT count(*) FROM placed x WHERE x.qid = steps.qid AND x.a <= steps.level) AS f, (SELECT count(*) FROM placed x WHERE x.qid = steps.qid AND greatest(x.a, x.g) <= steps.level) AS g FROM steps) s JOIN pages USING (qid, level)"""
)
def search_trace(spark, sf_dir):
    o, q, p, r = resolved(spark, sf_dir)
    return metrics.trace(o, q, r, p, 64)


def ratio_twin(pairs: list[tuple[float, int]]) -> str:
    return " UNION ALL ".join(f"SELECT {c}::DOUBLE AS c, {k} AS k, ratio FROM ({twins.knn(c, k, R0)}\nSELECT round(avg(ratio), 6) AS ratio FROM ({RATIO.format(k=k)}))" for c, k in pairs)


BY_C = [(c, 10) for c in (1.5, 2.0, 2.5, 3.0)]
BY_K = [(2.0, k) for k in (1, *range(10, 101, 10))]


def ratios(spark, sf_dir, c: float, ks: list[int]) -> DataFrame:
    """One pass for all k."""
    o, q, p = anchored(spark, sf_dir, c)
    found = search.answer_each(search.resolve_each(search.arrivals(o, q, p, max(ks)), p, ks))
    out = metrics.accuracy_each(found, linear.knn_exact(o, q, max(ks)), ks)
    return out.select(F.lit(float(c)).alias("c"), "k", F.round("ratio", 6).alias("ratio"))


@query(ratio_twin(BY_C))
def ratio_by_c(spark, sf_dir):
    return reduce(DataFrame.unionByName, [ratios(spark, sf_dir, c, [k]) for c, k in BY_C])


@query(ratio_twin(BY_K))
def ratio_by_k(spark, sf_dir):
    return ratios(spark, sf_dir, 2.0, [k for _, k in BY_K])


@query()
def physical_cost(spark, sf_dir):
    """Tasks, bytes read and bytes shuffled by each engine for the same search, as Spark counts them."""
    o, q, p = anchored(spark, sf_dir)
    held, rows = stored(spark, sf_dir), []
    runs = {"linear": lambda: linear.knn_exact(o, q, 10), "onepass": lambda: search.knn_approx(o, q, 10, p), "rounds": lambda: held.knn_approx(q, 10, engine="rounds")}
    for engine, run in runs.items():
        before = metrics.spark_metrics(spark)["last"]
        run().count()
        cost = metrics.spark_metrics(spark, before)
        rows.append((engine, *[cost[x] for x in ("tasks", "input_bytes", "shuffle_bytes")]))
    return spark.createDataFrame(rows, "engine string, tasks long, input_bytes long, shuffle_bytes long")


#: Trials of the success probability.
SEEDS = range(200)


@query()
def success_rate(spark, sf_dir):
    """All ids divisible by 20 against all other rows, by 200 draws of the lines."""
    rows = vectors.from_embeddings(sources.load(spark, sf_dir, "embeddings"))
    o, q = rows.where("id % 20 <> 0"), rows.where("id % 20 = 0")
    return metrics.success_rate(o, q, 1.2, SEEDS, linear.knn_exact(o, q, 1))
