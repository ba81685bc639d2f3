"""Operators around the searches on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import index, operators, search, sources, streaming, udtf, vectors
from ..baselines import linear
from ..params import Params
from ..session import scratch, written
from . import core

QUERIES: dict = {}
TWINS: dict = {}


def query(twin: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if twin is not None:
            TWINS[f.__name__] = twin
        return f

    return add


def table(spark, sf_dir, name):
    return sources.load(spark, sf_dir, name)


# joins ----------------------------------------------------------------------------------------------
@query("SELECT p.p_partkey, s.s_suppkey FROM part p JOIN supplier s ON p.p_retailprice BETWEEN s.s_acctbal - 5 AND s.s_acctbal + 5")
def range_join_binned(spark, sf_dir):
    ranges = table(spark, sf_dir, "supplier").select("s_suppkey", (F.col("s_acctbal") - 5).alias("lo"), (F.col("s_acctbal") + 5).alias("hi"))
    points = table(spark, sf_dir, "part").select("p_partkey", "p_retailprice")
    return operators.range_join(points, ranges, "p_retailprice", "lo", "hi", 10.0).select("p_partkey", "s_suppkey")


EVENTS = "(SELECT event_id, ts, user_id, event_type, value FROM events)"


@query(f"""SELECT a.event_id, b.event_id AS purchase_id FROM {EVENTS} a JOIN {EVENTS} b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase'
 AND epoch(b.ts) BETWEEN epoch(a.ts) - 3600 AND epoch(a.ts) + 86400""")
def interval_join_events(spark, sf_dir):
    rows = table(spark, sf_dir, "events")
    clicks = rows.where("event_type = 'click'").select("event_id", "user_id", "ts")
    buys = rows.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("bought"))
    return operators.interval_join(clicks, buys, ["user_id"], "ts", "bought", 3_600, 86_400).select("event_id", "purchase_id")


ASOF = core.STEPS + """, q AS (SELECT id AS qid, i, list_dot_product(v, a) AS h FROM queries, lines)
SELECT qid, i::INTEGER AS line, round(h - (SELECT max(o.h) FROM op o WHERE o.i = q.i AND o.h <= q.h), 6) AS below, round((SELECT min(o.h) FROM op o WHERE o.i = q.i AND o.h >= q.h) - h, 6) AS above FROM q"""


@query(ASOF)
def asof_nearest(spark, sf_dir):
    o, q, _ = core.long_index(spark, sf_dir)
    near = operators.asof_nearest(q.select(F.col("id").alias("qid"), "line", "proj"), o, ["line"], "proj", "id")
    return near.select("qid", "line", F.round(F.col("proj") - F.col("below.at"), 6).alias("below"), F.round(F.col("above.at") - F.col("proj"), 6).alias("above"))


@query("SELECT d.doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def semi_holdout(spark, sf_dir):
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left_semi").select("doc_id")


@query("SELECT d.doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def anti_holdout(spark, sf_dir):
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id")


@query("SELECT d.doc_id, d.lang, l.quality, l.toxic FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
def labels_outer(spark, sf_dir):
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left").select("doc_id", "lang", "quality", "toxic")


@query(core.BASE + "\nSELECT a.qid, a.rank, a.id, e.label FROM answer a JOIN embeddings e ON e.vec_id = a.id")
def knn_join_labels(spark, sf_dir):
    o, q, p = core.anchored(spark, sf_dir)
    names = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "label")
    return search.knn_approx(o, q, 10, p).join(names, "id").select("qid", "rank", "id", "label")


# aggregation ----------------------------------------------------------------------------------------
SALES = "FROM lineitem GROUP BY "


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity " + SALES + "GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def grouping_sets_sweep(spark, sf_dir):
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("anchorann_lineitem")
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity FROM anchorann_lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")


@query("SELECT quality, toxic, count(*) AS n FROM labels GROUP BY CUBE (quality, toxic)")
def cube_labels(spark, sf_dir):
    return table(spark, sf_dir, "labels").cube("quality", "toxic").agg(F.count("*").alias("n"))


@query("SELECT event_type, date_trunc('day', ts)::DATE AS day, count(*) AS n FROM events GROUP BY ROLLUP (event_type, date_trunc('day', ts)::DATE)")
def rollup_events(spark, sf_dir):
    rows = table(spark, sf_dir, "events").select("event_type", F.to_date("ts").alias("day"))
    return rows.rollup("event_type", "day").agg(F.count("*").alias("n"))


@query("SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in vectors.EVENT_TYPES) + " FROM events GROUP BY user_id")
def pivot_events(spark, sf_dir):
    rows = table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", vectors.EVENT_TYPES).agg(F.count(F.lit(1)))
    return rows.select("user_id", *[F.coalesce(t, F.lit(0)).alias(t) for t in vectors.EVENT_TYPES])


@query()
def approximate_quantiles(spark, sf_dir):
    o, _, _ = core.long_index(spark, sf_dir)
    return o.groupBy("line").agg(F.approx_count_distinct("id").alias("ids"), F.percentile_approx("proj", [0.25, 0.5, 0.75]).alias("quartiles"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("proj"), F.lit(0.5)).alias("median"))


# windows, sets, selection -----------------------------------------------------------------------------
@query(core.STEPS + "\nSELECT i::INTEGER AS line, id, round(h - lag(h) OVER (PARTITION BY i ORDER BY h, id), 6) AS gap FROM op")
def window_gaps(spark, sf_dir):
    from .. import metrics

    o, _, _ = core.long_index(spark, sf_dir)
    return metrics.gaps_on_lines(o).select("line", "id", F.round("gap", 6).alias("gap"))


@query("""SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer
 WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)""")
def window_rank(spark, sf_dir):
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    long = lambda c, name: c.over(w).cast("long").alias(name)
    return table(spark, sf_dir, "customer").select("c_custkey", long(F.rank(), "r"), long(F.dense_rank(), "dr"), long(F.ntile(4), "q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


DENSITY = core.STEPS + "\nSELECT i::INTEGER AS line, id, count(*) OVER (PARTITION BY i ORDER BY h RANGE BETWEEN 0.5 PRECEDING AND 0.5 FOLLOWING) AS n FROM op"


@query(DENSITY)
def range_frame_density(spark, sf_dir):
    o, _, _ = core.long_index(spark, sf_dir)
    w = F.expr("count(*) OVER (PARTITION BY line ORDER BY proj RANGE BETWEEN 0.5D PRECEDING AND 0.5D FOLLOWING)")
    return o.select("line", "id", w.alias("n"))


@query("SELECT user_id, event_id, rank::INTEGER AS rank FROM (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS rank FROM events) WHERE rank <= 3")
def topk_per_query(spark, sf_dir):
    rows = table(spark, sf_dir, "events").select("user_id", "event_id", "value")
    return operators.tree_topk(rows, "user_id", [F.desc("value"), F.col("event_id")], 3).select("user_id", "event_id", "rank")


@query(core.BASE + """, x AS (SELECT qid, id FROM answer), y AS (SELECT qid, id FROM truth)
SELECT (SELECT count(*) FROM (SELECT * FROM x INTERSECT SELECT * FROM y)) AS both, (SELECT count(*) FROM (SELECT * FROM x EXCEPT SELECT * FROM y)) AS only_a, (SELECT count(*) FROM (SELECT * FROM y EXCEPT SELECT * FROM x)) AS only_b""")
def set_agreement(spark, sf_dir):
    o, q, p = core.anchored(spark, sf_dir)
    return operators.agreement(search.knn_approx(o, q, 10, p), linear.knn_exact(o, q, 10), ["qid", "id"])


# text, json, html, events -------------------------------------------------------------------------------
HASHED = """words AS (SELECT doc_id AS id, unnest(list_filter(string_split_regex(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')) AS word FROM documents),
counts AS (SELECT id, (('0x' || substr(md5(word), 1, 8))::BIGINT % 512)::INTEGER AS bucket, count(*) AS n FROM words GROUP BY 1, 2)"""


@query("WITH " + HASHED + " SELECT id, bucket, n FROM counts")
def text_hash_counts(spark, sf_dir):
    return vectors.hashed_counts(table(spark, sf_dir, "documents"), "doc_id", "text", 512)


@query(
    "WITH " + HASHED + """, docs AS (SELECT count(DISTINCT id) AS nd FROM words)
SELECT bucket AS dim FROM (SELECT bucket, row_number() OVER (ORDER BY round((sum(n * n) - sum(n) * sum(n)::DOUBLE / (SELECT nd FROM docs)) / ((SELECT nd FROM docs) - 1), 9) DESC, bucket) AS r FROM counts GROUP BY bucket) WHERE r <= 50"""
)
def top_variance_dims(spark, sf_dir):
    rows = vectors.hashed_text(table(spark, sf_dir, "documents"), "doc_id", "text", 512)
    return spark.createDataFrame([(j,) for j in vectors.top_variance_dims(rows, 50)], "dim int")


@query("SELECT event_id, (props::JSON ->> 'k')::INTEGER AS k FROM events")
def json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


@query("SELECT page_id, length(regexp_replace(html, '<[^>]*>', ' ', 'g')) AS n FROM pages")
def strip_html(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", " ")).cast("long").alias("n"))


def profile_sql(keys: str, source: str) -> str:
    n = ", ".join(f"count(*) FILTER (event_type = '{t}') AS n_{t}, round(coalesce(avg(value) FILTER (event_type = '{t}'), 0), 6) AS mean_{t}" for t in vectors.EVENT_TYPES)
    return f"SELECT user_id, start, {n} FROM {source} GROUP BY {keys}"


def profile_rows(df):
    cols = []
    for i, t in enumerate(vectors.EVENT_TYPES):
        cols += [F.get("vec", F.lit(i)).cast("long").alias(f"n_{t}"), F.round(F.get("vec", F.lit(i + 5)), 6).alias(f"mean_{t}")]
    return df.select("user_id", F.col("window.start").cast("double").cast("long").alias("start"), *cols)


@query(profile_sql("user_id, start", "(SELECT *, (floor(epoch(ts) / 86400) * 86400)::BIGINT AS start FROM events)"))
def event_profiles_tumbling(spark, sf_dir):
    return profile_rows(streaming.profiles(table(spark, sf_dir, "events"), "1 day"))


@query(profile_sql("user_id, start", "(SELECT *, (floor(epoch(ts) / 43200) * 43200 - s * 43200)::BIGINT AS start FROM events, (SELECT unnest([0, 1]) AS s))"))
def event_profiles_sliding(spark, sf_dir):
    return profile_rows(streaming.profiles(table(spark, sf_dir, "events"), "1 day", "12 hours"))


@query(
    profile_sql(
        "user_id, session, start",
        """(SELECT *, floor(min(epoch(ts)) OVER (PARTITION BY user_id, session))::BIGINT AS start FROM
 (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM
 (SELECT *, CASE WHEN epoch(ts) - lag(epoch(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 21600 THEN 0 ELSE 1 END AS new FROM events)))""",
    )
)
def event_sessions(spark, sf_dir):
    return profile_rows(streaming.profiles(table(spark, sf_dir, "events"), "", gap="6 hours"))


@query()
def knn_event_profiles(spark, sf_dir):
    rows = streaming.profiles(table(spark, sf_dir, "events"), "1 day")
    day = (F.col("window.start").cast("double") / 86_400).cast("long")
    rows = written(rows.select((F.col("user_id") * 100_000 + day).alias("id"), "vec"), "profiles")
    o, q = sources.split_every(rows)
    return core.tidy(search.knn_repeated(o, q, 10, r0=0.1))


@query()
def knn_lineitem_features(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").withColumn("days", F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")))
    # (order, line) is not unique: the id is a hash over all columns
    rows = rows.withColumn("id", F.xxhash64(*rows.columns)).dropDuplicates(["id"])
    features = written(vectors.numeric_features(rows, "id", ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "days"]), "features")
    o, q = sources.split_queries(features, 100)
    return core.tidy(search.knn_approx(o, q, 10, r0=0.01))


# index, streams, SQL --------------------------------------------------------------------------------------
@query(core.TWINS["knn_skip_k10"])
def index_build_search(spark, sf_dir):
    """Lists are written, then searched round by round."""
    o, q, p = core.anchored(spark, sf_dir)
    held = index.AnchoredIndex.build(o, scratch(spark, "index"), p, "long")
    out = held.knn_approx(q, 10, engine="rounds")
    held.drop()
    return core.tidy(out)


@query(core.TWINS["knn_skip_k10"])
def index_chosen_engine(spark, sf_dir):
    """The engine that the kept places of the lists speak for."""
    _, q, _ = core.anchored(spark, sf_dir)
    return core.tidy(core.stored(spark, sf_dir).knn_approx(q, 10))


@query(core.TWINS["decide_rc_nn"])
def index_decision(spark, sf_dir):
    _, q, _ = core.anchored(spark, sf_dir)
    return core.tidy(core.stored(spark, sf_dir).decide(q, 0.55))


@query(core.TWINS["knn_skip_k10"])
def index_updates(spark, sf_dir):
    """New and replaced objects, deletions, and objects that come back, in the lists."""
    o, q, p = core.anchored(spark, sf_dir)
    held = index.AnchoredIndex.build(o.where("id % 3 <> 0"), scratch(spark, "index"), p, "long")
    moved = F.transform("vec", lambda x: x + 1)
    held.append(o.where("id % 3 = 0 OR id % 7 = 0").withColumn("vec", moved), "wrong")
    held.delete(o.where("id % 5 = 0").select("id"), "gone")
    held.append(o.where("id % 3 = 0 OR id % 5 = 0 OR id % 7 = 0"), "late")
    held.append(o.where("id % 3 = 0 OR id % 5 = 0 OR id % 7 = 0"), "late")  # the same delta again changes nothing
    held.append(q.select((F.col("id") + 1_000_000).alias("id"), "vec"), "more")
    held.delete(q.select((F.col("id") + 1_000_000).alias("id")))
    out = held.knn_approx(q, 10, engine="rounds")
    held.drop()
    return core.tidy(out)


@query(core.TWINS["knn_skip_k10"])
def stream_append(spark, sf_dir):
    o, q, p = core.anchored(spark, sf_dir)
    source = scratch(spark, "stream-source")
    o.where("id % 2 = 1").repartition(2).write.parquet(source)
    held = index.AnchoredIndex.build(o.where("id % 2 = 0"), scratch(spark, "index"), p)
    stream = spark.readStream.schema("id long, vec array<double>").option("maxFilesPerTrigger", 1).parquet(source)
    streaming.append_index(stream, held, scratch(spark, "checkpoint")).awaitTermination()
    return core.tidy(held.knn_approx(q, 10))


@query(
    core.BASE
    + "\nSELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT qid, id, dist, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank FROM placed) WHERE rank <= 10"
)
def standing_queries(spark, sf_dir):
    o, q, p = core.anchored(spark, sf_dir)
    source, path = scratch(spark, "stream-source"), scratch(spark, "standing")
    o.repartition(3).write.parquet(source)
    stream = spark.readStream.schema("id long, vec array<double>").option("maxFilesPerTrigger", 1).parquet(source)
    run = streaming.standing_batches(stream, q, 10, p, path, scratch(spark, "checkpoint"))
    run.awaitTermination()
    rows = spark.read.parquet(f"{path}/{run.lastProgress['batchId'] if run.lastProgress else 0}")
    return core.tidy(operators.topk_per_key(rows, "qid", [F.col("dist"), F.col("id")], 10).select("qid", "rank", "id", "dist"))


@query(TWINS["standing_queries"])
def ann_udtf(spark, sf_dir):
    o, q, p = core.anchored(spark, sf_dir)
    udtf.register_ann(spark, q, p, 10)
    o.createOrReplaceTempView("anchorann_objects")
    return spark.sql(
        f"""SELECT qid, rank, id, round(dist, 4) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS rank FROM
 (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY rho, id) AS place FROM ann_arrivals(TABLE(anchorann_objects))) WHERE place <= {p.cap(10)}) WHERE rank <= 10"""
    )


@query(core.STEPS + f"\nSELECT qid, id, count(*)::INTEGER AS n FROM delta WHERE x <= {core.auto_width_anchored(2)!r} * 0.4 / 2 GROUP BY qid, id")
def sql_functions(spark, sf_dir):
    from .. import functions

    functions.register(spark)
    o, q, p = core.anchored(spark, sf_dir)
    a = core.lines.draw_lines(p.m, 64)
    index.project(o, a).createOrReplaceTempView("anchorann_o")
    index.project(q, a).createOrReplaceTempView("anchorann_q")
    return spark.sql(f"SELECT qid, id, n FROM (SELECT q.id AS qid, o.id, line_collisions(o.proj, q.proj, CAST({p.w!r} AS DOUBLE), CAST(0.4 AS DOUBLE)) AS n FROM anchorann_o o CROSS JOIN anchorann_q q) WHERE n > 0")


@query()
def near_duplicate_retrieval(spark, sf_dir):
    """Documents with an id divisible by 20 and all their near copies, however many: those whose counts differ as if
    up to about a tenth of the words were replaced, by an exact pass, and what a search for five returns.
    found: whether the search returned the pair."""
    docs = table(spark, sf_dir, "documents")
    rows = written(vectors.hashed_text(docs, "doc_id", "text", 256), "document-vectors")
    q = rows.where("id % 20 = 0")
    found = search.knn_approx(rows, q, 5, Params.anchored(rows.count(), 2.0)).select("qid", "id", "dist", F.lit(True).alias("found"))
    # a replaced word takes one from a count and adds one to another: 2 in the squared distance
    reach = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x) / 5)
    near = linear.within(rows, q.withColumn("reach", reach)).withColumn("found", F.lit(False))
    pairs = found.unionByName(near).where("qid <> id").groupBy("qid", "id").agg(F.min("dist").alias("dist"), F.max("found").alias("found"))
    return pairs.select("qid", "id", F.round("dist", 4).alias("dist"), (F.col("dist") == 0).alias("copy"), "found")


@query()
def near_duplicates_found(spark, sf_dir):
    """How many of the near copies and of the exact copies the search for five returns, and how many asked have any."""
    pairs = near_duplicate_retrieval(spark, sf_dir)
    return pairs.agg(F.count_distinct("qid").alias("asked"), F.count("*").alias("pairs"), F.count_if("found").alias("pairs_found"), F.count_if("copy").alias("copies"), F.count_if(F.col("copy") & F.col("found")).alias("copies_found"))
