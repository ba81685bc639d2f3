import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from anchorann import functions, operators, registry, session, sources, streaming, vectors

from .conftest import DATA


def test_range_join_is_exact_and_has_no_nested_loop(spark, capsys):
    points = spark.createDataFrame([(i, float(x)) for i, x in enumerate([-7.5, -1, 0, 0.5, 1, 3, 1e6])], "i int, x double")
    ranges = spark.createDataFrame([(0, -1.0, 0.5), (1, 1.0, 1.0), (2, -1e7, 1e7), (3, 2.0, 1.0)], "j int, lo double, hi double")
    got = operators.range_join(points, ranges, "x", "lo", "hi", 1.0)
    want = points.crossJoin(ranges).where("x BETWEEN lo AND hi")
    key = lambda df: sorted((r["i"], r["j"]) for r in df.collect())
    assert key(got) == key(want)
    got.explain()
    text = capsys.readouterr().out
    assert "CartesianProduct" not in text and "NestedLoop" not in text


def test_asof_takes_ties_on_both_sides(spark):
    left = spark.createDataFrame([(1, 5.0), (2, 1.0)], "q int, x double").withColumn("g", F.lit(0))
    right = spark.createDataFrame([(10, 5.0), (11, 4.0), (12, 9.0)], "v int, x double").withColumn("g", F.lit(0))
    got = {r["q"]: r for r in operators.asof_nearest(left, right, ["g"], "x", "v").collect()}
    assert (got[1]["below"]["v"], got[1]["above"]["v"]) == (10, 10)
    assert got[2]["below"] is None and got[2]["above"]["v"] == 11


def test_sql_functions(spark):
    functions.register(spark)
    row = spark.sql("SELECT l2_distance(array(0D, 0D), array(3D, 4D)) d, line_collisions(array(0D, 2D), array(1D, 0D), 2D, 1D) n, arrival_width(array(0D, 5D), array(1D, 1D), 2) w, anchor_level(3D, 2D, 2D) j").first()
    assert tuple(row) == (5.0, 1, 4.0, 2)
    got = spark.range(1).select(functions.normal_cdf_col(F.lit(1.0)).alias("p"), functions.zorder_key(F.array(F.lit(1), F.lit(0)), 2, 3).alias("z")).first()
    assert abs(got["p"] - 0.8413447) < 1e-6 and got["z"] == 2


def test_vectorisers(spark):
    docs = spark.createDataFrame([(1, "a b a"), (2, ""), (3, None), (4, "B")], "id long, t string")
    got = {r["id"]: r["vec"] for r in vectors.hashed_text(docs, "id", "t", 16).collect()}
    assert set(got) == {1, 4} and sum(got[1]) == 3 and max(got[1]) >= 2
    counts = vectors.hashed_counts(docs, "id", "t", 16)
    assert {r["id"]: r["vec"] for r in vectors.dense(counts, 16).collect()} == got
    rows = spark.createDataFrame([(1, [0.0, 1.0]), (2, [2.0, 1.0])], "id long, vec array<double>")
    assert vectors.top_variance(rows, 1)[1] == [0]
    assert [r["vec"] for r in vectors.integerize(rows, 10).orderBy("id").collect()] == [[0.0, 5.0], [10.0, 5.0]]


def test_text_vectors_come_in_small_batches(spark, monkeypatch):
    monkeypatch.setattr(vectors, "AT_ONCE", 3 * 64 * 8)
    docs = spark.createDataFrame([(i % 20, f"Ein Wort, ein {i} \u00c9t\u00e9") for i in range(30)] + [(98, None), (99, ".")], "id long, t string")
    want = {(r["id"], r["bucket"]): r["n"] for r in vectors.hashed_counts(docs, "id", "t", 64).collect()}
    got = {(r["id"], j): x for r in vectors.hashed_text(docs, "id", "t", 64).collect() for j, x in enumerate(r["vec"]) if x}
    assert got == want
    wide = session.written(vectors.hashed_text(docs, "id", "t", 64), "vectors", 3)
    groups = [pq.ParquetFile(f.removeprefix("file://")).metadata for f in wide.inputFiles()]
    assert max(m.row_group(i).num_rows for m in groups for i in range(m.num_row_groups)) <= 3
    wide.discard()


def test_variances_are_those_of_spark(spark):
    rows = spark.createDataFrame([(i, [float((i * j) % 7) if (i + j) % 5 else None for j in range(12)]) for i in range(40)], "id long, vec array<double>")
    each = rows.select(F.posexplode("vec").alias("j", "x")).groupBy("j").agg(F.round(F.var_samp("x"), 9).alias("v")).orderBy(F.desc("v"), "j")
    for keep in (1, 4, 12):
        assert vectors.top_variance_dims(rows, keep) == sorted(r["j"] for r in each.limit(keep).collect())


def test_late_rows_are_dropped(spark, tmp_path):
    at = lambda h: f"2024-01-01 {h:02d}:00:00"
    for i, hours in enumerate([[1], [20], [2, 21], [23]]):
        spark.createDataFrame([(7, at(h), "click", 1.0) for h in hours], "user_id long, ts string, event_type string, value double").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in{i}")
    schema = spark.read.parquet(f"{tmp_path}/in0").schema
    import shutil

    source = tmp_path / "source"
    source.mkdir()
    stream = spark.readStream.schema(schema).parquet(str(source))
    run = streaming.profiles(stream, "1 hour", late="2 hours").writeStream.format("memory").queryName("late_profiles").outputMode("append").option("checkpointLocation", f"{tmp_path}/c").start()
    for i in range(4):
        for f in (tmp_path / f"in{i}").glob("part*.parquet"):
            shutil.copy(f, source / f"{i}-{f.name}")
        run.processAllAvailable()
    run.stop()
    got = {r["window"]["start"].hour: r["vec"][3] for r in spark.sql("SELECT * FROM late_profiles").collect()}
    assert got.get(1) == 1.0 and 2 not in got and got.get(20) == 1.0


@pytest.mark.parametrize("name", ["w16_skip_example", "knn_skip_k10", "stream_append", "standing_queries", "ann_udtf", "index_updates", "near_duplicates_found"])
def test_registered_queries_run(spark, name):
    assert registry.queries()[name](spark, DATA).count() > 0


def test_every_twin_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_twins_agree(spark):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in ("embeddings", "events", "labels", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    for name in ("knn_skip_k10", "fixed_grid_knn", "zforest_candidates", "compound_knn", "event_profiles_sliding"):
        df = registry.queries()[name](spark, DATA)
        want = con.execute(registry.oracle_sql()[name]).fetchall()
        names = [d[0] for d in con.description]
        assert sorted(map(tuple, df.select(*names).collect())) == sorted(want), name


TABLES = ["auto_width", "base_size_table", "bounds_table", "collision_curve", "collision_gap", "cost_estimates", "forest_size_table", "index_size_model", "scan_pages_table", "threshold_table"]


@pytest.mark.parametrize("name", [*TABLES, "w16_skip_example"])
def test_parameters_come_from_a_table(spark, name):
    from anchorann import metrics

    duckdb = pytest.importorskip("duckdb")
    before = metrics.spark_metrics(spark)["last"]
    df = registry.queries()[name](spark, DATA)
    got = df.collect()
    assert metrics.spark_metrics(spark, before)["input_bytes"] > 50_000
    if name == "w16_skip_example":
        levels = {s: [r["level"] for r in got if r["schedule"] == s] for s in ("static", "skip")}
        assert len(levels["skip"]) < len(levels["static"]) and set(levels["skip"]) <= set(range(63))
        return
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{DATA}/embeddings.parquet'")
    want = con.execute(registry.oracle_sql()[name]).fetchall()
    names = [d[0] for d in con.description]
    assert len(want) >= 5 and sorted(map(tuple, df.select(*names).collect())) == sorted(want)


@pytest.mark.parametrize("name", ["arrival_width", "collision_counts", "frequent_objects", "fixed_grid_counts"])
def test_pairs_are_met_without_a_shuffle(spark, monkeypatch, name):
    """Any number of queries, and no row a line and pair in an exchange: a join of lines would not fit the disk."""
    from anchorann import search
    from anchorann.session import explain_plan

    duckdb = pytest.importorskip("duckdb")
    monkeypatch.setattr(search, "MOST_QUERIES", 10)  # 25 queries: three passes
    df = registry.queries()[name](spark, DATA)
    assert "Exchange" not in explain_plan(df) and "Join" not in explain_plan(df)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{DATA}/embeddings.parquet'")
    want = con.execute(registry.oracle_sql()[name]).fetchall()
    assert sorted(map(tuple, df.select(*[d[0] for d in con.description]).collect())) == sorted(want)


def test_standing_queries_keep_the_cap_in_state(spark, tmp_path):
    from anchorann.plans import core

    o, q, p = core.anchored(spark, DATA)
    q = q.where("id IN (0, 20)")
    o.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("id long, vec array<double>").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    writer = streaming.standing_knn(stream, q, 5, p).writeStream.format("memory").queryName("standing_top").outputMode("update")
    writer.option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    rows = [r for r in spark.sql("SELECT * FROM standing_top").collect()]
    last = {(r["qid"], r["rank"]): r["id"] for r in rows}  # later batches come after earlier ones
    from anchorann import search

    found = search.arrivals(o, q, p, 5).where("kind = 0").collect()
    for qid in (0, 20):
        first = sorted((r for r in found if r["qid"] == qid), key=lambda r: (r["a"], r["key"], r["id"]))[: p.cap(5)]
        want = [r["id"] for r in sorted(first, key=lambda r: (r["dist"], r["id"]))[:5]]
        assert [last[qid, k + 1] for k in range(5)] == want


def test_stream_stream_interval_join_and_dedup(spark, tmp_path):
    at = lambda m: f"2024-01-01 05:{m:02d}:00"
    left = [(1, at(0)), (1, at(0)), (2, at(10)), (3, at(20))]
    right = [(1, at(4)), (1, at(9)), (2, at(40)), (3, at(18))]
    for name, rows in (("a", left), ("b", right)):
        spark.createDataFrame(rows, "id long, ts string").withColumn("ts", F.col("ts").cast("timestamp")).write.parquet(f"{tmp_path}/{name}")
    read = lambda name: sources.stream(spark, f"{tmp_path}/{name}", "id long, ts timestamp")
    assert streaming.dedup_ids(sources.rate(spark), "ts", "1 hour").isStreaming

    def run(df, name):
        df.writeStream.format("memory").queryName(name).option("checkpointLocation", f"{tmp_path}/c-{name}").trigger(availableNow=True).start().awaitTermination()
        return [tuple(r) for r in spark.sql(f"SELECT * FROM {name}").collect()]

    assert sorted(r[0] for r in run(streaming.dedup_ids(read("a"), "ts", "1 hour").select("id"), "once")) == [1, 2, 3]
    met = streaming.interval_join(read("a"), read("b"), "id", "5 minutes", "1 hour").select(F.col("a.id"), F.minute("b.ts"))
    assert sorted(run(met, "met")) == [(1, 4), (1, 4), (3, 18)]


def test_searches_on_streams_and_in_sql_take_any_number_of_queries(spark, monkeypatch, tmp_path):
    from anchorann import search, udtf
    from anchorann.plans import core

    o, q, p = core.anchored(spark, DATA)
    want = sorted((r["qid"], r["id"]) for r in search.knn_approx(o, q, 3, p).collect())
    monkeypatch.setattr(search, "MOST_QUERIES", 10)  # 25 queries: three passes
    assert sorted((r["qid"], r["id"]) for r in search.knn_approx(o, q, 3, p).collect()) == want
    o.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("id long, vec array<double>").parquet(f"{tmp_path}/in")
    o.createOrReplaceTempView("all_objects")
    for n, asked in ((25, q), (0, q.where("false"))):
        name = f"arrived_{n}"
        streaming.stream_arrivals(stream, asked, p, 3).writeStream.format("memory").queryName(name).option("checkpointLocation", f"{tmp_path}/c{n}").trigger(availableNow=True).start().awaitTermination()
        assert spark.sql(f"SELECT DISTINCT qid FROM {name}").count() == n
        udtf.register_ann(spark, asked, p, 3, f"ann_{n}")
        assert spark.sql(f"SELECT DISTINCT qid FROM ann_{n}(TABLE(all_objects))").count() == n


def test_text_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (2, None)], "id long, t string")
    df.write.json(f"{tmp_path}/j")
    df.write.csv(f"{tmp_path}/c")
    df.select("id").withColumn("id", F.col("id").cast("string")).write.text(f"{tmp_path}/t")
    for kind, place in (("json", "j"), ("csv", "c")):
        assert sorted((r["id"], r["t"]) for r in sources.read_text(spark, f"{tmp_path}/{place}", kind, "id long, t string").collect()) == [(1, "a"), (2, None)]
    assert sorted(r["value"] for r in sources.read_text(spark, f"{tmp_path}/t", "text").collect()) == ["1", "2"]


def test_approximate_quantiles_are_near_the_exact_ones(spark):
    from anchorann.plans import core

    o, _, _ = core.long_index(spark, DATA)
    exact = {r["line"]: r["q"] for r in o.groupBy("line").agg(F.percentile("proj", F.array(*map(F.lit, (0.45, 0.5, 0.55)))).alias("q")).collect()}
    for r in registry.queries()["approximate_quantiles"](spark, DATA).collect():
        low, _, high = exact[r["line"]]
        assert low <= r["median"] <= high and low <= r["quartiles"][1] <= high and 425 <= r["ids"] <= 525


def test_costs_of_engines(spark):
    rows = {r["engine"]: r for r in registry.queries()["physical_cost"](spark, DATA).collect()}
    assert set(rows) == {"linear", "onepass", "rounds"} and all(r["tasks"] > 0 and r["input_bytes"] > 0 and r["shuffle_bytes"] > 0 for r in rows.values())


def test_near_copies_are_all_retrieved(spark, tmp_path):
    words = [f"w{i}" for i in range(60)]
    texts = {i: " ".join(words) for i in range(0, 12)}  # twelve copies
    texts |= {i: " ".join(words[:-2] + [f"x{i}", f"y{i}"]) for i in range(12, 20)}  # near copies
    texts |= {i: " ".join(f"z{i}_{j}" for j in range(60)) for i in range(20, 41)}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    rows = registry.queries()["near_duplicate_retrieval"](spark, str(tmp_path)).collect()
    assert {r["id"] for r in rows if r["qid"] == 0 and r["copy"]} == set(range(1, 12))
    assert {r["id"] for r in rows if r["qid"] == 0} >= set(range(1, 20))
    assert {r["qid"] for r in rows} == {0, 20, 40}


def test_line_queries_take_all_lines(spark):
    from anchorann.plans import core

    m = core.anchored(spark, DATA)[2].m
    for name in ("asof_nearest", "range_frame_density"):
        assert {r["line"] for r in registry.queries()[name](spark, DATA).select("line").distinct().collect()} == set(range(m))
