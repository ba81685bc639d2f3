from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from anchorann import bandjoin, index, metrics, registry, rounds, search, sources, vectors
from anchorann.baselines import compound, fixed_grid, linear, zforest
from anchorann.params import Params

from .conftest import DATA


@pytest.fixture(scope="module")
def sets(spark):
    rows = vectors.from_embeddings(sources.load(spark, DATA, "embeddings"))
    o, q = rows.where("id >= 6"), rows.where("id < 6")
    return o.persist(), q.persist(), Params.anchored(494, 2.0, r0=0.1)


def rows(df):
    return sorted((r["qid"], r["rank"], r["id"], r["level"]) for r in df.collect())


@pytest.mark.parametrize("schedule", ["static", "skip"])
@pytest.mark.parametrize("stop", ["mid_round", "end_of_round"])
def test_engines_agree(sets, schedule, stop):
    o, q, p = sets
    one = [rows(search.knn_approx(o, q, 5, p, schedule=schedule, stop=stop, engine=e)) for e in ("onepass", "sql")]
    assert one[0] == one[1]
    few = Params.anchored(494, 3.0, r0=0.05)  # fewer lists
    assert rows(search.knn_approx(o, q, 5, few, schedule=schedule, stop=stop, engine="rounds")) == rows(search.knn_approx(o, q, 5, few, schedule=schedule, stop=stop))


@pytest.mark.parametrize("c", [2.0, 1.2])
def test_one_pass_is_the_literal_definition(sets, c):
    o, q, p = sets
    p = p if c == 2.0 else Params.anchored(494, c, r0=0.1)
    x = np.array([r["vec"] for r in o.orderBy("id").collect()])
    ids = [r["id"] for r in o.orderBy("id").collect()]
    kernel = search.Kernel(p, 64)
    got = {(r["qid"]): r for r in metrics.rounds_visited(search.resolve(search.arrivals(o, q, p, 5), p, 5, schedule="static")).collect()}
    for r in q.collect():
        h, y, level = np.abs(kernel.project(x) - kernel.project(np.array([r["vec"]]))), np.array(r["vec"]), 0
        dist = np.sqrt(((x - y) ** 2).sum(1))
        while True:
            frequent = (h <= kernel.halves[level]).sum(1) >= p.l
            if (dist[frequent] <= kernel.good[level]).sum() >= 5 or frequent.sum() >= p.cap(5) or frequent.all():
                break
            level += 1
        assert got[r["id"]]["stop_level"] == level, ids[0]
    # the answers are the nearest of the first frequent ones
    answers = {(r["qid"], r["rank"]): r["id"] for r in search.knn_approx(o, q, 5, p, schedule="static").collect()}
    for r in q.collect():
        h, y = np.abs(kernel.project(x) - kernel.project(np.array([r["vec"]]))), np.array(r["vec"])
        rho, dist = np.sort(h, axis=1)[:, p.l - 1], np.sqrt(((x - y) ** 2).sum(1))
        first = np.lexsort((ids, rho))[: p.cap(5)]
        first = [i for i in first if rho[i] <= kernel.halves[got[r["id"]]["stop_level"]]]
        assert [answers[r["id"], k + 1] for k in range(5)] == [ids[i] for i in sorted(first, key=lambda i: (dist[i], ids[i]))[:5]]


def test_skip_visits_fewer_rounds_and_ends_no_earlier(sets):
    o, q, _ = sets
    tiny = Params.anchored(494, 2.0, r0=1e-6)
    found = search.arrivals(o, q, tiny, 10)
    a, b = ({r["qid"]: r for r in metrics.rounds_visited(search.resolve(found, tiny, 10, schedule=s)).collect()} for s in ("static", "skip"))
    for qid in a:
        assert b[qid]["stop_level"] >= a[qid]["stop_level"]
        assert b[qid]["rounds"] < a[qid]["rounds"]


def test_answers_are_sound(sets):
    o, q, p = sets
    truth = linear.knn_exact(o, q, 10)
    found = search.knn_approx(o, q, 10, p)
    assert metrics.overall_ratio(found, truth, 10).first()["ratio"] >= 1
    per = found.groupBy("qid").agg(F.count("*").alias("n"), F.count_distinct("id").alias("d")).collect()
    assert all(r["n"] == r["d"] == 10 for r in per)
    exact = search.knn_approx(o, q, 10, Params.anchored(494, 2.0, beta=0.999, r0=50.0))
    assert [r[:3] for r in rows(exact)] == sorted((r["qid"], r["rank"], r["id"]) for r in truth.collect())
    same = lambda e: sorted((r["qid"], r["rank"], r["id"]) for r in linear.knn_exact(o, q, 10, engine=e).collect())
    assert same("arrow") == same("sql")


def test_small_and_filtered_sets_are_exact(sets):
    o, q, _ = sets
    few = o.limit(40).persist()
    found = search.knn_approx(few, q, 45, r0=0.1)  # more than there are: the search ends when all have been seen
    assert [r[:3] for r in rows(found)] == sorted((r["qid"], r["rank"], r["id"]) for r in linear.knn_exact(few, q, 45).collect())


def test_decision(sets):
    o, q, p = sets
    assert all(r["found"] for r in search.decide_rc_nn(o, q, 1.0, p).collect())
    none = search.decide_rc_nn(o, q, 1e-6, p).collect()
    assert len(none) == 6 and not any(r["found"] or r["id"] is not None for r in none)


def test_skip_example():
    bits = [0, 0]
    halves = [2.0 * 2**j / 2 for j in range(63)]
    level = lambda x: next(j for j, h in enumerate(halves) if h >= abs(x))
    for place in ((3.0, 6.0), (0.5, 3.2), (-3.5, -0.4)):
        for i in (0, 1):
            bits[i] |= 1 << level(place[i])
    assert search.visited_levels(bits, 2, "static") == [0, 1, 2]
    assert search.visited_levels(bits, 2, "skip") == [0, 2]


def test_grid_edges():
    grid = lambda x: np.floor(x / 1.0)
    q, near, far = 0.95, 1.05, 0.40
    assert grid(q) != grid(near) and grid(q) == grid(far)
    assert abs(q - near) <= 0.5 < abs(q - far)
    assert [int(np.floor(b / 2)) for b in (-1, -2, 0)] == [-1, -1, 0]


def by_every_radius(kernel, h, q):
    """Arrival levels of a grid by the definition: cut at all radii."""
    level = np.full(h.shape[1], search.NEVER)
    for j in range(search.LAST, -1, -1):
        there = (np.floor(h / float(kernel.params.c) ** j) == np.floor(q[:, None] / float(kernel.params.c) ** j)).sum(0) >= kernel.params.l
        level[there] = j
    return level


@pytest.mark.parametrize("c, span, spread", [(2, 1, 0.3), (2, 2**10, 0.3), (3, 1, 40.0), (2, 2**40, 1e-3)])
@pytest.mark.parametrize("cap", [7, 60, 5_000])
def test_grid_arrivals_are_those_of_every_radius(c, span, spread, cap):
    rng = np.random.default_rng(3)
    x, qx = rng.normal(size=(900, 8)) * spread, rng.normal(size=(5, 8)) * spread
    x[100:140] = qx[0]
    x[3] = np.nan
    p = Params.static(900, c, r0=0.1)
    kernel = search.GridKernel(p, 8, shift_span=p.w * span)
    qh, ids = kernel.project(qx), rng.permutation(900)
    held = search.Collector(kernel, np.arange(5), qx, qh, cap)
    for i in range(0, 900, 128):
        held.add(ids[i : i + 128], x[i : i + 128])
    h = np.ascontiguousarray(kernel.project(x).T)
    for j in range(5):
        level = by_every_radius(kernel, h, qh[j])
        first = np.lexsort((ids, level))[:cap]
        got = np.lexsort((held.kept[j][2], held.kept[j][0]))
        assert held.kept[j][2][got].tolist() == ids[first].tolist() and held.kept[j][0][got].tolist() == level[first].tolist()


def test_grid_is_cut_at_the_radii_that_change_it():
    kernel = search.GridKernel(Params.static(900, 2, r0=0.1), 8)
    # buckets on the other side of 0 never meet the query's: no reason to cut them at all 63 radii
    assert len(kernel.cuts(np.array([[-9.0, 9.0, 3.0]]))) == 5
    assert kernel.prepare(np.array([[-9.0, 9.0, 3.0]]))[0].dtype == np.int8


def test_bounds_of_buckets_are_inside(spark):
    long = spark.createDataFrame([(0, 1.0, 1), (0, 2.0, 2), (0, 2.5, 3), (0, -1.0, 4)], "line int, proj double, id long")
    assert sorted(r["id"] for r in index.anchor_bucket(long, 0, 1.0, 1.0, 2.0).collect()) == [1, 2]
    assert sorted(r["id"] for r in index.bucket_ring(long, 0, 1.0, 1.0, 2.0, 4.0).collect()) == [3, 4]


def test_baselines(sets):
    o, q, _ = sets
    assert fixed_grid.knn_approx(o, q, 5, r0=0.1).count() == 30
    assert zforest.knn_approx(o, q, 5, r0=0.1).count() == 30
    forest = zforest.Forest(64, 3, r0=0.1)
    cells = forest.cells(np.array([r["vec"] for r in o.limit(50).collect()]))
    keys = np.unpackbits(forest.keys(cells), axis=2)[:, :, : forest.u * forest.v]
    for i in range(1, 50):
        want = [next((b for b in range(keys.shape[2]) if keys[0, t, b] != keys[i, t, b]), keys.shape[2]) for t in range(3)]
        assert forest.prefix(cells[i : i + 1], cells[0])[0].tolist() == want
    with pytest.raises(ValueError):
        zforest.knn_approx(o, q, 5, c=1.5)
    plain = compound.candidate_pairs(o, q, 3, 4, r0=0.25).count()
    assert compound.candidate_pairs(o, q, 3, 4, r0=0.25, probes=3, probe_radius=0.2).count() >= plain


def test_index_updates_and_statistics(spark, sets, tmp_path):
    o, q, _ = sets
    p = Params.anchored(494, 3.0, r0=0.05)
    for layout in ("long", "wide"):
        held = index.AnchoredIndex.build(o.where("id % 2 = 0"), f"file://{tmp_path}/{layout}", p, layout)
        held.append(o.where("id % 2 = 1"), "x")
        held.delete(spark.createDataFrame([(10,), (30,)], "id long"))
        engines = ["rounds", "onepass"] if layout == "long" else ["onepass"]
        for engine in engines:
            assert rows(held.knn_approx(q, 5, engine=engine)) == rows(search.knn_approx(o.where("id NOT IN (10, 30)"), q, 5, p))
        # back after deletion; an id that is there is replaced; a replayed part replaces itself
        moved = o.where("id = 50").withColumn("vec", F.transform("vec", lambda x: x + 0.01))
        for _ in range(2):
            held.append(o.where("id = 30").unionByName(moved), "back")
        want = o.where("id NOT IN (10, 50)").unionByName(moved)
        assert held.objects().count() == held.count() == 493 and held.long().count() == 493 * p.m
        for engine in engines:
            assert rows(held.knn_approx(q, 5, engine=engine)) == rows(search.knn_approx(want, q, 5, p))
        assert held.line_statistics().count() == p.m
        again = held.compact(f"file://{tmp_path}/{layout}-b")
        assert again.objects().count() == 493 and again.manifest["n"] == 493 and again.objects().where("id = 30").count() == 1


def test_lists_are_read_by_ranges(spark, tmp_path, capsys):
    """A narrow search reads a part of the entries, by filters that reach the files."""
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.standard_normal((4_000, 16)) * 100, rng.standard_normal((12, 16)) * 0.01])
    o = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>").persist()
    q = spark.createDataFrame([(-1, [0.0] * 16), (-2, x[7].tolist())], "id long, vec array<double>")
    p = Params.anchored(4_012, 2.0, r0=0.05)
    held = index.AnchoredIndex.build(o, f"file://{tmp_path}/a", p, "long")
    (done,) = rounds.rounds(held, q, 1)
    entries = sum(r[1] for r in done.report)
    assert 0 < entries < 0.2 * 4_012 * p.m
    for schedule in ("skip", "static"):
        assert rows(held.knn_approx(q, 1, engine="rounds", schedule=schedule)) == rows(search.knn_approx(o, q, 1, p, schedule=schedule))
    index.anchor_bucket(held.long(), 3, 0.5, p.w, 1.0).explain("formatted")
    text = capsys.readouterr().out
    assert "PushedFilters" in text and "GreaterThanOrEqual(proj" in text and "EqualTo(line,3)" in text
    held.slices(np.full((1, p.m), -1.0), np.full((1, p.m), 1.0)).explain("formatted")
    assert "Or(" in capsys.readouterr().out
    shares = held.bucket_shares(q, [0.05, 5.0, 1e6])
    assert shares[0] < shares[1] < shares[2] == 1.0
    # where the cap of candidates lies in narrow buckets, rounds; where it is a large part of all, or all share one, a pass
    assert held.choose_engine(q, 1) == "onepass"
    held.params = replace(p, beta=0.002)
    assert held.choose_engine(q, 1) == "rounds"
    held.params = replace(p, beta=0.002, r0=1e5)
    assert held.choose_engine(q, 1) == "onepass"
    held.params = p
    # each round reads its rings alone: all of them together are the last bucket
    (done,) = rounds.rounds(held, q.where("id = -2"), 3, "static")
    h = np.abs(done.kernel.project(x) - done.qh)
    last = done.kernel.halves[done.walks[0].seen[-1]]
    assert sum(r[1] for r in done.report) <= (h <= last).sum() + 2 * p.m * len(done.report)


def test_ranges_are_joined():
    lo, hi = np.array([5.0, 0.0, 0.5, 9.0, 20.0]), np.array([6.0, 1.0, 2.0, 10.0, 21.0])
    assert index.joined_ranges(lo, hi, 10) == [(0.0, 2.0), (5.0, 6.0), (9.0, 10.0), (20.0, 21.0)]
    assert index.joined_ranges(lo, hi, 2) == [(0.0, 10.0), (20.0, 21.0)] and index.joined_ranges(lo, hi, 1) == [(0.0, 21.0)]


def test_joins_agree_with_searches(sets, monkeypatch):
    o, _, p = sets
    want = rows(search.knn_approx(o, o, 3, p))
    assert rows(search.ann_join(o, o, 3, p)) == want and rows(search.ann_join(o, o, 3, p, block=100)) == want
    some = o.where("id < 40")
    assert rows(bandjoin.band_join(some, o, 3, p)) == rows(search.knn_approx(o, some, 3, p, schedule="static", stop="end_of_round"))
    assert search.ann_join(o.where("false"), o, 3, p).count() == 0 and bandjoin.band_join(o.where("false"), o, 3, p).count() == 0


def test_wide_bands_join_no_hits(sets, monkeypatch):
    o, q, p = sets
    want = rows(search.knn_approx(o, q, 3, p, schedule="static", stop="end_of_round"))
    with monkeypatch.context() as m:
        m.setattr(bandjoin, "rings", lambda *_: pytest.fail("a row a hit"))
        assert rows(bandjoin.band_join(q, o, 3, p)) == want
        few = o.where("id < 8")  # no k of them
        assert rows(bandjoin.band_join(q, few, 3, p)) == rows(search.knn_approx(few, q, 3, p, schedule="static", stop="end_of_round"))
    # the second round is wide: rows of the first stay as they are
    half, hits = iter([False, True]), bandjoin.hits
    wide = replace(p, r0=1.0)
    monkeypatch.setattr(bandjoin, "hits", lambda *a: hits(*a) if next(half) else 0)
    assert rows(bandjoin.band_join(q, o, 3, wide)) == rows(search.knn_approx(o, q, 3, wide, schedule="static", stop="end_of_round"))


def test_many_tasks_meet_in_groups(sets, monkeypatch):
    o, q, p = sets
    want = rows(search.knn_approx(o, q, 5, p))
    monkeypatch.setattr(search, "FANOUT", 2)
    monkeypatch.setattr(search, "tasks_of", lambda _: 7)
    assert rows(search.knn_approx(o.repartition(7), q, 5, p)) == want


def test_searches_that_end_with_their_round_keep_what_can_count(sets):
    o, q, p = sets
    far = o.select((F.col("id") + 10_000).alias("id"), F.transform("vec", lambda x: x * 1_000).alias("vec"))
    rows_of = search.arrivals(o.unionByName(far).repartition(3), q, p, 5, stop="end_of_round", ends=("skip", "median")).where("kind = 0")
    assert rows_of.where("id >= 10000").count() == 0 and rows_of.count() > 0


def test_bitmaps_are_those_of_all_distances():
    rng = np.random.default_rng(4)
    kernel = search.Kernel(Params.anchored(1_000, 2.0, r0=0.01), 6)
    x, q = rng.standard_normal((700, 6)) * 5, rng.standard_normal((9, 6))
    level = np.searchsorted(kernel.halves, np.abs(kernel.project(x)[:, None] - kernel.project(q)[None]))
    want = np.bitwise_or.reduce(np.int64(1) << np.minimum(level, search.LAST), axis=0)
    assert np.array_equal(kernel.occupied(kernel.project(x).T, kernel.project(q)), want)


def test_success_and_collision_rates(sets):
    o, q, _ = sets
    x, y = np.array(q.first()["vec"]), np.array(o.first()["vec"])
    p = Params.anchored(494, 2.0, m=4000, l=1)
    delta = np.abs(search.Kernel(p, 64).lines @ (x - y))
    s = np.linalg.norm(x - y)
    from anchorann.params import collision_anchored

    assert abs((delta <= p.w / 2).mean() - collision_anchored(s, p.w)) < 3 * 0.5 / np.sqrt(4000)


def test_plans(sets, capsys):
    o, q, p = sets
    found = search.answer(search.resolve(search.arrivals(o, q, p, 5), p, 5), 5)
    found.explain()
    assert "WindowGroupLimit" in capsys.readouterr().out


def test_places_in_buckets_are_those_of_distances():
    rng = np.random.default_rng(5)
    h, asked, halves = rng.normal(size=(300, 40)), rng.normal(size=(6, 40)), rng.uniform(0.01, 3, 6)
    places, first, width = metrics.bucket_places(h, asked, halves)
    assert places.dtype == np.uint16
    for j in range(6):
        want = (np.abs(h - asked[j]) <= halves[j]).sum(1)
        assert search.rows_true(places - first[j][:, None] < width[j][:, None]).tolist() == want.tolist()


def test_success_rate_runs_all_queries_by_all_seeds(spark):
    rows = vectors.from_embeddings(sources.load(spark, DATA, "embeddings"))
    o, q = rows.where("id % 20 <> 0"), rows.where("id % 20 = 0")
    got = [tuple(r) for r in registry.queries()["success_rate"](spark, DATA).collect()]
    assert {r[0] for r in got} == set(range(200))
    asked = q.count()
    assert asked > 2 and all(abs(x * asked - round(x * asked)) < 1e-9 for r in got for x in r[1:])
    # one seed by the search itself
    some = q.where("id < 60")
    truth = linear.knn_exact(o, some, 1)
    best = {r["qid"]: r["dist"] for r in truth.collect()}
    hits = 0
    for qid in best:
        params = Params.anchored(o.count(), 1.2, r0=best[qid])
        found = search.arrivals(o, some.where(f"id = {qid}"), params, 1, stop="end_of_round", seed=3)
        hits += found.where(f"kind = 0 and a = 0 and dist <= {best[qid]!r} * (1 + 1e-9)").count() > 0
    assert len(best) == 3 and abs(metrics.success_rate(o, some, 1.2, range(3, 4), truth).first()["p1"] - hits / 3) < 1e-9


def test_forest_of_the_experiments_has_all_its_trees(spark, monkeypatch):
    from anchorann import workloads

    rng = np.random.default_rng(3)
    rows = spark.createDataFrame([(i, rng.normal(size=64).tolist()) for i in range(320)], "id long, vec array<double>")
    monkeypatch.setitem(workloads.CORPORA, "X", (64, 0.1, 64))
    monkeypatch.setattr(workloads, "corpus", lambda *_: rows)
    run = workloads.Run(spark, DATA, "X")
    got = run.frame(run.measure("forest")).first()
    n = 320 - workloads.ASKED
    trees = int(np.ceil(np.sqrt(64 * n / 16)))
    assert got["m"] == trees and got["index_bytes"] == trees * n * (4 * 64 + 12)


def test_sorted_trees_meet_what_a_pass_meets(spark, sets, tmp_path):
    o, q, _ = sets
    held = zforest.ForestIndex.build(o, f"file://{tmp_path}/f", 4, r0=0.1)
    for k, budget in ((5, 40), (400, None)):
        want = sorted(map(tuple, zforest.knn_approx(o, q, k, 4, r0=0.1, budget=budget).collect()))
        assert sorted(map(tuple, held.knn_approx(q, k, budget).collect())) == want
    ids, x = search.query_blocks(q)[0]
    assert 0 < held.search(ids, x, 5)[1] <= 4 * 494
    near = spark.createDataFrame([(i, [float(i * 1_000 + j % 7) for j in range(8)]) for i in range(2_000)], "id long, vec array<double>")
    narrow = zforest.ForestIndex.build(near, f"file://{tmp_path}/n", 3, v=20, r0=1.0)
    found, read = narrow.search(np.array([1]), np.array([[5_000.0] * 8]), 2, budget=8)
    assert {5, 4} <= {r[1] for r in found[0]} and read < 0.2 * 3 * 2_000


def test_a_forest_task_keeps_only_what_a_search_can_take(sets):
    o, q, _ = sets
    forest = zforest.Forest(64, 4, 7, 12, r0=0.1)
    qids, qx = search.query_blocks(q)[0]
    cells = forest.cells(np.array([r["vec"] for r in o.orderBy("id").collect()]))
    held, asked = zforest.words(forest.keys(cells)), zforest.words(forest.keys(forest.cells(qx)))
    for j in range(len(qids)):
        assert zforest.longest_prefix(held, asked[:, :, j], 84).tolist() == forest.prefix(cells, forest.cells(qx)[j]).max(1).tolist()
    assert zforest.longest_prefix(asked, asked[:, :, 0], 84)[0] == 84  # its own key: beyond one word
    kept = zforest.meet(o.coalesce(1), qids, qx, forest, {3: 400}, 2)
    assert kept.count() < len(qids) * 400  # the whole budget before
    whole = zforest.candidates(o, q, 3, 4, 7, 12, 4.0, 400, 0.1, 4096, 42)
    assert whole.groupBy("qid").count().count() == len(qids)


def test_measures_of_several_k_are_those_of_each(sets):
    o, q, p = sets
    ks = [1, 5, 20]
    resolved = search.resolve_each(search.arrivals(o, q, p, 20), p, ks)
    each = search.answer_each(resolved)
    truth = linear.knn_exact(o, q, 20)
    got = {r["k"]: r for r in metrics.accuracy_each(each, truth, ks).collect()}
    cost = {r["k"]: r["f"] for r in metrics.page_cost_each(o, q, resolved, p, 64).groupBy("k").agg(F.avg("find_pages").alias("f")).collect()}
    for k in ks:
        one = search.resolve(search.arrivals(o, q, p, k), p, k)
        assert rows(search.answer(one, k)) == rows(each.where(f"k = {k}"))
        assert abs(metrics.overall_ratio(search.answer(one, k), truth, k).first()["ratio"] - got[k]["ratio"]) < 1e-12
        assert abs(metrics.recall_at_k(search.answer(one, k), truth, k).first()["recall"] - got[k]["recall"]) < 1e-12
        assert metrics.page_cost(o, q, one, p, 64).agg(F.avg("find_pages")).first()[0] == cost[k]


def test_far_objects_are_returned_at_a_ratio_near_1(spark):
    assert search.visited_levels([1 << 62, 1 << 62, 1], 63, "skip")[-1] == 63
    o = spark.createDataFrame([(i, [1000.0 + i, 0.0]) for i in range(1, 9)], "id long, vec array<double>")
    q = spark.createDataFrame([(0, [0.0, 0.0])], "id long, vec array<double>")
    for schedule in ("skip", "static"):
        got = search.knn_approx(o, q, 5, c=1.05, r0=1.0, schedule=schedule).orderBy("rank")
        assert [r["id"] for r in got.collect()] == [1, 2, 3, 4, 5]


@pytest.mark.parametrize("stop", ["mid_round", "end_of_round"])
def test_sql_engine_takes_any_number_of_queries(sets, monkeypatch, stop):
    from anchorann import sqlengine

    o, q, p = sets
    monkeypatch.setattr(sqlengine, "MOST_QUERIES", 4)  # six queries: two passes
    monkeypatch.setattr(sqlengine, "FIRST", 200)  # of 494 objects
    assert rows(search.knn_approx(o, q, 5, p, stop=stop, engine="sql")) == rows(search.knn_approx(o, q, 5, p, stop=stop))
    # the levels of the lines are those of all distances
    bits = lambda found: {(r["qid"], r["line"]): r["b"] for r in found.where("kind = 1").groupBy("qid", "line").agg(F.expr("bit_or(bits)").alias("b")).collect()}
    assert bits(sqlengine.arrivals_sql(o, q, p)) == bits(search.arrivals(o, q, p, 5))
    assert sqlengine.arrivals_sql(o, q, p, most=7).where("kind = 0").count() == 6 * 7


def test_indexing_is_measured_in_parts(spark, monkeypatch):
    """All tables are written, some at a time, and none stays."""
    from pathlib import Path

    from anchorann import workloads
    from anchorann.session import scratch

    monkeypatch.setattr(workloads, "corpus", lambda spark, sf_dir, name: vectors.from_embeddings(sources.load(spark, DATA, "embeddings")).limit(60))
    monkeypatch.setattr(workloads, "CORPORA", dict.fromkeys(("S1", "S2", "S3", "S5"), (64, 0.1, 4096)))
    monkeypatch.setattr(workloads, "AT_A_TIME", 60 * 20 * 20)
    assert workloads.in_parts(50, 60, 20) == [range(0, 20), range(20, 40), range(40, 50)]
    folder = Path(scratch(spark, "x").removeprefix("file:")).parent
    before = set(folder.glob("index-*"))
    rows = workloads.w7_indexing_time(spark, DATA).collect()
    tables = {r["method"]: r["tables"] for r in rows}
    assert tables == {"anchored": Params.anchored(60, 2).m, "static": Params.static(60, 2).m, "forest": zforest.forest_size(60, 64, 4096)}
    assert all(r["bytes"] > 60 * r["tables"] for r in rows) and set(folder.glob("index-*")) == before


def test_some_trees_are_made_by_themselves_and_sorted_by_all_cores(spark, sets, tmp_path, monkeypatch):
    o, _, _ = sets
    forest = zforest.Forest(64, 7, r0=0.1)
    x, ids = np.array([r["vec"] for r in o.orderBy("id").collect()]), [r["id"] for r in o.orderBy("id").collect()]
    wanted = forest.keys(forest.cells(x))
    assert np.array_equal(forest.keys(forest.cells(x, range(3, 5))), wanted[:, 3:5])
    zforest.write_trees(o, forest, f"file://{tmp_path}/some", range(3, 5))
    got = spark.read.parquet(f"file://{tmp_path}/some").select("*", F.input_file_name().alias("file"), F.monotonically_increasing_id().alias("at")).orderBy("file", "at").collect()
    assert sorted((r["tree"], r["key"], r["id"], r["vec"]) for r in got) == sorted((t, wanted[i, t].tobytes().hex(), ids[i], x[i].tolist()) for t in (3, 4) for i in range(len(ids)))
    held = {}
    for r in got:
        held.setdefault(r["file"], []).append((r["tree"], r["key"], r["id"]))
    assert all(v == sorted(v) and v[0][0] == v[-1][0] for v in held.values()) and len(held) > 2
    ends = sorted((v[0][:2], v[-1][:2]) for v in held.values())
    assert all(a[1] < b[0] for a, b in zip(ends, ends[1:], strict=False))


def test_dimensions_are_measured_on_the_same_documents(spark, monkeypatch):
    from anchorann import workloads

    monkeypatch.setattr(workloads, "sweep", lambda run, cases: spark.createDataFrame([(run.name, run.n)], "corpus string, n long"))
    monkeypatch.setattr(search, "knn_approx", lambda o, q, *a: o.limit(0))
    monkeypatch.setattr(workloads.linear, "knn_exact", lambda o, q, k: o.limit(0))
    docs = sources.load(spark, DATA, "documents")
    n = docs.where(F.size(vectors.words(F.col("text"))) > 0).select("text").distinct().count() - workloads.ASKED
    assert docs.join(sources.load(spark, DATA, "labels"), "doc_id", "left_anti").count() > 0
    assert {r["corpus"]: r["n"] for r in workloads.w15_dimensions(spark, DATA).collect()} == dict.fromkeys(("S2", "S3", "S4"), n)


def test_wide_rounds_shuffle_no_hits(spark, sets, tmp_path, monkeypatch):
    o, q, _ = sets
    p = Params.anchored(494, 3.0, r0=0.05)
    held = index.AnchoredIndex.build(o, f"file://{tmp_path}/wide", p, "long")
    monkeypatch.setattr(rounds.Rounds, "hits", lambda *a: pytest.fail("a row a hit"))
    monkeypatch.setattr(rounds.Rounds, "nearest", lambda *a: pytest.fail("the lists are read for the next object"))
    monkeypatch.setattr(rounds.Rounds, "wide", lambda *a: True)
    for stop in ("mid_round", "end_of_round"):
        assert rows(held.knn_approx(q, 5, engine="rounds", stop=stop)) == rows(search.knn_approx(o, q, 5, p, stop=stop))


def test_bounds_of_rounds_are_those_of_distances():
    rng = np.random.default_rng(3)
    h = np.sort(np.round(rng.standard_normal((4, 300)), 1), axis=1)
    qh, half = np.round(rng.standard_normal((50, 4)), 1), np.round(rng.random(50), 1)
    half[:5] = -1.0
    first, width = rounds.bounds(h, qh, half)
    for j in range(50):
        for i in range(4):
            at = np.flatnonzero(np.abs(h[i] - qh[j, i]) <= half[j])
            assert width[j, i] == len(at) and (not len(at) or first[j, i] == at[0])


def test_repeated_vectors_meet_once(spark, monkeypatch):
    rows = [(i, [float((i * 7 + j * i * i) % 5) for j in range(3)]) for i in range(1_500)] + [(5_000 + i, [i / 7, 1.0, -i / 3]) for i in range(60)]
    df = spark.createDataFrame(rows, "id long, vec array<double>")
    o, q = df.where("id % 20 <> 0"), df.where("id % 20 = 0")
    seen, passes = [], search.passes
    monkeypatch.setattr(search, "passes", lambda objects, qids, *more: seen.append((objects.count(), len(qids))) or passes(objects, qids, *more))
    got = search.knn_repeated(o, q, 5, r0=0.1).collect()
    different = lambda x: x.select("vec").distinct().count()
    assert seen == [(different(o), different(q))] and different(o) < 200
    assert sorted(got) == sorted(search.knn_approx(o, q, 5, r0=0.1).collect())


def test_different_vectors_meet_near_blocks_only(spark, monkeypatch):
    from anchorann import blocks

    rng = np.random.default_rng(3)
    x = np.concatenate([rng.normal(size=(2_000, 4)) * 50, rng.normal(size=(300, 4)) * 900, rng.integers(0, 3, (700, 4))])
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x.astype(float))], "id long, vec array<double>")
    o, q = df.where("id % 20 <> 0"), df.where("id % 20 = 0")
    p = Params.anchored(o.count(), 2.0, r0=0.1)
    wanted = [sorted(search.knn_approx(o, q, 5, p, schedule=s).collect()) for s in ("skip", "static")]
    monkeypatch.setattr(blocks, "FEW_PAIRS", 0)
    monkeypatch.setattr(blocks, "BLOCK", 16)
    monkeypatch.setattr(search, "passes", lambda *_: pytest.fail("all objects meet all queries"))
    assert [sorted(search.knn_repeated(o, q, 5, p, schedule=s).collect()) for s in ("skip", "static")] == wanted
    kernel, met, arrive = search.Kernel(p, 4), [], search.Kernel.arrive
    monkeypatch.setattr(search.Kernel, "arrive", lambda self, h, *more: met.append(h.shape[1]) or arrive(self, h, *more))
    own, qx = blocks.Blocks(kernel, np.arange(2_300), x[:2_300]), x[:100]
    qh = kernel.project(qx)
    rho = np.sort(np.abs(kernel.project(x[:2_300])[None] - qh[:, None]), axis=2)[:, :, p.l - 1]
    within = own.first(qx, qh, 20)
    assert (np.sort(rho, axis=1)[:, 19] <= within).all()
    for j, _, key, ids, _ in own.arrive(qx, qh, within, 4_000):
        assert sorted(ids) == np.flatnonzero(rho[j] <= within[j]).tolist() and np.allclose(key, rho[j][ids])
    assert 0 < sum(met) < 100 * 2_300 / 2


def test_rounds_join_changes_once_a_search(spark, tmp_path, monkeypatch):
    df = spark.createDataFrame([(i, [float((i * 7 + j * i * i) % 11) for j in range(4)]) for i in range(600)], "id long, vec array<double>")
    o, q = df.where("id % 20 <> 0"), df.where("id % 20 = 0")
    held = index.AnchoredIndex.build(o.where("id % 3 <> 0"), str(tmp_path / "held"), Params.anchored(o.count(), 2.0, r0=0.1), "long")
    held.append(o.where("id % 3 = 0"))
    reads, objects = [], index.AnchoredIndex.objects
    monkeypatch.setattr(search, "MOST_QUERIES", 16)
    monkeypatch.setattr(rounds.Rounds, "wide", lambda *_: True)
    monkeypatch.setattr(index.AnchoredIndex, "objects", lambda self: reads.append(1) or objects(self))
    done = rounds.rounds(held, q, 5)
    assert len(done) == 2 and len(reads) == 1 + len(done)  # each block counts the objects
    got = sorted(r for d in done for r in d.answers())
    assert got == sorted(map(tuple, search.knn_approx(o, q, 5, held.params).collect()))
