"""SQL twins of the searches, for DuckDB: the same lines, levels, caps and stop rules, by joins and windows."""

from __future__ import annotations

import math

from ..params import ERROR, auto_width_anchored, auto_width_static, sensitivity

#: Half of the levels do for the twins' tables.
LEVELS = 40


def embeddings(where: str = "TRUE") -> str:
    return f"""corpus AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v FROM embeddings WHERE vec_id % 20 <> 0 AND {where}),
queries AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v FROM embeddings WHERE vec_id % 20 = 0),
dims AS (SELECT 64 AS d)"""


#: All rows ask all rows.
SELF = """corpus AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v FROM embeddings),
queries AS (SELECT * FROM corpus),
dims AS (SELECT 64 AS d)"""


def hashed_documents(dim: int) -> str:
    """Documents as counts of words in dim buckets; ids divisible by 20 ask the others."""
    return f"""words AS (SELECT doc_id AS id, unnest(list_filter(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '')) AS word FROM documents),
counts AS (SELECT id, ('0x' || substr(md5(word), 1, 8))::BIGINT % {dim} AS b, count(*) AS n FROM words GROUP BY 1, 2),
vecs AS (SELECT id, list(coalesce(n, 0)::DOUBLE ORDER BY b) AS v FROM (SELECT i.id, i.b, n FROM (SELECT id, unnest(range(0, {dim})) AS b FROM (SELECT DISTINCT id FROM words)) i LEFT JOIN counts c ON c.id = i.id AND c.b = i.b) GROUP BY id),
corpus AS (SELECT * FROM vecs WHERE id % 20 <> 0),
queries AS (SELECT * FROM vecs WHERE id % 20 = 0),
dims AS (SELECT {dim} AS d)"""


def normal(seed: str, t: str) -> str:
    u = lambda n: f"(('0x' || substr(md5('{seed}:' || {t} || ':{n}'), 1, 13))::BIGINT + 0.5) / 4503599627370496"
    return f"round(sqrt(-2 * ln({u(0)})) * cos(2 * pi() * {u(1)}), 6)"


def parameters(kind: str, c: float, k: int, w: float | None = None, m: str | None = None, l: str | None = None) -> str:  # noqa: E741
    w = w or (auto_width_anchored(c) if kind == "anchored" else auto_width_static(c))
    _, p1, p2 = sensitivity(kind, c, w)
    lnd = math.log(1 / ERROR)
    return f"""p0 AS (SELECT count(*) AS n, least(0.999, 100.0::DOUBLE / greatest(1, count(*))) AS beta FROM corpus),
p1 AS (SELECT *, sqrt(ln(2 / beta)) AS sb FROM p0),
p2 AS (SELECT *, {m or f"ceil(power(sb + {math.sqrt(lnd)!r}, 2) / {2 * (p1 - p2) ** 2!r})::INTEGER"} AS m, (sb / {math.sqrt(lnd)!r} * {p1!r} + {p2!r}) / (1 + sb / {math.sqrt(lnd)!r}) AS alpha FROM p1),
p AS (SELECT n, m, {l or "ceil(alpha * m)::INTEGER"} AS l, (ceil(beta * n - 1e-9) + {k} - 1)::INTEGER AS cap FROM p2),
lines AS (SELECT i, list(z ORDER BY j) AS a FROM (SELECT i, j, {normal("42", "i || ':' || j")} AS z
  FROM (SELECT unnest(range(0, (SELECT m FROM p))) AS i), (SELECT unnest(range(0, (SELECT d FROM dims))) AS j)) GROUP BY i)"""


def anchored_arrivals(c: float, r0: float, w: float | None = None, order: str = "closest") -> str:
    w = w or auto_width_anchored(c)
    arr, more = "arr", ""
    if order == "line_order":  # the line of the l-th hit at the arrival level
        arr = "arr0"
        more = """,
lk AS (SELECT d.qid, d.id, list_sort(list(d.i))[(SELECT l FROM p)]::DOUBLE AS key FROM delta d JOIN arr0 ON arr0.qid = d.qid AND arr0.id = d.id JOIN lv ON lv.j = arr0.a WHERE d.x <= lv.half GROUP BY d.qid, d.id),
arr AS (SELECT arr0.* REPLACE (lk.key AS key) FROM arr0 JOIN lk USING (qid, id))"""
    return f"""op AS (SELECT id, i, list_dot_product(v, a) AS h FROM corpus, lines),
qp AS (SELECT id AS qid, i, list_dot_product(v, a) AS h FROM queries, lines),
delta AS (SELECT qid, op.id, i, abs(op.h - qp.h) AS x FROM op JOIN qp USING (i)),
lv AS (SELECT j, {w!r} * {r0!r} * power({float(c)!r}, j) / 2 AS half, {float(c)!r} * {r0!r} * power({float(c)!r}, j) AS far FROM (SELECT unnest(range(0, {LEVELS})) AS j)),
rho AS (SELECT qid, id, list_sort(list(x))[(SELECT l FROM p)] AS k0 FROM delta GROUP BY qid, id),
dist AS (SELECT q.id AS qid, o.id, list_distance(o.v, q.v) AS dist FROM corpus o, queries q),
{arr} AS (SELECT qid, id, k0 AS key, dist, (SELECT min(j) FROM lv WHERE half >= k0)::INTEGER AS a, (SELECT min(j) FROM lv WHERE far >= dist)::INTEGER AS g FROM rho JOIN dist USING (qid, id)),
occ AS (SELECT DISTINCT qid, i, (SELECT min(j) FROM lv WHERE half >= x)::INTEGER AS j FROM delta){more}"""


def grid_arrivals(c: int, r0: float, w: float | None = None, widths: int = 1) -> str:
    """widths: the shifts' span as a multiple of the width."""
    w = w or auto_width_static(c)
    shift = f"round((('0x' || substr(md5('42:' || i || ':b:0'), 1, 13))::BIGINT + 0.5) / 4503599627370496 * {w * widths!r}, 6)"
    cell = f"floor((list_dot_product(v, a) / {r0!r} + {shift}) / {w!r})"
    return f"""op AS (SELECT id, i, {cell} AS h FROM corpus, lines),
qp AS (SELECT id AS qid, i, {cell} AS h FROM queries, lines),
lv AS (SELECT j, {float(c)!r} * {r0!r} * power({float(c)!r}, j) AS far, power({float(c)!r}, j) AS r FROM (SELECT unnest(range(0, {LEVELS})) AS j)),
delta AS (SELECT qid, op.id, i, coalesce((SELECT min(j) FROM lv WHERE floor(op.h / r) = floor(qp.h / r)), 63)::INTEGER AS x FROM op JOIN qp USING (i)),
rho AS (SELECT qid, id, list_sort(list(x))[(SELECT l FROM p)] AS a FROM delta GROUP BY qid, id),
dist AS (SELECT q.id AS qid, o.id, list_distance(o.v, q.v) AS dist FROM corpus o, queries q),
arr AS (SELECT qid, id, 0.0 AS key, dist, a, (SELECT min(j) FROM lv WHERE far >= dist)::INTEGER AS g FROM rho JOIN dist USING (qid, id)),
occ AS (SELECT DISTINCT qid, i, least(x, 62) AS j FROM delta)"""


def resolved(k: int, stop: str = "mid_round", schedule: str = "skip", stat: str = "median") -> str:
    keep = "WHERE place <= (SELECT cap FROM p)" if stop == "mid_round" else ""
    pick = {"median": "ceil((SELECT m FROM p) / 2.0)::INTEGER", "min": "1", "max": "(SELECT m FROM p)"}[stat]
    if schedule == "static":
        step = "SELECT qid, lo AS s, lo + 1 AS t FROM (SELECT qid FROM ends), (SELECT unnest(range(0, 63))::INTEGER AS lo)"
    else:
        step = f"""SELECT qid, s, CASE WHEN list_sort(list(nj))[{pick}] < 1000 THEN list_sort(list(nj))[{pick}] WHEN max(top) > s THEN max(top) END AS t
  FROM (SELECT o.qid, s, i, min(CASE WHEN j > s THEN j ELSE 1000 END) AS nj, max(j) AS top FROM occ o, (SELECT unnest(range(0, 63))::INTEGER AS s) GROUP BY o.qid, s, i) GROUP BY qid, s"""
    return f"""placed AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY a, key, id) AS place FROM arr) {keep}),
goods AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY greatest(a, g), a, key, id) AS gplace FROM placed),
ends0 AS (SELECT qid, min(CASE WHEN gplace = {k} THEN greatest(a, g) END) AS t1, min(CASE WHEN place = (SELECT cap FROM p) THEN a END) AS t2, max(a) AS t3 FROM goods GROUP BY qid),
ends AS (SELECT qid, t1, t2, CASE WHEN t1 IS NULL AND t2 IS NULL THEN t3 ELSE least(coalesce(t1, 63), coalesce(t2, 63)) END AS j,
  CASE WHEN t1 IS NULL AND t2 IS NULL THEN 'exhausted' WHEN coalesce(t1, 63) <= coalesce(t2, 63) THEN 'T1' ELSE 'T2' END AS reason FROM ends0),
step AS ({step}),
walk AS (SELECT qid, 0 AS s FROM ends UNION ALL SELECT walk.qid, step.t FROM walk JOIN ends USING (qid) JOIN step ON step.qid = walk.qid AND step.s = walk.s WHERE walk.s < ends.j AND step.t IS NOT NULL),
stops AS (SELECT qid, max(s)::INTEGER AS stop_level, count(*)::INTEGER AS rounds FROM walk GROUP BY qid),
cand AS (SELECT placed.*, stop_level, rounds FROM placed JOIN stops USING (qid) WHERE a <= stop_level),
answer AS (SELECT * FROM (SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank, id, dist, stop_level AS level FROM cand) WHERE rank <= {k}),
truth AS (SELECT * FROM (SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank, id, dist FROM dist) WHERE rank <= {k})"""


def knn(c: float, k: int, r0: float, kind: str = "anchored", schedule: str = "skip", stop: str = "mid_round", stat: str = "median", w: float | None = None, m: str | None = None, l: str | None = None, source: str | None = None, order: str = "closest", widths: int = 1) -> str:  # noqa: E741
    """The WITH clause; select from answer, cand, stops, truth, p, ..."""
    arr = anchored_arrivals(c, r0, w, order) if kind == "anchored" else grid_arrivals(int(c), r0, w, widths)
    return "WITH RECURSIVE " + ",\n".join([source or embeddings(), parameters(kind, c, k, w, m, l), arr, resolved(k, stop, schedule, stat)])


ANSWER = "\nSELECT qid, rank, id, round(dist, 4) AS dist, level FROM answer"
