"""SQL twins, for DuckDB, of the queries that SQL can express on small tables."""

from __future__ import annotations

import string

#: All pairs by shared shingles; components by reachability.
NEAR_DUPLICATES = f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) ELSE w END) AS g FROM w),
n AS (SELECT d.doc_id, count(g) AS n FROM documents d LEFT JOIN s ON s.doc_id = d.doc_id GROUP BY d.doc_id),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
r AS (SELECT doc_id AS id, doc_id AS r FROM documents UNION SELECT r.id, l.b FROM r JOIN l ON l.a = r.r)
SELECT n.doc_id, n.n AS n_shingles, min(r.r) AS component_id, n.doc_id = min(r.r) AS kept FROM n JOIN r ON r.id = n.doc_id GROUP BY n.doc_id, n.n"""

VALID = "len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0"

EMBEDDINGS = f"""WITH RECURSIVE e AS (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings WHERE {VALID}),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.v, b.v) >= 0.98),
r AS (SELECT vec_id AS id, vec_id AS r FROM embeddings UNION SELECT r.id, l.b FROM r JOIN l ON l.a = r.r)
SELECT id AS vec_id, (SELECT count(*) FROM l WHERE l.a = id) AS n_links, min(r) AS component_id, id = min(r) AS kept FROM r GROUP BY id"""

#: Exact neighbours. On tables this small the codes tell vectors apart so well that the search, which reranks a fifth, finds them all.
NEAREST = f"""WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE {VALID})
SELECT query_id, rank, vec_id, score FROM (SELECT q.vec_id AS query_id, e.vec_id, list_inner_product(q.v, e.v) AS score, row_number() OVER (PARTITION BY q.vec_id ORDER BY list_inner_product(q.v, e.v) DESC, e.vec_id)::INTEGER AS rank
 FROM e q JOIN e ON q.vec_id % 20 = 0 AND q.vec_id <> e.vec_id) WHERE rank <= 20"""

MIX = """WITH l AS (SELECT doc_id, max(quality) AS q FROM labels GROUP BY doc_id),
d AS (SELECT d.doc_id, source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size, CASE WHEN q = 1 THEN 2.0 WHEN q = 0 THEN 0.5 ELSE 1.0 END::DOUBLE AS w,
 ((('0x' || substr(md5(coalesce(d.doc_id::VARCHAR, '') || ':mix-1'), 1, 13))::BIGINT)::DOUBLE + 0.5) / 4503599627370496 AS u FROM documents d LEFT JOIN l ON l.doc_id = d.doc_id),
k AS (SELECT *, -ln(u) / w AS key FROM d),
s0 AS (SELECT source, sum(size)::BIGINT AS ss FROM d GROUP BY source),
s1 AS (SELECT *, ([3, 1, 2])[((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INTEGER]::DOUBLE AS w FROM s0),
s2 AS (SELECT *, 2.0 * ss AS cap, 2.0 * ss / w AS full_at FROM s1),
s3 AS (SELECT *, row_number() OVER o AS turn, (1.5 * (SELECT sum(ss) FROM s0) - coalesce(sum(cap) OVER b, 0)) / ((SELECT sum(w) FROM s1) - coalesce(sum(w) OVER b, 0)) AS level FROM s2
 WINDOW o AS (ORDER BY full_at, source NULLS LAST), b AS (ORDER BY full_at, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
s4 AS (SELECT (SELECT level FROM s3 WHERE level <= full_at ORDER BY turn LIMIT 1) AS level),
s5 AS (SELECT source, ss, (CASE WHEN level IS NULL OR full_at <= level THEN cap ELSE w * level END)::DOUBLE AS target FROM (SELECT * EXCLUDE (level) FROM s3), s4),
s6 AS (SELECT *, CASE WHEN ss > 0 THEN floor(target / ss + 1e-12) ELSE 0 END::BIGINT AS epochs FROM s5),
s AS (SELECT *, greatest(target - epochs * ss, 0.0) AS rest FROM s6),
p AS (SELECT doc_id, k.source, size, ss, target, epochs, rest, key, sum(size) OVER z AS upto, row_number() OVER z AS place FROM k JOIN s ON k.source IS NOT DISTINCT FROM s.source
 WINDOW z AS (PARTITION BY k.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
g AS (SELECT source, max(rest) - coalesce(max(upto) FILTER (upto <= rest), 0) AS gap FROM p GROUP BY source),
c AS (SELECT source, place FROM (SELECT p.source, place, row_number() OVER (PARTITION BY p.source ORDER BY abs(size - gap), place) AS r FROM p JOIN g ON p.source IS NOT DISTINCT FROM g.source WHERE upto > rest AND size > 0 AND abs(size - gap) < gap) WHERE r = 1)
SELECT doc_id, size, ss AS source_size, target, (size * (epochs + CASE WHEN (upto <= rest AND rest > 0) OR c.place IS NOT NULL THEN 1 ELSE 0 END))::BIGINT AS taken FROM p LEFT JOIN c ON c.source IS NOT DISTINCT FROM p.source AND c.place = p.place"""


def license_scan(templates: dict[str, str], least: float = 0.8) -> str:
    """All windows that hold a shingle of a template, counted exactly."""
    rows = ", ".join("('{}', '{}')".format(k, v.replace("'", "''")) for k, v in sorted(templates.items()))
    runs = lambda key, table: f"SELECT {key}, i, array_to_string(w[i + 1 : i + 5], ' ') AS g FROM (SELECT {key}, w, unnest(range(0, len(w) - 4)) AS i FROM (SELECT {key}, list_filter(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '') AS w FROM {table}))"
    return f"""WITH t0(template_id, text) AS (VALUES {rows}),
t AS ({runs("template_id", "t0")}), s AS ({runs("doc_id", "documents")}),
n AS (SELECT template_id, count(*) AS t, count(DISTINCT g) AS own, greatest(count(*) // 2, 1) AS step FROM t GROUP BY template_id),
h AS (SELECT doc_id, template_id, i, g, t, own, step FROM s JOIN (SELECT DISTINCT template_id, g FROM t) USING (g) JOIN n USING (template_id)),
k AS (SELECT *, unnest(range(greatest(ceil((i - 2 * t + 1) / step), 0)::BIGINT, i // step + 1)) AS k FROM h),
w AS (SELECT doc_id, template_id, k, count(DISTINCT g) / any_value(own) AS containment, min(i) AS f, max(i) + 5 AS e FROM k GROUP BY doc_id, template_id, k)
SELECT doc_id, template_id, count(*) AS windows, first(f ORDER BY containment DESC, f, e DESC)::INTEGER AS start_word, first(e - f ORDER BY containment DESC, f, e DESC)::INTEGER AS n_words, max(containment) AS containment FROM w WHERE containment >= {least} GROUP BY doc_id, template_id"""
