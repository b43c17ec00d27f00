"""DuckDB SQL for the queries that SQL can express; the others are tested against brute force."""

from __future__ import annotations

BYTES = """
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT rid, t.i AS i, md5(substr(h, CAST(2 * t.i + 1 AS BIGINT), 800)) AS m FROM d, UNNEST(range(0, CAST(length(h) / 2 - 399 AS BIGINT))) t(i)),
r AS (SELECT rid, i FROM w WHERE m IN (SELECT m FROM w GROUP BY m HAVING count(*) > 1)),
g AS (SELECT rid, i, CASE WHEN i - lag(i) OVER (PARTITION BY rid ORDER BY i) <= 400 THEN 0 ELSE 1 END AS fresh FROM r),
k AS (SELECT rid, i, sum(fresh) OVER (PARTITION BY rid ORDER BY i) AS run FROM g),
s AS (SELECT rid, run, min(i) AS a, max(i) + 400 AS e FROM k GROUP BY 1, 2),
p AS (SELECT rid, a, e, coalesce(lag(e) OVER (PARTITION BY rid ORDER BY a), 0) AS z FROM s),
c AS (SELECT p.rid, string_agg(substr(d.h, CAST(2 * z + 1 AS BIGINT), CAST(2 * (a - z) AS BIGINT)), '' ORDER BY a) AS head, max(e) AS e, sum(p.e - p.a) AS gone, count(*) AS n FROM p JOIN d USING (rid) GROUP BY 1)
SELECT doc_id, CAST(length(h) / 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
sha256(unhex(CASE WHEN gone IS NULL THEN h ELSE head || substr(h, CAST(2 * e + 1 AS BIGINT)) END)) AS kept_sha256
FROM d LEFT JOIN c USING (rid)
"""

WORDS = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS v FROM documents),
w AS (SELECT rid, t.i AS i, md5(array_to_string(list_slice(v, t.i, t.i + 34), ' ')) AS m FROM d, UNNEST(range(1, len(v) - 33)) t(i) WHERE len(v) >= 35),
r AS (SELECT rid, i FROM w WHERE m IN (SELECT m FROM w GROUP BY m HAVING count(*) > 1)),
x AS (SELECT DISTINCT rid, i + j.range AS p FROM r, range(35) j),
y AS (SELECT d.rid, t.p AS p, d.v[t.p] AS word, x.p IS NULL AS kept FROM d CROSS JOIN UNNEST(range(1, len(d.v) + 1)) t(p) LEFT JOIN x ON x.rid = d.rid AND x.p = t.p),
c AS (SELECT rid, count(*) AS n, count(*) FILTER (NOT kept) AS gone, string_agg(word, ' ' ORDER BY p) FILTER (kept) AS line FROM y GROUP BY 1)
SELECT doc_id, coalesce(n, 0) AS n_words, coalesce(gone, 0) AS n_removed, sha256(coalesce(line, '')) AS kept_sha256 FROM d LEFT JOIN c USING (rid)
"""

VECTORS = """
WITH RECURSIVE e AS (SELECT row_number() OVER () AS rid, vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
u AS (SELECT * FROM e WHERE label IS NOT NULL AND len(v) > 0 AND len(list_filter(v, lambda q: q IS NULL OR NOT isfinite(q))) = 0 AND len(list_filter(v, lambda q: q <> 0)) > 0),
l AS (SELECT a.rid AS a, b.rid AS b FROM u a JOIN u b ON a.label = b.label AND a.rid <> b.rid AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.98),
z AS (SELECT rid AS a, vec_id AS root FROM e UNION SELECT l.b, z.root FROM z JOIN l ON l.a = z.a),
c AS (SELECT a AS rid, min(root) AS component_id FROM z GROUP BY 1),
n AS (SELECT a AS rid, count(*) AS n FROM l GROUP BY 1)
SELECT e.vec_id, coalesce(n.n, 0) AS n_links, c.component_id, coalesce(e.vec_id = c.component_id, false) AS kept FROM e JOIN c USING (rid) LEFT JOIN n USING (rid)
"""

ORACLES: dict[str, str] = {"op3_suffix_dedup": BYTES, "op6_phrase_dedup": WORDS, "op9_vectors": VECTORS}
