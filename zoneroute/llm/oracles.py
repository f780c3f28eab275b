"""DuckDB equivalents of the queries that SQL can express."""

SUFFIX_DEDUP = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
sized AS (SELECT doc_id, h, length(h) // 2 AS n FROM d),
s AS (SELECT doc_id, p, substring(h, 2 * p + 1, 200) AS w FROM (SELECT doc_id, h, unnest(range(0, n - 99)) AS p FROM sized)),
again AS (SELECT doc_id, p FROM (SELECT doc_id, p, row_number() OVER (PARTITION BY w ORDER BY doc_id, p) AS rn FROM s) WHERE rn > 1),
head AS (SELECT doc_id, p, CASE WHEN p <= lag(p) OVER (PARTITION BY doc_id ORDER BY p) + 100 THEN 0 ELSE 1 END AS fresh FROM again),
run AS (SELECT doc_id, p, sum(fresh) OVER (PARTITION BY doc_id ORDER BY p) AS k FROM head),
cut AS (SELECT doc_id, min(p) AS a, max(p) + 100 AS b FROM run GROUP BY doc_id, k),
gap AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM cut),
kept AS (SELECT g.doc_id, string_agg(substring(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) || substring(any_value(h), 2 * max(b) + 1) AS h, sum(b - a) AS removed, count(*) AS spans FROM gap g JOIN sized USING (doc_id) GROUP BY g.doc_id)
SELECT sized.doc_id, n AS n_bytes, CAST(coalesce(removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(kept.h, sized.h))) AS kept_sha256
FROM sized LEFT JOIN kept USING (doc_id)"""

CHOSEN_PATH = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z0-9\x{80}-\x{10FFFF}]+') AS a FROM documents),
sh AS (SELECT DISTINCT doc_id, array_to_string(a[i + 1 : i + 5], ' ') AS g FROM (SELECT doc_id, a, unnest(range(0, greatest(len(a) - 4, 1))) AS i FROM w WHERE len(a) > 0)),
size AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
common AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM sh x JOIN sh y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM common JOIN size p ON p.doc_id = a JOIN size q ON q.doc_id = b WHERE 5 * c >= 4 * (p.n + q.n - c)),
z(node, root) USING KEY (node) AS (
  SELECT doc_id, doc_id FROM documents
  UNION
  SELECT l.b, CAST(min(f.root) AS BIGINT) FROM z f JOIN link l ON l.a = f.node LEFT JOIN recurring.z r ON r.node = l.b WHERE f.root < r.root GROUP BY l.b),
deg AS (SELECT a AS doc_id, count(*) AS n FROM link GROUP BY a)
SELECT doc_id, root AS class_id, coalesce(n, 0) AS n_links FROM documents JOIN z ON z.node = doc_id LEFT JOIN deg USING (doc_id)"""

LM_BACKOFF = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z0-9\x{80}-\x{10FFFF}]+') AS a FROM documents),
g AS (SELECT doc_id, CASE WHEN i > 2 THEN a[i - 2] ELSE '' END AS x, CASE WHEN i > 1 THEN a[i - 1] ELSE '' END AS y, a[i] AS z FROM (SELECT doc_id, a, unnest(range(1, len(a) + 1)) AS i FROM w)),
c AS (SELECT doc_id, count(*) OVER (PARTITION BY x, y, z) AS n, count(*) OVER (PARTITION BY x, y) AS held FROM g),
s AS (SELECT doc_id, count(*) AS n, sum(ln(n / held)) AS score FROM c GROUP BY doc_id)
SELECT documents.doc_id, coalesce(n, 0) AS n_words, round(coalesce(score, 0), 6) AS score, round(coalesce(score / n, 0), 6) AS mean_score FROM documents LEFT JOIN s USING (doc_id)"""
