"""The operators that SQL can express, as DuckDB runs them on the same tables: plain forms without any index.

Rows are told apart by a number of their own, so that repeated rows stay repeated.
"""

from __future__ import annotations

#: Windows of 200 bytes that start at two places or more; the runs of bytes that they cover, and what is left.
SUFFIX_DEDUP = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, encode(coalesce(text, '')) AS x FROM documents),
w AS (SELECT r, i, md5(x[i + 1 : i + 200]) AS h FROM (SELECT r, x, unnest(range(0, octet_length(x) - 199)) AS i FROM d)),
hit AS (SELECT r, i FROM w JOIN (SELECT h FROM w GROUP BY h HAVING count(*) > 1) USING (h)),
cut AS (SELECT r, i, CASE WHEN i - lag(i) OVER (PARTITION BY r ORDER BY i) <= 200 THEN 0 ELSE 1 END AS new FROM hit),
runs AS (SELECT r, i, sum(new) OVER (PARTITION BY r ORDER BY i) AS k FROM cut),
spans AS (SELECT r, min(i) AS lo, max(i) + 200 AS hi FROM runs GROUP BY r, k),
sums AS (SELECT r, sum(hi - lo) AS n_removed, count(*) AS n_spans FROM spans GROUP BY r),
edges AS (SELECT r, lo AS until_, hi AS from_ FROM spans UNION ALL SELECT r, octet_length(x), octet_length(x) FROM d),
pieces AS (SELECT r, coalesce(lag(from_) OVER (PARTITION BY r ORDER BY until_, from_), 0) AS a, until_ AS b FROM edges),
kept AS (SELECT r, string_agg(CASE WHEN b > a THEN hex(x[a + 1 : b]) ELSE '' END, '' ORDER BY a, b) AS y FROM pieces JOIN d USING (r) GROUP BY r)
SELECT doc_id, octet_length(x)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(y)) AS kept_sha256
FROM d JOIN kept USING (r) LEFT JOIN sums USING (r)
"""

#: Links between documents that share a shingle, and what is reached by them.
JACCARD_JOIN = r"""
WITH RECURSIVE d AS (
  SELECT row_number() OVER () AS r, doc_id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents
),
s AS (
  SELECT DISTINCT r, doc_id, md5(array_to_string(w[i : i + 4], ' ')) AS h
  FROM (SELECT r, doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM d WHERE len(w) > 0)
),
n AS (SELECT r, count(*) AS n FROM s GROUP BY r),
link AS (
  SELECT a.r AS a, b.r AS b
  FROM s a JOIN s b ON a.h = b.h AND a.r <> b.r JOIN n na ON na.r = a.r JOIN n nb ON nb.r = b.r
  WHERE a.doc_id IS NOT NULL AND b.doc_id IS NOT NULL AND 100 * least(na.n, nb.n) >= 80 * greatest(na.n, nb.n)
  GROUP BY a.r, b.r, na.n, nb.n HAVING 100 * count(*) >= 80 * (na.n + nb.n - count(*))
),
reach AS (SELECT r AS a, r AS b FROM d UNION SELECT reach.a, link.b FROM reach JOIN link ON link.a = reach.b)
SELECT any_value(d.doc_id) AS doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(o.doc_id) AS component_id
FROM reach JOIN d ON d.r = reach.a JOIN d o ON o.r = reach.b LEFT JOIN n ON n.r = d.r GROUP BY reach.a
"""

#: Every query against every other row.
EXACT_TOP_K = r"""
WITH v AS (
  SELECT vec_id::BIGINT AS id, [floor(256 * x::DOUBLE) FOR x IN embedding] AS x FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len([1 FOR x IN embedding IF x IS NULL OR NOT isfinite(x)]) = 0
),
p AS (SELECT q.id AS query_id, c.id AS vec_id, list_dot_product(q.x, c.x)::BIGINT AS score FROM v q JOIN v c ON c.id <> q.id WHERE q.id % 50 = 0)
SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INTEGER AS rank, vec_id, score FROM p
QUALIFY rank <= 5
"""
