"""SQL for the operators on repeated passages, repeated bytes and similar documents, as DuckDB runs it on whole tables."""

from __future__ import annotations

OP4 = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i : i + 12], ' ') AS c FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13)),
goes AS (SELECT doc_id, i FROM win QUALIFY min(doc_id) OVER (PARTITION BY c) < doc_id),
gone AS (SELECT doc_id, list(DISTINCT p) AS g FROM (SELECT doc_id, unnest(range(i, i + 13)) AS p FROM goes) GROUP BY doc_id),
pos AS (SELECT doc_id, w, coalesce(g, []) AS g FROM d LEFT JOIN gone USING (doc_id)),
word AS (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS p FROM d),
kept AS (SELECT word.doc_id, string_agg(x, ' ' ORDER BY p) AS t FROM word LEFT JOIN (SELECT doc_id, unnest(g) AS p, true AS out FROM gone) o USING (doc_id, p) WHERE out IS NULL GROUP BY word.doc_id)
SELECT doc_id, len(w) AS n_words, len(g) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM pos LEFT JOIN kept USING (doc_id)
"""

OP3 = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
win AS (SELECT doc_id, i, md5_number(substring(h, 2 * i + 1, 800)) AS c FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - 399)) AS i FROM d WHERE length(h) >= 800)),
goes AS (SELECT doc_id, i FROM win QUALIFY count(*) OVER (PARTITION BY c) > 1),
edge AS (SELECT doc_id, i, coalesce(i > max(i + 400) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), true) AS new FROM goes),
run AS (SELECT doc_id, k, min(i) AS a, max(i) + 400 AS b FROM (SELECT *, sum(CAST(new AS INTEGER)) OVER (PARTITION BY doc_id ORDER BY i) AS k FROM edge) GROUP BY doc_id, k),
bound AS (SELECT doc_id, lag(b, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS f, a AS t, b FROM run),
part AS (SELECT doc_id, f, t FROM bound UNION ALL SELECT doc_id, max(b), CAST(1 AS BIGINT) << 29 FROM run GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(substring(h, 2 * f + 1, 2 * (t - f)), '' ORDER BY f) AS h FROM part JOIN d USING (doc_id) GROUP BY doc_id),
sums AS (SELECT doc_id, sum(b - a) AS n_removed, count(*) AS n_spans FROM run GROUP BY doc_id)
SELECT d.doc_id, length(d.h) // 2 AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept.h, d.h))) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id) LEFT JOIN sums USING (doc_id)
"""

OP7 = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + 2], ' ') AS c FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
both_ AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.c = b.c AND a.doc_id < b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM both_ JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * k >= 90 * (p.n + q.n - k)),
step AS (SELECT x AS u, y AS v FROM link UNION SELECT y, x FROM link),
reach AS (SELECT u, v FROM step UNION SELECT r.u, step.v FROM reach r JOIN step ON r.v = step.u)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(r.m, d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT u, min(v) AS m FROM reach GROUP BY u) r ON r.u = d.doc_id
"""
