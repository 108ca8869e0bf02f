"""SQL for the results of those queries that SQL can express, over whole tables."""

from __future__ import annotations

_WORD = r"'[^\x20\x09-\x0D]+'"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP2 = f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_WORD}) AS w FROM documents),
 s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' ')) END) AS s FROM w),
 e AS MATERIALIZED (SELECT doc_id, len(s) AS n, unnest(s) AS k FROM s),
 p AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS n FROM e a JOIN e b ON a.k = b.k AND a.doc_id < b.doc_id GROUP BY ALL),
 l AS MATERIALIZED (SELECT a, b FROM p WHERE 100 * n >= 80 * (na + nb - n) UNION ALL SELECT b, a FROM p WHERE 100 * n >= 80 * (na + nb - n)),
 r(x, y) AS (SELECT a, b FROM l UNION SELECT r.x, l.b FROM r JOIN l ON r.y = l.a)
 SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, least(doc_id, coalesce(m, doc_id)) AS component_id FROM s LEFT JOIN (SELECT x, min(y) AS m FROM r GROUP BY x) ON x = doc_id"""

OP4 = f"""WITH w AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_WORD}) AS w, doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) AS own FROM documents),
 t AS MATERIALIZED (SELECT doc_id, own, unnest(list_concat([NULL], w[:-2])) AS v, unnest(w) AS w, unnest(range(len(w))) AS i FROM w),
 u AS MATERIALIZED (SELECT w, count(*) AS b, count(*) FILTER (own) AS t FROM t GROUP BY w),
 n AS (SELECT CAST(sum(b) AS DOUBLE) AS nb, CAST(sum(t) AS DOUBLE) AS nt, count(*) + 1 AS v, 8 * sqrt(count(*) + 1) AS m FROM u),
 q AS (SELECT w, b, t, (b + 1) / (nb + v) AS pb, (t + m * (b + 1) / (nb + v)) / (nt + m) AS pt FROM u, n),
 g AS (SELECT v, w, count(*) AS b, count(*) FILTER (own) AS t FROM t WHERE i > 0 GROUP BY v, w),
 c AS (SELECT t.doc_id, -ln(CASE WHEN i = 0 THEN q.pb ELSE (g.b + 8 * q.pb) / (h.b + 8) END) AS lb, -ln(CASE WHEN i = 0 THEN q.pt ELSE (g.t + 8 * q.pt) / (h.t + 8) END) AS lt
  FROM t JOIN q ON t.w = q.w LEFT JOIN g ON t.v = g.v AND t.w = g.w AND i > 0 LEFT JOIN q h ON t.v = h.w AND i > 0),
 a AS (SELECT doc_id, CASE WHEN (SELECT nt FROM n) > 0 THEN avg(lt) ELSE avg(lb) END AS lt, avg(lb) AS lb FROM c GROUP BY doc_id)
 SELECT w.doc_id, len(w) AS n_words, round(coalesce(lt, 0), 6) AS target_loss, round(coalesce(lb, 0), 6) AS background_loss, round(coalesce(lt - lb, 0), 6) + 0.0 AS difference FROM w LEFT JOIN a ON w.doc_id = a.doc_id"""

#: Runs of places that windows of `width` cover, from the first places of the windows.
_RUNS = """ h AS (SELECT doc_id, i, i > lag(i, 1, -1 - {width}) OVER (PARTITION BY doc_id ORDER BY i) + {width} AS new FROM hit),
 r AS (SELECT doc_id, min(i) AS a, max(i) + {width} AS z FROM (SELECT doc_id, i, sum(CAST(new AS INT)) OVER (PARTITION BY doc_id ORDER BY i) AS k FROM h) GROUP BY doc_id, k),
 s AS (SELECT doc_id, a, z, lag(z, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS before FROM r)"""

OP6 = f"""WITH d AS MATERIALIZED (SELECT doc_id, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n, hex(coalesce(text, '')) AS x FROM documents),
 p AS (SELECT doc_id, x, unnest(range(n - 199)) AS i FROM d WHERE n >= 200),
 g AS MATERIALIZED (SELECT doc_id, i, md5_number(substr(x, 2 * i + 1, 400)) AS k FROM p),
 hit AS (SELECT doc_id, i FROM g WHERE k IN (SELECT k FROM g GROUP BY k HAVING count(*) > 1)),
 {_RUNS.format(width=200)},
 k AS (SELECT s.doc_id, sum(z - a) AS gone, count(*) AS spans, max(z) AS last, string_agg(substr(x, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS kept FROM s JOIN d ON s.doc_id = d.doc_id GROUP BY s.doc_id)
 SELECT d.doc_id, n AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(kept || substr(x, 2 * last + 1), x))) AS kept_sha256 FROM d LEFT JOIN k ON d.doc_id = k.doc_id"""

OP9 = f"""WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_WORD}) AS w FROM documents),
 p AS (SELECT doc_id, w, unnest(range(len(w) - 12)) AS i FROM d WHERE len(w) >= 13),
 g AS MATERIALIZED (SELECT doc_id, i, array_to_string(w[i + 1 : i + 13], ' ') AS k FROM p),
 hit AS (SELECT doc_id, i FROM g JOIN (SELECT k, min(doc_id) AS first FROM g GROUP BY k) USING (k) WHERE first < doc_id),
 {_RUNS.format(width=13)},
 k AS (SELECT s.doc_id, sum(z - a) AS gone, max(z) AS last, flatten(list(w[before + 1 : a] ORDER BY a)) AS kept FROM s JOIN d ON s.doc_id = d.doc_id GROUP BY s.doc_id)
 SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, sha256(array_to_string(CASE WHEN last IS NULL THEN w ELSE list_concat(kept, w[last + 1 :]) END, ' ')) AS kept_sha256 FROM d LEFT JOIN k ON d.doc_id = k.doc_id"""

#: Places of all matches `m` in a text from the pieces `s` between them.
_PLACED = "CAST(list_sum(list_transform(s[1:j], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1 : j - 1], lambda x: length(x))), 0) AS BIGINT)"
_TERM = r"'[\p{L}\p{N}]{4,}'"

OP1 = rf"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
 kinds(no, kind, p) AS (VALUES (0, 'email', '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+'), (1, 'ip', '[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+'), (2, 'card', '[0-9](?:[ -]?[0-9])+'), (3, 'phone', '\+[0-9][ ().0-9-]+[0-9]')),
 f AS (SELECT doc_id, no, kind, regexp_extract_all(t, p) AS m, string_split_regex(t, p) AS s FROM d, kinds),
 g AS (SELECT doc_id, no, kind, m, s, unnest(range(1, len(m) + 1)) AS j FROM f WHERE len(m) > 0),
 a AS (SELECT doc_id, no, kind, m[j] AS v, {_PLACED} AS a, regexp_replace(m[j], '[^0-9]', '', 'g') AS x FROM g),
 b AS MATERIALIZED (SELECT doc_id, no, kind, a, a + length(v) AS z, v FROM a WHERE CASE kind WHEN 'email' THEN true WHEN 'phone' THEN length(x) BETWEEN 10 AND 15
  WHEN 'ip' THEN len(list_filter(string_split(v, '.'), lambda y: length(ltrim(y, '0')) > 3 OR coalesce(TRY_CAST(ltrim(y, '0') AS BIGINT), 0) > 255)) = 0
  ELSE length(x) BETWEEN 14 AND 19 AND list_sum(list_transform(range(1, length(x) + 1), lambda i: CASE WHEN (length(x) - i) % 2 = 0 THEN CAST(x[i] AS INT) WHEN CAST(x[i] AS INT) > 4 THEN 2 * CAST(x[i] AS INT) - 9 ELSE 2 * CAST(x[i] AS INT) END)) % 10 = 0 END),
 e AS (SELECT DISTINCT doc_id, lower(v) AS e FROM b),
 w AS MATERIALIZED (SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(t), {_TERM}))) AS w FROM d),
 ne AS (SELECT e, count(*) AS ne FROM e GROUP BY e), nw AS (SELECT w, count(*) AS nw FROM w GROUP BY w),
 c AS (SELECT e.e, w.w, count(*) AS nb FROM e JOIN w USING (doc_id) GROUP BY 1, 2),
 q AS (SELECT e, w FROM (SELECT e, w, ln(nb / (nw + 1)) AS g, ln((SELECT count(*) FROM d) / ne) AS k FROM c JOIN ne USING (e) JOIN nw USING (w)) WHERE k > 0 AND (g + k) / k >= 0.85),
 l AS (SELECT DISTINCT e.doc_id, q.w FROM e JOIN w USING (doc_id) JOIN q ON q.e = e.e AND q.w = w.w),
 o AS (SELECT doc_id, m, s, unnest(range(1, len(m) + 1)) AS j FROM (SELECT doc_id, regexp_extract_all(t, {_TERM}) AS m, string_split_regex(t, {_TERM}) AS s FROM d WHERE doc_id IN (SELECT doc_id FROM l)) WHERE len(m) > 0),
 n AS (SELECT o.doc_id, 4 AS no, 'term' AS kind, {_PLACED} AS a, {_PLACED} + length(m[j]) AS z FROM o JOIN l ON l.doc_id = o.doc_id AND l.w = lower(m[j])),
 y AS (SELECT doc_id, no, kind, a, z FROM b UNION ALL SELECT * FROM n WHERE NOT EXISTS (SELECT 1 FROM b WHERE b.doc_id = n.doc_id AND b.a < n.z AND b.z > n.a)),
 r AS (SELECT doc_id, count(*) FILTER (no = 0) AS n_email, count(*) FILTER (no = 1) AS n_ip, count(*) FILTER (no = 2) AS n_card, count(*) FILTER (no = 3) AS n_phone, count(*) FILTER (no = 4) AS n_term, count(*) AS n_spans,
  string_agg(kind || ':' || a || ':' || z, ',' ORDER BY a, no) AS spans, string_agg(kind || ':' || a || ':' || z, ',' ORDER BY a, no) FILTER (no < 4) AS base FROM y GROUP BY doc_id)
 SELECT d.doc_id, coalesce(n_email, 0) AS n_email, coalesce(n_ip, 0) AS n_ip, coalesce(n_card, 0) AS n_card, coalesce(n_phone, 0) AS n_phone, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(n_term, 0) AS n_term, coalesce(n_spans, 0) AS n_spans FROM d LEFT JOIN r ON d.doc_id = r.doc_id"""
