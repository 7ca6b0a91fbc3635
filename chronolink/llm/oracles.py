"""DuckDB SQL from the definitions, for the operators that SQL can say in full."""

from __future__ import annotations

#: Every 100-byte string of the texts as hex, read from chunks of 512 bytes; strings that stand earlier too cover bytes.
REPEATS = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
c AS (SELECT doc_id, k * 512 AS o, substring(h, k * 1024 + 1, 1222) AS s FROM (SELECT doc_id, h, unnest(range(0, (len(h) // 2 + 511) // 512)) AS k FROM d)),
g AS (SELECT doc_id, o + i AS pos, md5_number(substring(s, 2 * i + 1, 200)) AS g FROM (SELECT *, unnest(range(0, least(512, greatest(0, len(s) // 2 - 99)))) AS i FROM c)),
f AS (SELECT doc_id, pos, row_number() OVER (PARTITION BY g ORDER BY doc_id, pos) AS n FROM g),
r AS (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY pos) AS run FROM (SELECT doc_id, pos, CASE WHEN pos <= lag(pos) OVER (PARTITION BY doc_id ORDER BY pos) + 100 THEN 0 ELSE 1 END AS new FROM f WHERE n > 1)),
s AS (SELECT doc_id, min(pos) AS a, max(pos) + 100 AS b FROM r GROUP BY doc_id, run),
t AS (SELECT doc_id, sum(b - a) AS n_removed, count(*) AS n_spans, list(a ORDER BY a) AS sa, list(b ORDER BY a) AS sb FROM s GROUP BY doc_id),
u AS (SELECT d.doc_id, h, n_removed, n_spans, list_concat([0], coalesce(sb, [])) AS ka, list_concat(coalesce(sa, []), [len(h) // 2]) AS kb FROM d LEFT JOIN t USING (doc_id))
SELECT doc_id, CAST(len(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
  sha256(unhex(array_to_string(list_transform(range(1, len(ka) + 1), lambda k: substring(h, 2 * ka[k] + 1, 2 * (kb[k] - ka[k]))), ''))) AS kept_sha256 FROM u
"""

#: Sets of equal shingles are one class; classes that share shingles are counted pair by pair.
NEAR = """
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
h AS (SELECT doc_id, CASE WHEN len(ws) >= 5 THEN list_distinct(list_transform(range(1, len(ws) - 3), lambda i: md5(array_to_string(ws[i:i + 4], ' ')))) WHEN len(ws) > 0 THEN [md5(array_to_string(ws, ' '))] ELSE [] END AS sh FROM w),
k AS (SELECT doc_id, len(sh) AS n, sh, md5(array_to_string(list_sort(sh), ' ')) AS key FROM h),
c AS (SELECT key, min(doc_id) AS id, max(n) AS n, count(*) AS m, any_value(sh) AS sh FROM k WHERE n > 0 GROUP BY key),
u AS (SELECT id, n, unnest(sh) AS s FROM c),
p AS (SELECT x.id AS a, y.id AS b, any_value(x.n) AS na, any_value(y.n) AS nb, count(*) AS common FROM u x JOIN u y ON x.s = y.s AND x.id < y.id AND 100 * least(x.n, y.n) >= 75 * greatest(x.n, y.n) GROUP BY x.id, y.id),
l AS (SELECT a, b FROM p WHERE 100 * common >= 75 * (na + nb - common)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(a, b) AS (SELECT id, id FROM c UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
m AS (SELECT a, min(b) AS component FROM r GROUP BY a),
g AS (SELECT e.a, sum(c.m) AS links FROM e JOIN c ON c.id = e.b GROUP BY e.a)
SELECT k.doc_id, k.n AS n_shingles, coalesce(m.component, k.doc_id) AS component_id, coalesce(c.id, k.doc_id) AS class_id, CAST(coalesce(c.m, 1) AS BIGINT) AS n_class, CAST(coalesce(c.m - 1 + coalesce(g.links, 0), 0) AS BIGINT) AS n_links
FROM k LEFT JOIN c ON c.key = k.key AND k.n > 0 LEFT JOIN m ON m.a = c.id LEFT JOIN g ON g.a = c.id
"""

ORACLES: dict[str, str] = {"op1_suffix_dedup": REPEATS, "op6_ngram_jaccard": NEAR}
