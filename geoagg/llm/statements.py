"""DuckDB statements that give the same rows as the queries which SQL can express."""

from __future__ import annotations

NGRAM_JOIN = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS g FROM d
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id
  JOIN n x ON x.doc_id = a.doc_id JOIN n y ON y.doc_id = b.doc_id
  WHERE 10 * x.n >= 9 * y.n AND 10 * y.n >= 9 * x.n
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 90 * (any_value(x.n) + any_value(y.n) - count(*))
), pairs AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links
), reach(a, b) AS (SELECT a, b FROM pairs UNION SELECT reach.a, pairs.b FROM reach JOIN pairs ON reach.b = pairs.a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(r.m, d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT a AS doc_id, min(b) AS m FROM reach GROUP BY a) r USING (doc_id)
"""

SUBSTRING_DEDUP = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), v AS (
  SELECT doc_id, unnest(range(1, len(w) - 18)) AS p, unnest(list_transform(range(1, len(w) - 18), lambda i: md5(array_to_string(w[i:i + 19], ' ')))) AS h FROM d WHERE len(w) >= 20
), late AS (
  SELECT doc_id, p FROM (SELECT doc_id, p, row_number() OVER (PARTITION BY h ORDER BY doc_id, p) AS k FROM v) WHERE k > 1
), word AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS x FROM d
), seen AS (
  SELECT word.doc_id, word.p, x, max(late.p) OVER (PARTITION BY word.doc_id ORDER BY word.p) AS q
  FROM word LEFT JOIN late ON late.doc_id = word.doc_id AND late.p = word.p
), k AS (
  SELECT doc_id, count(*) FILTER (q > p - 20) AS gone, coalesce(string_agg(x, ' ' ORDER BY p) FILTER (q IS NULL OR q <= p - 20), '') AS rest FROM seen GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, sha256(coalesce(rest, '')) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id)
"""

DECONTAMINATION = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents
), b AS (
  SELECT item_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark
), win AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS n, unnest(list_transform(range(1, greatest(len(w) - 9, 1) + 1), lambda i: array_to_string(w[i:i + 9], ' '))) AS g FROM b WHERE len(w) > 0
), size AS (SELECT DISTINCT n FROM win
), v AS (
  SELECT doc_id, n, unnest(range(1, len(w) - n + 2)) AS p, unnest(list_transform(range(1, len(w) - n + 2), lambda i: array_to_string(w[i:i + n - 1], ' '))) AS g FROM d, size WHERE len(w) >= n
), m AS (SELECT v.doc_id, v.p, v.n, win.item_id FROM v JOIN win ON v.n = win.n AND v.g = win.g
), hit AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + n)) AS q FROM m) GROUP BY doc_id
), item AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN item USING (doc_id)
"""

SUFFIX_DEDUP = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents
), part AS (
  SELECT doc_id, a, substr(x, 2 * a + 1, 2 * 1199) AS y, least(1000, length(x) // 2 - 199 - a) AS n
  FROM (SELECT doc_id, x, unnest(range(0, length(x) // 2 - 199, 1000)) AS a FROM d)
), v AS (
  SELECT doc_id, a + unnest(range(0, n)) AS p, unnest(list_transform(range(0, n), lambda i: md5_number(substr(y, 2 * i + 1, 400)))) AS h FROM part
), again AS (SELECT doc_id, p FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY h) AS k FROM v) WHERE k > 1
), cut AS (
  SELECT doc_id, p, CASE WHEN p <= lag(p) OVER w + 200 THEN 0 ELSE 1 END AS new FROM again WINDOW w AS (PARTITION BY doc_id ORDER BY p)
), span AS (
  SELECT doc_id, min(p) AS a, max(p) + 200 AS b FROM (SELECT doc_id, p, sum(new) OVER (PARTITION BY doc_id ORDER BY p) AS k FROM cut) GROUP BY doc_id, k
), edge AS (
  SELECT doc_id, lag(b, 1, 0) OVER w AS low, a AS high FROM span WINDOW w AS (PARTITION BY doc_id ORDER BY a)
  UNION ALL SELECT doc_id, max(b), 1000000000 FROM span GROUP BY doc_id
), kept AS (
  SELECT edge.doc_id, string_agg(substr(x, 2 * low + 1, 2 * (high - low)), '' ORDER BY low) AS y FROM edge JOIN d USING (doc_id) GROUP BY edge.doc_id
), spans AS (SELECT doc_id, count(*) AS n, sum(b - a) AS gone FROM span GROUP BY doc_id)
SELECT d.doc_id, CAST(length(x) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(y, x))) AS kept_sha256
FROM d LEFT JOIN spans USING (doc_id) LEFT JOIN kept USING (doc_id)
"""

# The patterns of the base kinds, as the contract has them.
BASE_KINDS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)",
    "card": r"[0-9](?:[\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# Every match is put between two marks; places are the lengths of the pieces between them.
_MARKED = "SELECT doc_id, {n} AS k, '{kind}' AS kind, string_split(regexp_replace(coalesce(text, ''), '({pattern})', chr(1) || '\\1' || chr(2), 'g'), chr(1)) AS parts FROM documents"
PII_BASE = (
    "WITH cut AS (\n  "
    + "\n  UNION ALL ".join(_MARKED.replace("{n}", str(n)).replace("{kind}", kind).replace("{pattern}", pattern) for n, (kind, pattern) in enumerate(BASE_KINDS.items(), 1))
    + r"""
), m AS (
  SELECT doc_id, k, kind, split_part(parts[i], chr(2), 1) AS hit,
         CAST(list_sum(list_transform(parts[1:i - 1], lambda x: length(x))) AS BIGINT) - (i - 2) AS a
  FROM (SELECT doc_id, k, kind, parts, unnest(range(2, len(parts) + 1)) AS i FROM cut)
), num AS (SELECT *, regexp_replace(hit, '[^0-9]', '', 'g') AS digits FROM m
), good AS (
  SELECT * FROM num WHERE CASE kind
    WHEN 'email' THEN true
    WHEN 'ip' THEN len(list_filter(string_split(hit, '.'), lambda x: length(ltrim(x, '0')) > 3 OR TRY_CAST(x AS BIGINT) > 255)) = 0
    WHEN 'card' THEN length(digits) BETWEEN 14 AND 19 AND list_sum(list_transform(range(1, length(digits) + 1),
      lambda i: CASE WHEN i % 2 = 1 THEN CAST(digits[-i] AS INT) ELSE CAST(digits[-i] AS INT) * 2 - CASE WHEN CAST(digits[-i] AS INT) > 4 THEN 9 ELSE 0 END END)) % 10 = 0
    ELSE length(digits) BETWEEN 10 AND 15 END
), each AS (
  SELECT doc_id, count(*) FILTER (k = 1) AS e, count(*) FILTER (k = 2) AS i, count(*) FILTER (k = 3) AS c, count(*) FILTER (k = 4) AS p,
         string_agg(kind || ':' || a || ':' || (a + length(hit)), ',' ORDER BY a, k) AS s FROM good GROUP BY doc_id
)
SELECT d.doc_id, coalesce(e, 0) AS n_email, coalesce(i, 0) AS n_ip, coalesce(c, 0) AS n_card, coalesce(p, 0) AS n_phone, sha256(coalesce(s, '')) AS base_sha256
FROM documents d LEFT JOIN each USING (doc_id)
"""
)
