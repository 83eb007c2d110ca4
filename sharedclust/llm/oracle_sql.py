"""DuckDB SQL for the operators whose whole result SQL can express, by other ways than the operators'."""

from .decontamination import LEAST_WORDS, MASKS, SHARE

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: All pairs of documents that share a shingle, then reachability.
NEAR_DUPLICATES = rf"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[ \t\n\x0B\f\r]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 1 THEN w ELSE list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) END) AS s FROM w),
e AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM s),
links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.x = b.x AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
near AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
r AS (SELECT doc_id AS d, doc_id AS c FROM documents UNION SELECT near.b, r.c FROM r JOIN near ON near.a = r.d AND r.c < near.b),
g AS (SELECT d, min(c) AS c FROM r GROUP BY d)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, c AS component_id, doc_id = c AS kept FROM s JOIN g ON d = doc_id"""

#: Every 200-byte window of every text, in hexadecimal.
REPEATED_SUBSTRINGS = """
WITH h AS (SELECT doc_id, lower(hex(encode(coalesce(text, '')))) AS h FROM documents),
c AS (SELECT doc_id, length(h) // 2 AS n, b, substr(h, 2000 * b + 1, 2398) AS piece FROM (SELECT doc_id, h, unnest(range(0, (length(h) // 2 + 999) // 1000)) AS b FROM h)),
p AS (SELECT doc_id, n, piece, b * 1000 + o AS i, o FROM (SELECT *, unnest(range(0, least(1000, n - b * 1000))) AS o FROM c)),
k AS (SELECT doc_id, i, CASE WHEN i + 200 <= n THEN md5(substr(piece, 2 * o + 1, 400)) END AS k, substr(piece, 2 * o + 1, 2) AS x FROM p),
t AS (SELECT k FROM k WHERE k IS NOT NULL GROUP BY k HAVING count(*) > 1),
m AS (SELECT doc_id, i, x, max(CASE WHEN t.k IS NOT NULL THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 199 PRECEDING AND CURRENT ROW) AS gone FROM k LEFT JOIN t ON k.k = t.k),
v AS (SELECT *, gone = 1 AND coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), 0) = 0 AS starts FROM m),
d AS (SELECT doc_id, count(*) AS n_bytes, CAST(sum(gone) AS BIGINT) AS n_removed, count(*) FILTER (starts) AS n_spans, coalesce(string_agg(x, '' ORDER BY i) FILTER (gone = 0), '') AS kept FROM v GROUP BY doc_id)
SELECT doc_id, coalesce(n_bytes, 0) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256
FROM documents LEFT JOIN d USING (doc_id)"""

#: Every diagonal of every document and item with enough equal words, without hashes or seeds.
DECONTAMINATION = rf"""
WITH split AS (SELECT 'd' AS kind, doc_id AS id, text FROM documents UNION ALL SELECT 'b', item_id, text FROM benchmark),
words AS (SELECT kind, id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \t\n\x0B\f\r!-/:-@\[-`\{{-~]+'), lambda x: x <> '') AS w FROM split),
items AS (SELECT id AS item, w, len(w) AS n FROM words WHERE kind = 'b' AND len(w) >= {LEAST_WORDS}),
docs AS (SELECT id, w FROM words WHERE kind = 'd'),
iw AS (SELECT item, n, unnest(w) AS x, generate_subscripts(w, 1) AS k FROM items),
dw AS (SELECT id, unnest(w) AS x, generate_subscripts(w, 1) AS p FROM docs),
lines AS (SELECT id, item, n, p - k AS g, count(*) AS e FROM dw JOIN iw USING (x) GROUP BY ALL HAVING e >= least({min(m.count("1") for m in MASKS)}, {SHARE} * n)),
laid AS (SELECT l.id, l.item, l.n, l.g, l.e, list_transform(range(1, l.n + 1), lambda k: CASE WHEN l.g + k >= 1 AND d.w[l.g + k] = t.w[k] THEN '1' ELSE '0' END) AS same FROM lines l JOIN docs d ON d.id = l.id JOIN items t ON t.item = l.item),
fits AS (SELECT * FROM laid WHERE e >= {SHARE} * n OR regexp_matches(array_to_string(same, ''), '{"|".join(MASKS).replace("0", ".")}')),
held AS (SELECT DISTINCT id, item, n, k FROM (SELECT id, item, n, unnest(same) AS s, generate_subscripts(same, 1) AS k FROM fits) WHERE s = '1'),
shares AS (SELECT id, item, count(*) / any_value(n) AS share FROM held GROUP BY id, item HAVING count(*) / any_value(n) >= {SHARE}),
best AS (SELECT id, count(*) AS n_items, max(share) AS top, arg_min(item, (-share, item)) AS item FROM shares GROUP BY id)
SELECT doc_id, n_items IS NOT NULL AS contaminated, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, item AS best_item, round(CAST(top AS DOUBLE), 6) AS best_share
FROM documents LEFT JOIN best ON id = doc_id"""

_WORDS = r"list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"

#: The base statistics of the quality rules.
BASE_QUALITY = rf"""
WITH w AS (SELECT doc_id, coalesce(text, '') AS t, {_WORDS} AS w FROM documents),
l AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM w),
e AS (SELECT doc_id, unnest(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) AS x, unnest(range(1, len(w) - 1)) AS i FROM w),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, x) AS n FROM e) WHERE n > 1),
c AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM r, (SELECT unnest([0, 1, 2]) AS k) GROUP BY 1),
s AS (
  SELECT doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
    len(l) - len(list_distinct(l)) AS n_dup_lines, coalesce(c.n, 0) AS n_repeat_words
  FROM w JOIN l USING (doc_id) LEFT JOIN c USING (doc_id))
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
  n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM s"""

#: The base counts of the secret scan.
BASE_SECRETS = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents)
SELECT doc_id,
  CAST(len(list_filter(regexp_extract_all(t, '(?i:password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 1), lambda x: len(x) >= 8)) AS BIGINT) AS n_assign,
  CAST(len(list_filter(regexp_extract_all(t, 'AKIA[A-Z0-9]+'), lambda x: len(x) >= 16)) AS BIGINT) AS n_access,
  CAST(len(list_filter(regexp_extract_all(t, '[0-9a-f]+'), lambda x: len(x) >= 32)) AS BIGINT) AS n_hex FROM t"""

#: The base counts of personal data.
BASE_PERSONAL_DATA = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
c AS (SELECT doc_id, t, list_transform(regexp_extract_all(t, '[0-9]([\x20-]?[0-9])+'), lambda x: regexp_replace(x, '[^0-9]', '', 'g')) AS cards FROM t)
SELECT doc_id,
  CAST(len(regexp_extract_all(t, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+')) AS BIGINT) AS n_email,
  CAST(len(list_filter(regexp_extract_all(t, '[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)'), lambda x: len(list_filter(string_split(x, '.'), lambda p: len(ltrim(p, '0')) > 3 OR coalesce(TRY_CAST(p AS INTEGER), 999) > 255)) = 0)) AS BIGINT) AS n_ip,
  CAST(len(list_filter(cards, lambda x: len(x) BETWEEN 13 AND 19 AND list_sum(list_transform(range(0, len(x)), lambda i:
    CASE WHEN i % 2 = 0 THEN CAST(x[len(x) - i] AS INTEGER) ELSE 2 * CAST(x[len(x) - i] AS INTEGER) - CASE WHEN CAST(x[len(x) - i] AS INTEGER) > 4 THEN 9 ELSE 0 END END)) % 10 = 0)) AS BIGINT) AS n_card,
  CAST(len(list_filter(regexp_extract_all(t, '\+[0-9][\x20().0-9-]+[0-9]'), lambda x: len(regexp_replace(x, '[^0-9]', '', 'g')) BETWEEN 9 AND 15)) AS BIGINT) AS n_phone FROM c"""

ORACLE_SQL = {
    "op7_near_duplicates": NEAR_DUPLICATES,
    "op8_repeated_substrings": REPEATED_SUBSTRINGS,
    "op10_decontamination": DECONTAMINATION,
    "base_quality": BASE_QUALITY,
    "base_secrets": BASE_SECRETS,
    "base_personal_data": BASE_PERSONAL_DATA,
}
