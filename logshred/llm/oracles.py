"""DuckDB SQL for the operators that SQL can express."""

from .quality import STOP_WORDS

LINE_DEDUP_TEXT = """
line AS (
  SELECT doc_id, pos, l, len(regexp_extract_all(l, '[^ \\t-\\r]+')) AS w
  FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS pos FROM {docs})
),
often AS (SELECT l FROM line GROUP BY l HAVING count(*) > 1),
rep AS (SELECT * FROM line WHERE l IN (SELECT l FROM often)),
seg AS (SELECT *, pos - row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS g FROM rep),
run AS (
  SELECT a.doc_id, a.pos AS s, b.pos AS e, md5(string_agg(c.l, chr(10) ORDER BY c.pos)) AS h
  FROM seg a JOIN seg b ON a.doc_id = b.doc_id AND a.g = b.g AND a.pos <= b.pos
  JOIN seg c ON c.doc_id = a.doc_id AND c.g = a.g AND c.pos BETWEEN a.pos AND b.pos
  GROUP BY a.doc_id, a.pos, b.pos HAVING sum(c.w) >= 50
),
first_run AS (SELECT h, min((doc_id, s)) AS f, count(*) AS n FROM run GROUP BY h HAVING count(*) > 1),
later AS (SELECT r.doc_id, r.s, r.e FROM run r JOIN first_run USING (h) WHERE (r.doc_id, r.s) > f),
gone AS (SELECT DISTINCT l.doc_id, l.pos FROM line l JOIN later r ON l.doc_id = r.doc_id AND l.pos BETWEEN r.s AND r.e),
left_lines AS (SELECT l.* FROM line l ANTI JOIN gone g ON l.doc_id = g.doc_id AND l.pos = g.pos),
deduped AS (
  SELECT d.doc_id, coalesce(t.text, '') AS text, coalesce(n.n_lines, 0) AS n_lines, coalesce(g.n_removed, 0) AS n_removed
  FROM {docs} d
  LEFT JOIN (SELECT doc_id, string_agg(l, chr(10) ORDER BY pos) AS text FROM left_lines GROUP BY doc_id) t USING (doc_id)
  LEFT JOIN (SELECT doc_id, count(*) AS n_lines FROM line GROUP BY doc_id) n USING (doc_id)
  LEFT JOIN (SELECT doc_id, count(*) AS n_removed FROM gone GROUP BY doc_id) g USING (doc_id)
)
"""
LINE_DEDUP = f"WITH {LINE_DEDUP_TEXT.format(docs='documents')} SELECT doc_id, md5(text) AS text_md5, n_lines, n_removed FROM deduped"

SHINGLE_TEXT = """
w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ \\t-\\r]+') AS ws FROM {docs}),
sh AS (
  SELECT DISTINCT doc_id, md5(array_to_string(ws[i : i + 4], ' ')) AS s
  FROM (SELECT doc_id, ws, unnest(generate_series(1, greatest(len(ws) - 4, 1))) AS i FROM w WHERE len(ws) > 0)
),
cnt AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
ov AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS o FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (
  SELECT u, v FROM ov JOIN cnt x ON x.doc_id = u JOIN cnt y ON y.doc_id = v WHERE 100 * o >= 80 * (x.n + y.n - o)
),
both_ways AS (SELECT u, v FROM link UNION ALL SELECT v, u FROM link),
reach AS (
  SELECT doc_id, doc_id AS r FROM w
  UNION SELECT reach.doc_id, b.v FROM reach JOIN both_ways b ON reach.r = b.u
),
comp AS (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY doc_id)
"""
NGRAM_JOIN = f"""WITH RECURSIVE {SHINGLE_TEXT.format(docs='documents')}
SELECT w.doc_id, coalesce(cnt.n, 0) AS n_shingles, component_id FROM w LEFT JOIN cnt USING (doc_id) JOIN comp USING (doc_id)"""

_ITEM_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
DECONTAMINATION_TEXT = f"""
iw AS (SELECT item_id, {_ITEM_WORDS} AS ws FROM benchmark WHERE item_id IS NOT NULL),
win AS (
  SELECT DISTINCT item_id, least(len(ws), 10) AS m, array_to_string(ws[i : i + 9], ' ') AS k
  FROM (SELECT item_id, ws, unnest(generate_series(1, greatest(len(ws) - 9, 1))) AS i FROM iw WHERE len(ws) > 0)
),
dw AS (SELECT doc_id, {_ITEM_WORDS} AS ws FROM {{docs}}),
dwin AS (
  SELECT doc_id, i, m, array_to_string(ws[i : i + m - 1], ' ') AS k
  FROM (SELECT doc_id, ws, m, unnest(generate_series(1, len(ws) - m + 1)) AS i FROM dw, (SELECT DISTINCT m FROM win) WHERE len(ws) >= m)
),
occ AS (SELECT d.doc_id, d.i, d.m, item_id FROM dwin d JOIN win ON win.k = d.k AND win.m = d.m),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(i, i + m - 1)) AS p FROM occ) GROUP BY doc_id),
itm AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM occ GROUP BY doc_id)
"""
DECONTAMINATION = f"""WITH {DECONTAMINATION_TEXT.format(docs='documents')}
SELECT dw.doc_id, len(ws) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN hit USING (doc_id) LEFT JOIN itm USING (doc_id)"""

_STOPS = [f(w) for f in (str.lower, str.capitalize, str.upper) for w in STOP_WORDS]
QUALITY = f"""WITH w AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^ \\t-\\r]+') AS ws FROM documents
),
win AS (SELECT doc_id, i, array_to_string(ws[i : i + 7], ' ') AS k FROM (SELECT doc_id, ws, unnest(generate_series(1, len(ws) - 7)) AS i FROM w WHERE len(ws) >= 8)),
twice AS (SELECT doc_id, k FROM win GROUP BY doc_id, k HAVING count(*) > 1),
rep AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(generate_series(i, i + 7)) AS p FROM win JOIN twice USING (doc_id, k)) GROUP BY doc_id),
m AS (
  SELECT doc_id, len(ws) AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
    len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^ \\t-\\r]'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^ \\t-\\r]')))) AS n_dup_lines,
    length(regexp_replace(t, '[^0-9]', '', 'g')) AS n_digits, length(regexp_replace(t, '[^A-Z]', '', 'g')) AS n_upper, len(string_split(t, chr(10))) AS n_lines,
    len(list_filter(ws, lambda x: x IN {tuple(_STOPS)!r})) AS n_stop_words, coalesce(rep.n, 0) AS n_repeat_words
  FROM w LEFT JOIN rep USING (doc_id)
),
j AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND word_chars BETWEEN 2 * n_words AND 20 * n_words AND n_symbols <= 0.2 * word_chars AND n_stop_words >= 0.02 * n_words
  AND n_dup_lines <= 0.5 * n_lines AND n_digits <= 0.3 * word_chars AND n_upper <= 0.6 * word_chars AS kept
FROM j"""
