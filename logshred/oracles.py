"""DuckDB SQL of the engine's queries, stated anew on the given tables."""

from __future__ import annotations

from .sources.corpora import APP_LINE, ORDER_LINE, PATH, SHIP_LINE

_PV = f"""pv AS (SELECT CAST(floor(event_id * 10 / (SELECT max(event_id) + 1 FROM events)) AS BIGINT) AS block_id, event_id AS row_id, {PATH} AS value
 FROM events WHERE event_type IN ('view', 'click')),
ps AS (SELECT *, regexp_replace(value, '[0-9A-Za-z]', '', 'g') AS sketch FROM pv)"""
_RANKS = "SELECT sketch, count(*) AS n, row_number() OVER (ORDER BY count(*) DESC, sketch) - 1 AS rank FROM ps {where} GROUP BY sketch"
_URL = "u AS (SELECT page_id, url AS value, regexp_replace(url, '[0-9A-Za-z]', '', 'g') AS sketch FROM pages)"
_MASK = """(CASE WHEN regexp_matches({v}, '[0-9]') THEN 1 ELSE 0 END + CASE WHEN regexp_matches({v}, '[a-f]') THEN 2 ELSE 0 END + CASE WHEN regexp_matches({v}, '[A-F]') THEN 4 ELSE 0 END
 + CASE WHEN regexp_matches({v}, '[g-z]') THEN 8 ELSE 0 END + CASE WHEN regexp_matches({v}, '[G-Z]') THEN 16 ELSE 0 END + CASE WHEN regexp_matches({v}, '[^0-9A-Za-z]') THEN 32 ELSE 0 END)"""
_FRAGS = f"""{_PV}, wh AS ({_RANKS.format(where='')}),
m AS (SELECT ps.*, rank FROM ps JOIN wh USING (sketch)),
fr AS (SELECT block_id, row_id, rank, unnest(string_split_regex(value, '[^0-9A-Za-z]')) AS f, generate_subscripts(string_split_regex(value, '[^0-9A-Za-z]'), 1) - 1 AS slot FROM m)"""
_SPECS = f"""{_FRAGS}, sp0 AS (SELECT block_id, rank, slot, count(*) AS n, min(f) AS lo, max(f) AS hi, CAST(bit_or({_MASK.format(v='f')}) AS INT) AS type_mask, max(length(f)) AS max_len, min(length(f)) AS min_len,
 max(CASE WHEN regexp_matches(f, '^0[0-9]') THEN 1 ELSE 0 END) AS lead FROM fr GROUP BY ALL),
sp AS (SELECT *, lo = hi AS is_const, CASE WHEN lo = hi THEN lo END AS const_val,
 CASE WHEN lo = hi THEN 'const' WHEN type_mask = 1 AND min_len >= 1 AND max_len <= 18 AND lead = 0 THEN 'int' WHEN type_mask = 1 AND min_len >= 1 AND max_len <= 18 AND min_len = max_len THEN 'int_fixed'
  WHEN type_mask = 1 AND min_len >= 1 AND lead = 0 AND max_len <= 38 THEN 'decimal' ELSE 'str' END AS encoding FROM sp0)"""
_SPEC_OUT = "SELECT block_id, rank, slot, n, is_const, const_val, type_mask, max_len, min_len, encoding FROM sp"
_APP = f"app AS (SELECT event_id AS row_id, CAST(floor(event_id / 1000) AS BIGINT) AS block_id, {APP_LINE} AS line FROM events)"
_SHIP = f"ship AS (SELECT {SHIP_LINE} AS line FROM lineitem)"
_ORDER = f"ord AS (SELECT {ORDER_LINE} AS line FROM orders)"
_NAME = "nam AS (SELECT c_name AS line FROM customer UNION ALL SELECT s_name FROM supplier UNION ALL SELECT p_brand FROM part UNION ALL SELECT n_name FROM nation)"
_DOCS = "doc AS (SELECT unnest(string_split(text, chr(10))) AS line FROM documents)"
_LOGS = {"app_log": (_APP, "app"), "ship_log": (_SHIP, "ship"), "order_log": (_ORDER, "ord"), "name_log": (_NAME, "nam"), "doc_lines": (_DOCS, "doc"), "url_log": ("url AS (SELECT url AS line FROM pages)", "url")}
_HASH = "('0x' || substr(md5(row_id::VARCHAR), 1, 8))::BIGINT % modulus"


def grep(log: str, text: str) -> str:
    cte, name = _LOGS[log]
    return f"WITH {cte} SELECT count(*) AS value FROM {name} WHERE contains(line, '{text.strip('*')}')"


def _sweep(percents: list[float]) -> str:
    rows = ", ".join(f"({float(p)}, {int(p)}, 100)" if p == int(p) else f"({float(p)}, {int(round(p * 100))}, 10000)" for p in percents)
    return f"""WITH {_PV}, p(percent, lim, modulus) AS (VALUES {rows}), s AS (SELECT sketch, percent, count(*) AS n, max(CASE WHEN {_HASH} < lim THEN 1 ELSE 0 END) AS seen FROM ps, p GROUP BY ALL)
SELECT percent::DOUBLE AS percent, CAST(sum(seen) AS BIGINT) AS n_sketches, CAST(sum(n) AS BIGINT) AS n, CAST(sum(CASE WHEN seen = 0 THEN n ELSE 0 END) AS BIGINT) AS n_miss FROM s GROUP BY 1"""


_C = "CAST(round(value * 100) AS BIGINT)"
_K = "CAST(regexp_extract(props, '([0-9]+)', 1) AS INT)"
_CHUNK = "concat('blk_', lpad(lower(hex((event_id * 7919) % 4096)), 3, '0'), '_', event_id)"
_T = "substr(ts::VARCHAR, 1, 10) AS day, substr(ts::VARCHAR, 12, 8) AS clock"
_VALUES = f"""e AS (SELECT *, {_T}, user_id::VARCHAR AS u, {_K}::VARCHAR AS k, {_C}::VARCHAR AS c, {_CHUNK} AS chunk, {PATH} AS path FROM events),
v(template_id, var, value) AS (
 SELECT t, 'day', day FROM (SELECT *, CASE event_type WHEN 'view' THEN 0 WHEN 'click' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END AS t FROM e)
 UNION ALL SELECT CASE event_type WHEN 'view' THEN 0 WHEN 'click' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END, 'clock', clock FROM e
 UNION ALL SELECT CASE event_type WHEN 'view' THEN 0 WHEN 'purchase' THEN 2 ELSE 4 END, 'chunk', chunk FROM e WHERE event_type IN ('view', 'purchase', 'error')
 UNION ALL SELECT CASE event_type WHEN 'view' THEN 0 ELSE 4 END, 'bytes', c FROM e WHERE event_type IN ('view', 'error')
 UNION ALL SELECT CASE event_type WHEN 'view' THEN 0 ELSE 1 END, 'path', path FROM e WHERE event_type IN ('view', 'click')
 UNION ALL SELECT CASE event_type WHEN 'click' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END, 'user', u FROM e WHERE event_type <> 'view'
 UNION ALL SELECT 1, 'k', k FROM e WHERE event_type = 'click'
 UNION ALL SELECT 4, 'code', k FROM e WHERE event_type = 'error'
 UNION ALL SELECT 2, 'total', CAST(CAST(value AS DECIMAL(18, 2)) AS VARCHAR) FROM e WHERE event_type = 'purchase'
 UNION ALL SELECT 2, 'peer', concat('10.0.', u, '.', k, ':', 1024 + event_id % 50000) FROM e WHERE event_type = 'purchase'
 UNION ALL SELECT 3, 'account', concat('u', u, '@h', k, '.example.com') FROM e WHERE event_type = 'signup')"""
_HOUSE = f"h AS ({_RANKS.format(where='WHERE block_id = 0')})"
_MATCHED = f"WITH {_PV}, {_HOUSE}, m AS (SELECT ps.*, rank FROM ps LEFT JOIN h USING (sketch))"


def _open_rows() -> dict[str, str]:
    app_bytes = "CASE WHEN event_type IN ('view', 'error') THEN CAST(round(value * 100) AS BIGINT) END"
    return {
        "P1": grep("app_log", "blk_55f_4241"), "P2": grep("app_log", "1231"), "P3": grep("app_log", "10.0.121.96"), "P4": "SELECT count(*) AS value FROM events WHERE user_id = 8 AND event_type <> 'view'",
        "P5": grep("name_log", "Customer#000000042"), "P6": grep("app_log", "ERROR"), "P7": "SELECT count(*) AS value FROM orders WHERE o_orderpriority = '4-NOT SPECIFIED'", "P8": grep("url_log", "example.org"),
        "P9": grep("url_log", "page=2"), "P10": grep("app_log", "part-0069"), "P11": "SELECT count(*) AS value FROM lineitem WHERE l_suppkey = 7", "P12": grep("doc_lines", "24be64439e3e"), "P13": grep("app_log", "blk_czf"),
        "X1": f"SELECT count(*) AS value FROM (SELECT {app_bytes} AS b FROM events) WHERE b::VARCHAR LIKE '1%'", "X2": grep("app_log", "blk_4ff_"), "X3": "SELECT count(*) AS value FROM lineitem WHERE l_orderkey::VARCHAR LIKE '502%'",
        "X4": "SELECT count(*) AS value FROM customer WHERE c_name LIKE 'Customer#0000001%'", "X5": grep("url_log", "https://m."), "X6": "SELECT count(*) AS value FROM lineitem WHERE CAST(round(l_extendedprice * 100) AS BIGINT)::VARCHAR LIKE '2%'",
        "X7": "SELECT count(*) AS value FROM lineitem WHERE l_orderkey::VARCHAR LIKE '4%'", "S1": grep("ship_log", "28,"), "S2": "SELECT count(*) AS value FROM lineitem WHERE l_orderkey::VARCHAR LIKE '%502'",
        "S3": f"SELECT count(*) AS value FROM (SELECT {app_bytes} AS b FROM events) WHERE b::VARCHAR LIKE '%05'", "S4": grep("url_log", ".html"), "S5": "SELECT count(*) AS value FROM customer WHERE c_name LIKE '%99'",
        "R1": f"SELECT count(*) AS value FROM (SELECT {app_bytes} AS b FROM events) WHERE b > 1342", "R2": "SELECT count(*) AS value FROM lineitem WHERE CAST(l_quantity AS INT) >= 10 AND CAST(l_quantity AS INT) < 20", "R3": "SELECT count(*) AS value FROM orders WHERE year(o_orderdate) <= 1997",
    }


def _open_suite() -> str:
    rows, kind = _open_rows(), {"P": "point", "X": "prefix", "S": "suffix", "R": "range"}
    return " UNION ALL ".join(f"SELECT '{k}' AS id, '{kind[k[0]]}' AS kind, value FROM ({sql})" for k, sql in rows.items())


def _production_suite() -> str:
    b = "CAST(round(value * 100) AS BIGINT)"
    has_b, t = "event_type IN ('view', 'error')", "CASE event_type WHEN 'view' THEN '0' WHEN 'click' THEN '1' WHEN 'purchase' THEN '2' WHEN 'signup' THEN '3' ELSE '4' END"
    one = {
        "W1": "SELECT count(*) AS v FROM events WHERE event_type = 'error' AND user_id = 8",
        "W2": f"SELECT sum({b}) AS v FROM events WHERE event_type = 'error'",
        "W4": f"SELECT max({b}) AS v FROM events WHERE {has_b} AND {b}::VARCHAR LIKE '1%'",
        "W5": "SELECT 10 * count(*) AS v FROM events WHERE event_type = 'purchase'",
        "W6": "SELECT count(*) AS v FROM pm WHERE rank = 1",
        "W7": "SELECT max(CAST(string_split_regex(value, '[^0-9A-Za-z]')[2] AS BIGINT)) AS v FROM pm WHERE rank = 2",
        "W8": "SELECT count(*) AS v FROM lineitem WHERE l_orderkey::VARCHAR LIKE '5%' AND l_orderkey::VARCHAR LIKE '%2'",
        "W9": f"SELECT count(*) AS v FROM events WHERE event_type = 'error' AND user_id = 8 AND {b}::VARCHAR LIKE '1%'",
        "W10": f"SELECT count(*) AS v FROM events WHERE event_type = 'error' AND user_id = 8 AND {b} >= 1000 AND {b} < 5000",
        "W11": "SELECT count(*) AS v FROM events WHERE event_type IN ('error', 'purchase')",
        "W12": "SELECT count(*) AS v FROM events WHERE event_type <> 'error'",
        "W13": "SELECT sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS v FROM lineitem WHERE l_returnflag = 'R' AND l_orderkey::VARCHAR LIKE '50%'",
        "W16": "SELECT count(DISTINCT user_id) AS v FROM events WHERE event_type = 'error'",
        "W19": "SELECT count(*) AS v FROM doc WHERE contains(line, 'token')",
        "W20": f"SELECT sum({b}) AS v FROM events WHERE event_type = 'error' AND user_id::VARCHAR LIKE '1%'",
        "W21": "SELECT count(*) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority LIKE '1-%'",
    }
    grouped = {
        "W3": f"SELECT {t} AS g, min({b}) AS v FROM events WHERE {has_b} GROUP BY 1",
        "W14": "SELECT substr(ts::VARCHAR, 1, 10) AS g, count(*) AS v FROM events WHERE event_type = 'error' GROUP BY 1",
        "W15": f"SELECT user_id::VARCHAR AS g, sum({b}) AS v FROM events WHERE event_type = 'error' GROUP BY 1 ORDER BY v DESC, g LIMIT 10",
        "W17": "SELECT regexp_extract(url, '^[^:]*://([^/?#]*)', 1) AS g, count(*) AS v FROM pages GROUP BY 1",
        "W18": "SELECT rank::VARCHAR AS g, count(*) AS v FROM pm GROUP BY 1",
        "W22": "SELECT p AS g, count(*) AS v FROM lineitem, (VALUES ('502'), ('4'), ('17'), ('9')) t(p) WHERE starts_with(l_orderkey::VARCHAR, p) GROUP BY 1",
    }
    parts = [f"SELECT '{k}' AS id, NULL::VARCHAR AS grp, CAST(v AS BIGINT) AS value FROM ({s})" for k, s in one.items()] + [f"SELECT '{k}' AS id, g AS grp, CAST(v AS BIGINT) AS value FROM ({s})" for k, s in grouped.items()]
    return f"WITH {_PV}, wh AS ({_RANKS.format(where='')}), pm AS (SELECT ps.*, rank FROM ps JOIN wh USING (sketch)), {_DOCS} " + " UNION ALL ".join(parts)


_ERRORS = "SELECT CAST(floor(event_id / 1000) AS BIGINT) AS block_id, event_id, value, event_type = 'error' AS a, user_id < 40 AS b FROM events"
ORACLES = {
    "sketch_extract": f"WITH {_URL} SELECT page_id, sketch, CAST(length(sketch) + 1 AS INT) AS n_frag FROM u",
    "sketch_fragments": f"WITH {_URL} SELECT page_id, array_to_string(string_split_regex(value, '[^0-9A-Za-z]'), '|') AS fragments, true AS lossless FROM u",
    "sketch_fingerprint": f"WITH {_URL} SELECT DISTINCT sketch, ('0x' || substr(md5(sketch), 1, 15))::BIGINT AS fp FROM u",
    "type_mask": f"SELECT CAST({_MASK.format(v='v')} AS INT) AS mask, count(*) AS n FROM (SELECT p_name AS v FROM part UNION ALL SELECT props FROM events UNION ALL SELECT url FROM pages) GROUP BY 1",
    "sketch_warehouse": f"WITH {_URL} SELECT 'url' AS var, sketch, row_number() OVER (ORDER BY count(*) DESC, sketch) - 1 AS rank, count(*) AS n_sample, length(sketch) + 1 AS n_frag FROM u GROUP BY sketch",
    "main_sketch": f"WITH {_URL}, {_PV}, a AS (SELECT 'url' AS var, sketch FROM u UNION ALL SELECT 'path', sketch FROM ps), c AS (SELECT var, sketch, count(*) AS n_sample, row_number() OVER (PARTITION BY var ORDER BY count(*) DESC, sketch) AS r FROM a GROUP BY var, sketch) SELECT var, sketch, n_sample FROM c WHERE r = 1",
    "warehouse_sample_sweep": _sweep([0.1, 0.5, 1, 5, 10, 100]),
    "miss_rate_sweep": _sweep([1, 10, 50]),
    "sketch_match": f"{_MATCHED} SELECT block_id, rank, count(*) AS n, CASE WHEN rank IS NULL THEN NULL ELSE sum(length(sketch) + 1) END AS frags FROM m GROUP BY block_id, rank",
    "outliers": f"{_MATCHED} SELECT DISTINCT block_id, row_id FROM m WHERE rank IS NULL",
    "template_parse": f"WITH {_VALUES} SELECT template_id, var, count(*) AS n, CAST(sum(length(value)) AS BIGINT) AS chars, count(DISTINCT value) AS n_distinct FROM v GROUP BY 1, 2",
    "spec_extract": f"WITH {_SPECS} {_SPEC_OUT}",
    "spec_static_agg": f"WITH {_SPECS} {_SPEC_OUT}",
    "spec_dynamic_agg": f"WITH {_SPECS} {_SPEC_OUT}",
    "spec_constant_units": f"WITH {_SPECS} SELECT block_id, rank, slot, const_val, n FROM sp WHERE is_const",
    "spec_global_only": f"""WITH {_FRAGS}, g AS (SELECT rank, slot, bit_or({_MASK.format(v='f')}) AS mk, max(length(f)) AS most FROM fr WHERE block_id = 0 GROUP BY ALL),
 j AS (SELECT block_id, row_id, min(CASE WHEN coalesce(({_MASK.format(v='f')} | mk) = mk AND length(f) <= most, false) THEN 1 ELSE 0 END) AS fit FROM fr LEFT JOIN g USING (rank, slot) GROUP BY 1, 2)
 SELECT block_id, count(*) AS n, CAST(sum(fit) AS BIGINT) AS n_fit FROM j GROUP BY 1""",
    "unit_encoding": f"WITH {_SPECS} SELECT rank, slot, encoding, count(*) AS n_blocks FROM sp GROUP BY ALL",
    "backup_placeholders": f"WITH {_FRAGS} SELECT block_id, row_id, rank, row_number() OVER (PARTITION BY block_id ORDER BY rank, row_id) AS number FROM m WHERE rank > 0",
    "restore_roundtrip": f"WITH {_FRAGS} SELECT block_id, row_id, value FROM m WHERE rank > 0",
    "position_batches": f"WITH {_FRAGS} SELECT block_id, rank, slot, count(*) AS n, CAST(ceil(count(*) / 7) AS BIGINT) AS n_batches, CAST(ceil(count(*) / 7) * 64 AS BIGINT) AS bytes FROM fr GROUP BY ALL",
    "spec_filter": f"WITH {_SPECS} SELECT block_id, rank, slot, type_mask, max_len FROM sp WHERE rank = 0 AND slot = 4 AND type_mask & 1 = 1 AND max_len >= 3 AND (NOT is_const OR const_val LIKE '006%')",
    "filter_effectiveness": f"""WITH {_SPECS}, q(query, kind, text, mask) AS (VALUES ('Q1', 'infix', 'czf', 10), ('Q2', 'point', 'part', 10), ('Q3', 'prefix', '006', 1), ('Q4', 'suffix', '00891', 1), ('Q5', 'infix', 'gz', 8))
 SELECT query, kind, text, count(*) AS n_units, count(*) FILTER (WHERE type_mask & mask = mask AND max_len >= length(text) AND (kind <> 'point' OR min_len <= length(text)) AND (NOT is_const OR
  CASE kind WHEN 'point' THEN const_val = text WHEN 'prefix' THEN starts_with(const_val, text) WHEN 'suffix' THEN ends_with(const_val, text) ELSE contains(const_val, text) END)) AS n_kept FROM sp, q GROUP BY 1, 2, 3""",
    "grep_brute_force": grep("app_log", "bytes: 1"),
    "gp_point": grep("app_log", "failed blk_55f_4241"),
    "gp_wildcard": f"WITH {_APP} SELECT count(*) AS value FROM app WHERE regexp_matches(line, '(^| )blk_4f')",
    "lp_count": f"WITH {_PV} SELECT count(*) AS value FROM pv WHERE contains(value, 'part-0069')",
    "str_encoded_count": "SELECT count(*) AS value FROM lineitem WHERE l_orderkey::VARCHAR LIKE '502%'",
    "prefix_table3": "WITH r AS (SELECT CAST(502 * 10 ** k AS BIGINT) AS lo, CAST(503 * 10 ** k AS BIGINT) AS hi FROM range(13) a(k)), s AS (SELECT CAST(m AS INT) AS slot, CASE m WHEN 0 THEN 0 ELSE CAST(8 ** (m - 1) AS BIGINT) END AS lo, CAST(8 ** m AS BIGINT) AS hi FROM range(16) a(m)), t AS (SELECT slot, coalesce(string_agg('[' || r.lo || ',' || r.hi || ')', '' ORDER BY r.lo), '') AS compared FROM s LEFT JOIN r ON r.lo < s.hi AND r.hi > s.lo GROUP BY slot) SELECT slot, compared, count(*) AS n, count_if(l_orderkey::VARCHAR LIKE '502%') AS n_hit FROM lineitem JOIN s ON l_orderkey >= lo AND l_orderkey < hi JOIN t USING (slot) GROUP BY slot, compared",
    "prefix_fixed_width": "SELECT count(*) AS value FROM customer WHERE substr(c_name, 10) LIKE '0000001%'",
    "suffix_fixed_width": "SELECT count(*) AS value FROM customer WHERE substr(c_name, 10) LIKE '%0099'",
    "prefix_multi": "SELECT p AS prefix, count(*) AS n FROM lineitem, (VALUES ('502'), ('4'), ('17'), ('9'), ('1')) t(p) WHERE starts_with(l_orderkey::VARCHAR, p) GROUP BY 1",
    "indexed_bitmap": f"SELECT block_id, CAST(event_id // 32768 + 1 AS BIGINT) AS bucket, count(*) AS n, min(event_id) AS first_row, max(event_id) AS last_row FROM ({_ERRORS}) WHERE a GROUP BY 1, 2",
    "bitmap_and": f"SELECT block_id, count(*) AS n FROM ({_ERRORS}) WHERE a AND b GROUP BY block_id, event_id // 32768",
    "bitmap_or": f"SELECT block_id, count(*) AS n FROM ({_ERRORS}) WHERE a OR b GROUP BY block_id, event_id // 32768",
    "bitmap_apply": f"SELECT CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents, count(*) AS n FROM ({_ERRORS}) WHERE a AND b",
    "bitmap_not": f"SELECT count(*) AS n FROM ({_ERRORS}) WHERE NOT a",
    "shuffle_rule": "WITH m AS (SELECT mask, count(*) AS n FROM (SELECT event_id // 8 AS byte, bit_or(CASE WHEN user_id % 2 = 0 THEN CAST(1 << (7 - event_id % 8) AS BIGINT) ELSE 0 END) AS mask FROM events GROUP BY 1) GROUP BY mask) SELECT mask, string_agg(i::VARCHAR, '' ORDER BY (1 - ((mask >> (7 - i)) & 1)), i) AS positions, n FROM m, range(8) b(i) GROUP BY mask, n",
    "agg_const_unit": "SELECT CAST(10 * count(*) AS BIGINT) AS value, count(*) AS n, count(DISTINCT event_id // 1000) AS n_const FROM events WHERE event_type = 'purchase'",
    "miss_rate_by_block": f"{_MATCHED} SELECT block_id, count(*) AS n, count(*) FILTER (WHERE rank IS NULL) AS n_miss FROM m GROUP BY 1",
    "miss_rate_change": f"{_MATCHED}, r AS (SELECT block_id, count(*) AS n, count(*) FILTER (WHERE rank IS NULL) AS n_miss FROM m GROUP BY 1) SELECT block_id, n_miss, n_miss - lag(n_miss, 1, 0) OVER (ORDER BY block_id) AS change, CAST(sum(n) OVER (ORDER BY block_id) AS BIGINT) AS rows_so_far FROM r",
    "nau_boundary_rate": f"""WITH {_PV}, fr AS (SELECT block_id, sketch, unnest(string_split_regex(value, '[^0-9A-Za-z]')) AS f, generate_subscripts(string_split_regex(value, '[^0-9A-Za-z]'), 1) AS slot FROM ps),
 x AS (SELECT *, (CASE WHEN regexp_matches(f, '^([A-Za-z]+[0-9]+|[0-9]+[A-Za-z]+)$') THEN 1 ELSE 0 END) AS two, regexp_extract(f, '^([A-Za-z]+|[0-9]+)', 1) AS p1, regexp_extract(f, '([A-Za-z]+|[0-9]+)$', 1) AS p2 FROM fr),
 c AS (SELECT block_id, sketch, slot, CASE WHEN min(two) = 1 AND count(*) > 1 AND min(f) <> max(f) AND (min(p1) = max(p1) OR min(p2) = max(p2)) THEN 1 ELSE 0 END AS cut FROM x GROUP BY ALL),
 p AS (SELECT block_id, sketch, length(sketch) AS nau, sum(cut) AS cuts FROM c GROUP BY 1, 2)
 SELECT 'path' AS var, count(*) AS n_patterns, CAST(sum(nau + cuts) AS BIGINT) AS n_boundaries, CAST(sum(nau) AS BIGINT) AS n_nau FROM p""",
    "numeric_unit_share": f"WITH {_FRAGS}, un AS (SELECT bit_or({_MASK.format(v='f')}) AS mk, min(length(f)) AS least, sum(length(f)) AS b FROM fr GROUP BY block_id, rank, slot HAVING min(f) <> max(f)) SELECT count(*) AS n_units, count(*) FILTER (WHERE mk = 1 AND least >= 1) AS n_numeric, CAST(sum(b) AS BIGINT) AS bytes, CAST(coalesce(sum(b) FILTER (WHERE mk = 1 AND least >= 1), 0) AS BIGINT) AS numeric_bytes FROM un",
    "topk_sketches": f"WITH {_URL} SELECT sketch, count(*) AS n_sample FROM u GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 5",
    "rollup_report": f"WITH {_FRAGS} SELECT block_id, rank, count(*) AS n, CAST(grouping(block_id, rank) AS BIGINT) AS level FROM m GROUP BY ROLLUP (block_id, rank)",
    "cube_report": "SELECT event_type, day, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM (SELECT *, substr(ts::VARCHAR, 9, 2) AS day FROM events) GROUP BY CUBE (event_type, day)",
    "w_open_all": _open_suite(),
    "w_prod_all": _production_suite(),
    "asof_version": f"WITH {_PV} SELECT DISTINCT block_id, CASE WHEN block_id >= 8 THEN 2 WHEN block_id >= 4 THEN 1 ELSE 0 END AS version FROM pv",
    "interval_errors": "SELECT a.event_id AS error_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error' AND b.event_type = 'purchase'",
    "session_counts": """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
 s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g), c AS (SELECT user_id, k, count(*) AS n FROM s GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1""",
    "tumbling_errors": "SELECT substr(ts::VARCHAR, 1, 10) AS day, count(*) AS n FROM events WHERE event_type = 'error' GROUP BY 1",
    "sliding_errors": "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR, '%Y-%m-%d %H') AS start, count(*) AS n FROM events, range(4) r(k) WHERE event_type = 'error' GROUP BY 1",
    "anti_outlier_docs": "SELECT source, count(*) AS n FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id) GROUP BY 1",
    "store_reconstruct": f"WITH {_APP} SELECT row_id, md5(line) AS line_md5 FROM app",
    "hit_positions": "SELECT CAST(floor(event_id / 1000) AS BIGINT) AS block_id, event_id AS row_id FROM events WHERE event_type = 'error' AND user_id = 8",
}

#: the five queries of the encoding study
FIVE = ("P1", "P2", "X1", "S3", "R1")
#: a point, a prefix and a range query, for a store of many versions
THREE = ("P1", "X1", "R1")
_FIVE = " UNION ALL ".join(f"SELECT '{k}' AS id, value FROM ({_open_rows()[k]})" for k in FIVE)
_DAY = "substr(ts::VARCHAR, 9, 2)"
_TYPES = ("view", "click", "purchase", "signup", "error")
ORACLES |= {
    "e2_int": _FIVE,
    "e2_str": _FIVE,
    "e2_bitmap": _FIVE,
    "bitmap_density": f"SELECT id, value AS n_hits, (SELECT count(*) FROM events) AS n_rows FROM ({_FIVE})",
    "agg_multi_var_bitmap": f"SELECT CAST(sum({_C}) AS BIGINT) AS value, count(*) AS n FROM events WHERE event_type = 'error' AND user_id = 8 AND {_C} >= 500",
    "prune_blocks": f"SELECT CASE event_type WHEN 'view' THEN 0 ELSE 4 END AS template_id, CAST(floor(event_id / 1000) AS BIGINT) AS block_id FROM events WHERE event_type IN ('view', 'error') GROUP BY 1, 2 HAVING max({_C}) > 34000",
    "grep_inner_wildcard": f"WITH {_APP} SELECT count(*) AS value FROM app WHERE regexp_matches(line, 'user=8.*bytes: 1')",
    "grep_ignore_case": f"WITH {_APP} SELECT count(*) AS value FROM app WHERE contains(lower(line), 'error writer')",
    "grep_regex": f"WITH {_APP} SELECT count(*) AS value FROM app WHERE regexp_matches(line, 'code=[0-4]$')",
    "gp_stored_point": grep("app_log", "failed blk_55f_4241"),
    "lp_stored_count": f"WITH {_PV} SELECT count(*) AS value FROM pv WHERE contains(value, 'part-0069')",
    "ingest_stream": "SELECT count(*) AS n, CAST(0 AS BIGINT) AS n_miss FROM events",
    "mined_store": f"WITH {_APP} SELECT row_id, md5(line) AS line_md5 FROM app",
    "ingest_unlike": f"WITH {_APP} SELECT row_id, md5(line) AS line_md5 FROM app",
    "template_mine": f"""WITH {_APP}, w AS (SELECT string_split(line, ' ') AS ws FROM app WHERE ('0x' || substr(md5(row_id::VARCHAR), 1, 8))::BIGINT % 100 < 10),
 s AS (SELECT array_to_string(list_transform(ws, lambda x: CASE WHEN regexp_extract(x, '^([^=:0-9]*[=:]).', 1) <> '' THEN regexp_extract(x, '^([^=:0-9]*[=:]).', 1) || '<*>' WHEN regexp_matches(x, '[0-9]') THEN '<*>' ELSE x END), ' ') AS signature, len(ws) AS n_words FROM w)
 SELECT row_number() OVER (ORDER BY count(*) DESC, signature) - 1 AS template_id, signature, n_words, count(*) AS n FROM s GROUP BY signature, n_words HAVING count(*) >= 2""",
    "quantiles_by_type": "SELECT event_type, CAST(round(quantile_cont(value, 0.5) * 1000) AS BIGINT) AS p50, CAST(round(quantile_cont(value, 0.9) * 1000) AS BIGINT) AS p90, count(DISTINCT user_id) AS users, 5 AS types FROM events GROUP BY 1",
    "pivot_by_day": f"SELECT {_DAY} AS day, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS \"{t}\"" for t in _TYPES) + " FROM events GROUP BY 1",
    "grouping_sets_report": f"SELECT event_type, day, count(*) AS n FROM (SELECT *, {_DAY} AS day FROM events) GROUP BY GROUPING SETS ((event_type), (day), ())",
    "moving_miss": f"{_MATCHED}, r AS (SELECT block_id, count(*) FILTER (WHERE rank IS NULL) AS n_miss FROM m GROUP BY 1) SELECT block_id, CAST(round(avg(n_miss) OVER (ORDER BY block_id ROWS 2 PRECEDING) * 1000) AS BIGINT) AS moving FROM r",
    "ntile_values": "SELECT event_type, tile, count(*) AS n, min(value) AS least FROM (SELECT *, ntile(4) OVER (PARTITION BY event_type ORDER BY value, event_id) AS tile FROM events) GROUP BY 1, 2",
    "errors_before": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events WHERE event_type = 'error'",
    "hits_intersect": "SELECT event_id AS row_id FROM events WHERE event_type = 'error' AND user_id = 8",
    "hits_except": "SELECT event_id AS row_id FROM events WHERE event_type = 'error' AND user_id <> 8",
    "warehouse_changes": f"WITH {_PV}, a AS (SELECT sketch, count(*) AS n_old FROM ps WHERE block_id < 3 GROUP BY 1), b AS (SELECT sketch, count(*) AS n_new FROM ps WHERE block_id >= 7 GROUP BY 1) SELECT sketch, coalesce(n_old, 0) AS n_old, coalesce(n_new, 0) AS n_new FROM a FULL OUTER JOIN b USING (sketch)",
    "variant_props": f"SELECT event_type, CAST(sum({_K}) AS BIGINT) AS k FROM events GROUP BY 1",
    "file_formats": f"SELECT f AS format, count(*) AS n, CAST(sum({_C}) AS BIGINT) AS cents FROM events, (VALUES ('csv'), ('json'), ('orc')) t(f) GROUP BY 1",
    "stream_dedup": "SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events",
    "stream_static_join": "SELECT c_mktsegment AS segment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1",
}
ORACLES |= {
    "three_versioned": " UNION ALL ".join(f"SELECT '{k}' AS id, value FROM ({_open_rows()[k]})" for k in THREE),
    "versioned_reconstruct": f"WITH {_APP} SELECT row_id, md5(line) AS line_md5 FROM app",
    "main_only_urls": f"WITH {_URL}, k AS (SELECT sketch, count(*) AS n FROM u GROUP BY 1 ORDER BY n DESC, sketch LIMIT 1) SELECT count(*) AS n, count(*) FILTER (WHERE u.sketch <> k.sketch) AS n_outlier FROM u, k",
    "bitmap_forms": f"SELECT id, value AS n, value AS n_listed FROM ({_FIVE})",
    "prefix_squeeze_arrow": "SELECT count(*) FILTER (WHERE l_orderkey::VARCHAR LIKE '4%') AS value FROM lineitem",
    "sql_functions": f"SELECT regexp_replace(o_orderpriority, '[0-9A-Za-z]', '', 'g') AS sketch, CAST({_MASK.format(v='o_orderpriority')} AS INT) AS mask, count(*) AS n, count(*) FILTER (WHERE o_orderkey::VARCHAR LIKE '%05') AS n_suffix, count(*) FILTER (WHERE o_orderkey::VARCHAR LIKE '4%') AS n_prefix FROM orders GROUP BY 1, 2",
    "shred_udtf": f"WITH {_VALUES}, o AS (SELECT v.template_id, var, unnest(string_split_regex(value, '[^0-9A-Za-z]')) AS f, generate_subscripts(string_split_regex(value, '[^0-9A-Za-z]'), 1) - 1 AS slot FROM v WHERE v.template_id = 4) SELECT template_id, var, CAST(slot AS INT) AS slot, count(*) AS n FROM o GROUP BY 1, 2, 3",
    "stream_specs": f"WITH {_PV}, fr AS (SELECT CAST(floor(row_id / 1000) AS BIGINT) AS block_id, sketch, unnest(string_split_regex(value, '[^0-9A-Za-z]')) AS f, generate_subscripts(string_split_regex(value, '[^0-9A-Za-z]'), 1) - 1 AS slot FROM ps) SELECT block_id, sketch, CAST(slot AS INT) AS slot, count(*) AS n, min(f) = max(f) AS is_const, CAST(bit_or({_MASK.format(v='f')}) AS INT) AS type_mask, max(length(f)) AS max_len, min(length(f)) AS min_len FROM fr GROUP BY 1, 2, 3",
    "stream_alarms": "SELECT count(*) AS n, count(*) AS n_miss FROM events WHERE event_type <> 'view' HAVING count(*) > 0",
}
_TRACE = f"""{_PV}, tc AS (SELECT block_id, sketch, count(*) AS n, max(CASE WHEN {_HASH.replace("modulus", "100")} < 10 THEN 1 ELSE 0 END) AS sampled FROM ps GROUP BY 1, 2),
 per AS (SELECT block_id, list(struct_pack(k := sketch, n := n)) AS l, CAST(sum(n) AS BIGINT) AS n FROM tc GROUP BY 1),
 upto AS (SELECT per.block_id, list(DISTINCT sketch) AS seen FROM per JOIN tc ON tc.block_id <= per.block_id AND sampled = 1 GROUP BY 1),
 step(block_id, known) AS (SELECT block_id, seen FROM upto WHERE block_id = 0
  UNION ALL SELECT step.block_id + 1, CASE WHEN 100 * coalesce(list_sum(list_transform(list_filter(l, lambda x: NOT list_contains(known, x.k)), lambda x: x.n)), 0) > 5 * n THEN list_distinct(list_concat(known, seen)) ELSE known END
  FROM step JOIN per USING (block_id) JOIN upto USING (block_id) WHERE step.block_id < (SELECT max(block_id) FROM per)),
 tr AS (SELECT block_id, n, CAST(coalesce(list_sum(list_transform(list_filter(l, lambda x: NOT list_contains(known, x.k)), lambda x: x.n)), 0) AS BIGINT) AS n_miss, len(known) AS n_sketches FROM step JOIN per USING (block_id))"""
ORACLES |= {
    "retrain_trace": f"WITH RECURSIVE {_TRACE} SELECT block_id, n, n_miss, n_sketches, 100 * n_miss > 5 * n AS retrained FROM tr",
    "asof_version": f"WITH RECURSIVE {_TRACE} SELECT a.block_id, CAST(count(b.block_id) AS INT) AS version FROM tr a LEFT JOIN tr b ON b.block_id < a.block_id AND 100 * b.n_miss > 5 * b.n GROUP BY 1",
}
