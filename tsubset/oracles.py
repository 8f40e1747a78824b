"""SQL for DuckDB that says what the queries must return, in other ways than the plans compute it.

Covers are found by cutting every left row at all endpoints inside it and asking of each segment whether
some right row holds it; counts by joining every elementary segment with both sides.
"""

from __future__ import annotations

from .sources.derive import duck

FAR = "TIMESTAMP '9999-12-31'"


def us(column: str, alias: str | None = None) -> str:
    return f"epoch_us({column}) AS {alias or column}"


def cover(left: str, right: str, cols: list[str], match: str, covered: bool, far: str = FAR, time: str = "us") -> str:
    """Maximal pieces of each left row that are (not) covered by matching right rows."""
    c = ", ".join(cols)
    show = (lambda x, a: f"epoch_us({x}) AS {a}") if time == "us" else (lambda x, a: f"CAST({x} AS BIGINT) AS {a}")
    return f"""
WITH l0 AS ({left}), r0 AS ({right}),
l AS (SELECT row_number() OVER () AS rid, * REPLACE (coalesce(ve, {far}) AS ve) FROM l0 WHERE vs IS NOT NULL AND (ve IS NULL OR vs < ve)),
r AS (SELECT * REPLACE (coalesce(ve, {far}) AS ve) FROM r0 WHERE vs IS NOT NULL AND (ve IS NULL OR vs < ve)),
pts AS (SELECT rid, vs AS t FROM l UNION SELECT rid, ve FROM l
  UNION SELECT l.rid, r.vs FROM l JOIN r ON {match} AND r.vs > l.vs AND r.vs < l.ve
  UNION SELECT l.rid, r.ve FROM l JOIN r ON {match} AND r.ve > l.vs AND r.ve < l.ve),
seg AS (SELECT rid, t AS a, lead(t) OVER (PARTITION BY rid ORDER BY t) AS b FROM pts),
held AS (SELECT DISTINCT s.rid, s.a FROM seg s JOIN l USING (rid) JOIN r ON {match} AND r.vs <= s.a AND s.a < r.ve WHERE s.b IS NOT NULL),
flag AS (SELECT s.rid, s.a, s.b, h.a IS NOT NULL AS c FROM seg s LEFT JOIN held h ON h.rid = s.rid AND h.a = s.a WHERE s.b IS NOT NULL),
isl AS (SELECT *, sum(n) OVER (PARTITION BY rid ORDER BY a) AS i FROM (SELECT *, CASE WHEN c IS DISTINCT FROM lag(c) OVER (PARTITION BY rid ORDER BY a) THEN 1 ELSE 0 END AS n FROM flag)),
piece AS (SELECT rid, min(a) AS vs, nullif(max(b), {far}) AS ve FROM isl WHERE {'c' if covered else 'NOT c'} GROUP BY rid, i)
SELECT {c}{', ' if c else ''}{show('p.vs', 'vs')}, {show('p.ve', 've')} FROM piece p JOIN (SELECT * EXCLUDE (vs, ve) FROM l) USING (rid)"""


def merged(body: str, by: list[str], far: str = FAR, time: str = "us") -> str:
    """Coalesced periods, from running counts of endpoints."""
    b = ", ".join(by)
    show = (lambda x, a: f"epoch_us({x}) AS {a}") if time == "us" else (lambda x, a: f"CAST({x} AS BIGINT) AS {a}")
    return f"""
WITH s AS (SELECT {b}, vs, coalesce(ve, {far}) AS ve FROM ({body})),
e AS (SELECT {b}, t, sum(d) AS d FROM (SELECT {b}, vs AS t, 1 AS d FROM s UNION ALL SELECT {b}, ve, -1 FROM s) GROUP BY {b}, t),
c AS (SELECT {b}, t, sum(d) OVER (PARTITION BY {b} ORDER BY t) AS m, lag(1) OVER (PARTITION BY {b} ORDER BY t) AS f FROM e),
z AS (SELECT {b}, t, m, coalesce(lag(m) OVER (PARTITION BY {b} ORDER BY t), 0) AS p FROM c),
x AS (SELECT {b}, t, m, lead(t) OVER (PARTITION BY {b} ORDER BY t) AS n FROM z WHERE (m > 0) <> (p > 0))
SELECT {b}, {show('t', 'vs')}, {show(f'nullif(n, {far})', 've')} FROM x WHERE m > 0"""


def bag(left: str, right: str, by: list[str], count: str, form: str, time: str = "us") -> str:
    """``count`` of a and b on elementary segments, as multiplicities or layers."""
    b = ", ".join(by)
    same = lambda x, y: " AND ".join(f"{x}.{c} IS NOT DISTINCT FROM {y}.{c}" for c in by)
    show = (lambda x, a: f"epoch_us({x}) AS {a}") if time == "us" else (lambda x, a: f"CAST({x} AS BIGINT) AS {a}")
    head = f"""
WITH l AS ({left}), r AS ({right}),
pts AS (SELECT {b}, vs AS t FROM l UNION SELECT {b}, ve FROM l UNION SELECT {b}, vs FROM r UNION SELECT {b}, ve FROM r),
seg AS (SELECT {b}, t AS s, lead(t) OVER (PARTITION BY {b} ORDER BY t) AS e FROM pts WHERE t IS NOT NULL),
ca AS (SELECT {', '.join('g.' + c for c in by)}, g.s, count(*) AS a FROM seg g JOIN l ON {same('g', 'l')} AND l.vs <= g.s AND g.s < l.ve GROUP BY ALL),
cb AS (SELECT {', '.join('g.' + c for c in by)}, g.s, count(*) AS b FROM seg g JOIN r ON {same('g', 'r')} AND r.vs <= g.s AND g.s < r.ve GROUP BY ALL),
m AS (SELECT {', '.join('g.' + c for c in by)}, g.s, g.e, {count} AS m FROM seg g
  LEFT JOIN ca ON {same('ca', 'g')} AND ca.s = g.s LEFT JOIN cb ON {same('cb', 'g')} AND cb.s = g.s WHERE g.e IS NOT NULL)"""
    if form == "multiplicity":
        return f"""{head},
i AS (SELECT *, sum(n) OVER (PARTITION BY {b} ORDER BY s) AS i FROM (SELECT *, CASE WHEN m IS DISTINCT FROM lag(m) OVER (PARTITION BY {b} ORDER BY s) THEN 1 ELSE 0 END AS n FROM m))
SELECT {b}, {show('min(s)', 'vs')}, {show('max(e)', 've')}, CAST(any_value(m) AS BIGINT) AS mult FROM i WHERE m > 0 GROUP BY {b}, i"""
    return f"""{head},
y AS (SELECT {b}, s, e, unnest(range(1, m + 1)) AS layer FROM m WHERE m > 0),
i AS (SELECT *, sum(n) OVER (PARTITION BY {b}, layer ORDER BY s) AS i FROM (SELECT *, CASE WHEN s IS DISTINCT FROM lag(e) OVER (PARTITION BY {b}, layer ORDER BY s) THEN 1 ELSE 0 END AS n FROM y))
SELECT {b}, {show('min(s)', 'vs')}, {show('max(e)', 've')}, CAST(layer AS BIGINT) AS layer FROM i GROUP BY {b}, layer, i"""


DIFF = "CAST(greatest(coalesce(a, 0) - coalesce(b, 0), 0) AS BIGINT)"
INTER = "CAST(least(coalesce(a, 0), coalesce(b, 0)) AS BIGINT)"

ORDERS_L = f"SELECT * FROM ({duck('cust_stay')}) WHERE id % 2 = 0"
ORDERS_R = f"SELECT * FROM ({duck('cust_stay')}) WHERE id % 2 = 1"
SUPP_L = f"SELECT k, rf, vs, ve FROM ({duck('supp_ship')}) WHERE ls = 'O'"
SUPP_R = f"SELECT k, rf, vs, ve FROM ({duck('supp_ship')}) WHERE ls = 'F'"
HOT_L = f"SELECT * FROM ({duck('hot_events')}) WHERE id % 2 = 0"
HOT_R = f"SELECT * FROM ({duck('hot_events')}) WHERE id % 2 = 1"
ALL = ["k", "id", "st"]
KEY = "l.k = r.k"

ANTI_ORDERS = cover(ORDERS_L, ORDERS_R, ALL, KEY, False)
PAIRS = f"FROM ({ORDERS_L}) l JOIN ({ORDERS_R}) r ON l.k = r.k AND l.vs < r.ve AND r.vs < l.ve"
SEMI_ORDERS = f"SELECT l.k, l.id, l.st, {us('greatest(l.vs, r.vs)', 'vs')}, {us('least(l.ve, r.ve)', 've')} {PAIRS}"
SEMI_RAW = f"SELECT l.k, l.st, greatest(l.vs, r.vs) AS vs, least(l.ve, r.ve) AS ve {PAIRS}"
EMPTY = "SELECT CAST(0 AS BIGINT) AS violations WHERE false"

DIFF_MULT, DIFF_LAYERS = bag(SUPP_L, SUPP_R, ["k", "rf"], DIFF, "multiplicity"), bag(SUPP_L, SUPP_R, ["k", "rf"], DIFF, "layers")
INTER_MULT, INTER_LAYERS = bag(SUPP_L, SUPP_R, ["k", "rf"], INTER, "multiplicity"), bag(SUPP_L, SUPP_R, ["k", "rf"], INTER, "layers")

LINE = "SELECT l_suppkey AS k, l_returnflag AS rf, l_quantity AS q FROM lineitem"
LINES_L, LINES_R = f"{LINE} WHERE l_linestatus = 'O'", f"{LINE} WHERE l_linestatus = 'F'"
KK_L = "SELECT c_custkey, nullif(c_custkey % 7, 0) AS kk FROM customer"
KK_R = "SELECT o_custkey % 5 + 1 AS kk FROM orders"

LIFE, SLOT, NEVER = duck("life"), duck("slot"), "9223372036854775807"
COPIES, SETS = duck("copies"), duck("sets")
LIVES = f"SELECT pieces, k, vs, ve FROM ({duck('supp_life')}), (SELECT unnest([1, 2, 4, 8, 16, 32, 64])::BIGINT AS pieces)"
PIECES = f"SELECT pieces, k, vs + i * s AS vs, vs + i * s + greatest(1, s // 2) AS ve FROM (SELECT *, (ve - vs) // pieces AS s, unnest(range(pieces)) AS i FROM ({LIVES}))"
CHILD, PARENT = duck("cust_stay"), duck("tenure")
FK = cover(CHILD, PARENT, ALL, KEY, False)
STATE, BUY = duck("user_state"), duck("user_buy")

NOT_IN = f"""SELECT id, vs, ve FROM (
{cover(f"SELECT nullif(k % 7, 0) AS k, id, vs, ve FROM ({ORDERS_L})", f"SELECT nullif(k % 11, 0) AS k, vs, ve FROM ({ORDERS_R})", ['id'], "(l.k = r.k OR l.k IS NULL OR r.k IS NULL)", False)})"""

BI_L = "SELECT o_custkey AS k, epoch_us(l_shipdate) // 86400000000 AS vs, epoch_us(l_shipdate) // 86400000000 + 30 + l_linenumber AS ve, epoch_us(o_orderdate) // 86400000000 AS ts, epoch_us(o_orderdate) // 86400000000 + 200 AS te FROM lineitem JOIN orders ON l_orderkey = o_orderkey"

ORACLES: dict[str, str] = {
    "nt_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')",
    "nt_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')",
    "nt_not_in": f"SELECT * FROM ({KK_L}) WHERE kk NOT IN (SELECT kk FROM ({KK_R}))",
    "nt_not_exists": f"SELECT * FROM ({KK_L}) l WHERE NOT EXISTS (SELECT 1 FROM ({KK_R}) r WHERE r.kk = l.kk)",
    "nt_except": f"({LINES_L}) EXCEPT ({LINES_R})",
    "nt_except_all": f"({LINES_L}) EXCEPT ALL ({LINES_R})",
    "nt_except_sql": f"SELECT DISTINCT * FROM ({LINES_L}) EXCEPT (SELECT * FROM ({LINES_R}))",
    "nt_except_all_sql": f"({LINES_L}) EXCEPT ALL ({LINES_R})",
    "nt_intersect": f"({LINES_L}) INTERSECT ({LINES_R})",
    "nt_intersect_sql": f"({LINES_L}) INTERSECT ({LINES_R})",
    "nt_intersect_all": f"({LINES_L}) INTERSECT ALL ({LINES_R})",
    "nt_intersect_all_sql": f"({LINES_L}) INTERSECT ALL ({LINES_R})",
    "nt_intersect_all_composed": f"({LINES_L}) INTERSECT ALL ({LINES_R})",
    "nt_fk_violations": "SELECT l_orderkey, count(*) AS n FROM lineitem WHERE l_orderkey NOT IN (SELECT o_orderkey FROM orders WHERE o_orderstatus <> 'P') GROUP BY 1",
    "nt_labels_docs": "SELECT doc_id FROM documents EXCEPT SELECT doc_id FROM labels",
    "nt_array_key_except": "SELECT CAST(embedding[1] AS DOUBLE) AS x FROM (SELECT embedding FROM embeddings EXCEPT SELECT embedding FROM embeddings WHERE vec_id % 3 = 0)",
    "seq_join_orders": f"SELECT l.k, l.id, l.st, {us('greatest(l.vs, r.vs)', 'vs')}, {us('least(l.ve, r.ve)', 've')}, r.id AS r_id, r.st AS r_st {PAIRS}",
    "seq_semi_orders": SEMI_ORDERS,
    "seq_semi_merge_orders": SEMI_ORDERS,
    "seq_semi_sql_orders": SEMI_ORDERS,
    "seq_semi_cases_orders": SEMI_ORDERS,
    "seq_semi_nested_orders": SEMI_ORDERS,
    "seq_semi_snapshot_orders": cover(ORDERS_L, ORDERS_R, ALL, KEY, True),
    "seq_semi_coalesced_orders": merged(SEMI_RAW, ["k", "st"]),
    "plain_join_orders": f"SELECT l.k, l.id, {us('l.vs', 'vs')}, {us('l.ve', 've')}, {us('r.vs', 'r_vs')}, {us('r.ve', 'r_ve')} FROM ({ORDERS_L}) l JOIN ({ORDERS_R}) r ON l.k = r.k",
    "range_join_orders": SEMI_ORDERS,
    **{f"seq_anti_{s}_orders": ANTI_ORDERS for s in ("gap", "materialised", "merge", "sql", "fourcase", "fold", "postprocess", "hash", "sliced", "cogroup")},
    "seq_anti_no_projection": ANTI_ORDERS,
    "seq_anti_left_sorted": ANTI_ORDERS,
    "seq_anti_precoalesced_orders": ANTI_ORDERS,
    "seq_anti_nested_orders": ANTI_ORDERS,
    "seq_anti_sliced_events": cover(HOT_L, HOT_R, ["k", "id"], KEY, False),
    "seq_anti_hot_events": cover(HOT_L, HOT_R, ["k", "id"], KEY, False),
    "seq_anti_open_ends_events": cover(STATE, BUY, ["k", "id", "et"], KEY, False),
    "seq_anti_not_in_orders": NOT_IN,
    "seq_anti_int_turns": cover(f"SELECT k, role, vs, ve FROM ({duck('turns')}) WHERE role = 'assistant'", f"SELECT k, vs, ve FROM ({duck('turns')}) WHERE role = 'user'", ["k", "role"], KEY, False, "999999999999", "int"),
    "seq_difference_orders": cover(f"SELECT k, st, make_timestamp(vs) AS vs, make_timestamp(ve) AS ve FROM ({merged(f'SELECT k, st, vs, ve FROM ({ORDERS_L})', ['k', 'st'])})", ORDERS_R, ["k", "st"], "l.k = r.k AND l.st = r.st", False),
    "seq_difference_literal_orders": cover(f"SELECT k, st, vs, ve FROM ({ORDERS_L})", ORDERS_R, ["k", "st"], "l.k = r.k AND l.st = r.st", False),
    "seq_intersection_orders": cover(f"SELECT k, st, make_timestamp(vs) AS vs, make_timestamp(ve) AS ve FROM ({merged(f'SELECT k, st, vs, ve FROM ({ORDERS_L})', ['k', 'st'])})", ORDERS_R, ["k", "st"], "l.k = r.k AND l.st = r.st", True),
    "seq_diffall_sweep_supp": DIFF_MULT,
    "seq_diffall_merge_supp": DIFF_MULT,
    "seq_diffall_layers_supp": DIFF_LAYERS,
    "seq_diffall_sql_supp": DIFF_MULT,
    "seq_diffall_sliced_supp": DIFF_LAYERS,
    "seq_diffall_two_level_supp": DIFF_MULT,
    "seq_interall_direct_supp": INTER_LAYERS,
    "seq_interall_composed_supp": INTER_MULT,
    "seq_interall_merge_supp": INTER_MULT,
    "seq_union_all": f"SELECT k, st, {us('vs')}, {us('ve')} FROM ({CHILD})",
    "seq_union_distinct": merged(f"SELECT k, st, vs, ve FROM ({CHILD})", ["k", "st"]),
    "coalesce_orders": merged(f"SELECT k, st, vs, ve FROM ({CHILD})", ["k", "st"]),
    "elements_orders": f"SELECT k, count(*) AS n, min(vs) AS first_vs, max(ve) AS last_ve, CAST(sum(ve - vs) AS BIGINT) AS covered FROM ({merged(CHILD, ['k'])}) GROUP BY k",
    "timeslice_orders": f"SELECT k, id, st FROM ({CHILD}) WHERE vs <= TIMESTAMP '1998-01-01' AND ve > TIMESTAMP '1998-01-01'",
    "current_orders": f"SELECT l.k, l.id, l.st FROM ({ORDERS_L}) l WHERE vs <= TIMESTAMP '1998-01-01' AND ve > TIMESTAMP '1998-01-01' AND EXISTS (SELECT 1 FROM ({ORDERS_R}) r WHERE r.k = l.k AND r.vs <= TIMESTAMP '1998-01-01' AND r.ve > TIMESTAMP '1998-01-01')",
    "nonseq_orders": f"SELECT k, id, st, {us('vs')}, {us('ve')} FROM ({ORDERS_L}) l WHERE NOT EXISTS (SELECT 1 FROM ({ORDERS_R}) r WHERE r.k = l.k)",
    "statement_except_all_supp": f"SELECT k, rf, vs, ve FROM ({DIFF_LAYERS})",
    "statement_anti_orders": ANTI_ORDERS,
    "clip_orders": f"SELECT k, id, st, {us('''greatest(vs, TIMESTAMP '1998-01-01')''', 'vs')}, {us('''least(ve, TIMESTAMP '1998-04-01')''', 've')} FROM ({CHILD}) WHERE vs < TIMESTAMP '1998-04-01' AND ve > TIMESTAMP '1998-01-01'",
    "seq_select_project": f"SELECT k, {us('vs')}, {us('ve')} FROM ({CHILD}) WHERE st = 'F'",
    "seq_project_distinct": merged(f"SELECT k, vs, ve FROM ({CHILD}) WHERE st = 'F'", ["k"]),
    "seq_fk_orders": FK,
    "current_fk_orders": f"SELECT k, id, st FROM ({CHILD}) c WHERE vs <= TIMESTAMP '1999-06-01' AND ve > TIMESTAMP '1999-06-01' AND NOT EXISTS (SELECT 1 FROM ({PARENT}) p WHERE p.k = c.k AND p.vs <= TIMESTAMP '1999-06-01' AND p.ve > TIMESTAMP '1999-06-01')",
    "seq_fk_lines": cover("SELECT l_orderkey AS k, l_linenumber AS id, l_shipdate AS vs, l_shipdate + to_days(10) AS ve FROM lineitem", "SELECT o_orderkey AS k, o_orderdate AS vs, o_orderdate + to_days(365) AS ve FROM orders", ["k", "id"], KEY, False),
    "semijoin_reduce_lines": f"SELECT k, rf, {us('vs')}, {us('ve')} FROM ({duck('supp_ship')}) l WHERE EXISTS (SELECT 1 FROM ({duck('supp_ship')}) r WHERE r.k = l.k AND r.rf = 'R' AND r.k % 20 = 0 AND r.vs < l.ve AND l.vs < r.ve)",
    "seq_count_supp": bag(f"SELECT k, vs, ve FROM ({duck('supp_ship')})", f"SELECT k, vs, ve FROM ({duck('supp_ship')}) WHERE false", ["k"], "CAST(coalesce(a, 0) AS BIGINT)", "multiplicity"),
    "seq_left_outer_orders": f"SELECT l.k, l.id, l.st, {us('greatest(l.vs, r.vs)', 'vs')}, {us('least(l.ve, r.ve)', 've')}, r.id AS r_id, r.st AS r_st {PAIRS} UNION ALL SELECT *, NULL, NULL FROM ({ANTI_ORDERS})",
    "seq_max_orders": f"WITH s AS ({CHILD}), p AS (SELECT k, vs AS t FROM s UNION SELECT k, ve FROM s), g AS (SELECT k, t AS a, lead(t) OVER (PARTITION BY k ORDER BY t) AS b FROM p) SELECT g.k, {us('a', 'vs')}, {us('b', 've')}, max(s.id) AS value FROM g JOIN s ON s.k = g.k AND s.vs <= a AND a < s.ve GROUP BY ALL",
    "seq_min_orders": f"WITH s AS ({CHILD}), p AS (SELECT k, vs AS t FROM s UNION SELECT k, ve FROM s), g AS (SELECT k, t AS a, lead(t) OVER (PARTITION BY k ORDER BY t) AS b FROM p) SELECT g.k, {us('a', 'vs')}, {us('b', 've')}, min(s.id) AS value FROM g JOIN s ON s.k = g.k AND s.vs <= a AND a < s.ve GROUP BY ALL",
    "seq_sum_orders": f"WITH s AS ({CHILD}), p AS (SELECT k, vs AS t FROM s UNION SELECT k, ve FROM s), g AS (SELECT k, t AS a, lead(t) OVER (PARTITION BY k ORDER BY t) AS b FROM p) SELECT g.k, {us('a', 'vs')}, {us('b', 've')}, CAST(sum(s.id) AS BIGINT) AS total, count(*) AS n FROM g JOIN s ON s.k = g.k AND s.vs <= a AND a < s.ve GROUP BY ALL",
    "udtf_anti_turns": f"SELECT k, vs, ve FROM ({cover(f"SELECT k, role, vs, ve FROM ({duck('turns')}) WHERE role <> 'user'", f"SELECT k, vs, ve FROM ({duck('turns')}) WHERE role = 'user'", ['k', 'role'], KEY, False, '999999999999', 'int')})",
    "udaf_covered_orders": f"SELECT k, CAST(sum(ve - vs) AS BIGINT) AS covered FROM ({merged(CHILD, ['k'])}) GROUP BY k",
    "sql_function_orders": f"SELECT l.id, r.id AS r_id {PAIRS}",
    "stream_tumbling_events": "SELECT event_type, epoch_us(date_trunc('hour', ts)) AS vs, epoch_us(date_trunc('hour', ts)) + 3600000000 AS ve, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding_events": "SELECT event_type, vs, vs + 3600000000 AS ve, count(*) AS n FROM (SELECT event_type, unnest([epoch_us(ts) // 1800000000 * 1800000000, epoch_us(ts) // 1800000000 * 1800000000 - 1800000000]) AS vs FROM events) GROUP BY ALL",
    "stream_session_events": "SELECT event_type, min(u) AS vs, max(u) + 3600000000 AS ve, count(*) AS n FROM (SELECT *, sum(f) OVER (PARTITION BY event_type ORDER BY u) AS s FROM (SELECT event_type, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY event_type ORDER BY ts) < 3600000000 THEN 0 ELSE 1 END AS f FROM events)) GROUP BY event_type, s",
    "stream_dedup_events": "SELECT DISTINCT user_id, event_type FROM events",
    "stream_fk_events": "SELECT event_id, user_id FROM events WHERE user_id NOT IN (SELECT c_custkey FROM customer WHERE c_nationkey < 20)",
    "time_avg_orders": f"SELECT k, CAST(sum(id * n) AS DOUBLE) / CAST(sum(n) AS DOUBLE) AS value FROM (SELECT k, id, epoch_us(ve) // 86400000000 - epoch_us(vs) // 86400000000 AS n FROM ({CHILD})) GROUP BY k",
    "asof_events": "SELECT v.event_id, p.event_id AS r_event_id FROM (SELECT * FROM events WHERE event_type = 'click') v ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON v.user_id = p.user_id AND v.ts >= p.ts",
    "w1_semi": f"SELECT l.k, l.x, greatest(l.vs, r.vs) AS vs, least(l.ve, r.ve) AS ve FROM ({LIFE}) l JOIN ({SLOT}) r ON l.k = r.k AND l.vs < r.ve AND r.vs < l.ve",
    "w1_anti": cover(LIFE, SLOT, ["k", "x"], KEY, False, NEVER, "int"),
    "w2_diffall": bag(COPIES, SETS, ["k", "x"], DIFF, "layers", "int"),
    "w1_pairs": f"SELECT count(DISTINCT l.k) AS keys, count(*) AS pairs FROM ({LIFE}) l JOIN ({SLOT}) r ON l.k = r.k",
    "w2_pairs": f"SELECT count(DISTINCT l.k) AS keys, count(*) AS pairs FROM ({COPIES}) l JOIN ({SETS}) r ON l.k = r.k",
    "w6_fragments": f"""SELECT pieces, count_if(i = 0)::BIGINT AS l, count_if(i = 1)::BIGINT AS r, count_if(i = 2)::BIGINT AS out_rows
FROM (SELECT pieces, 0 AS i FROM ({LIVES}) UNION ALL SELECT pieces, 1 FROM ({PIECES}) UNION ALL SELECT pieces, 2 FROM ({cover(LIVES, PIECES, ["pieces"], "l.k = r.k AND l.pieces = r.pieces", False, NEVER, "int")})) GROUP BY pieces""",
    "planted_difference": bag(f"SELECT k, id, st, vs, ve FROM ({ORDERS_L})", f"SELECT k, id, st, vs, ve FROM ({ORDERS_L}) WHERE st <> 'F'", ["k", "id", "st"], DIFF, "multiplicity"),
    "seq_full_outer_orders": f"SELECT l.k, l.id, l.st, {us('greatest(l.vs, r.vs)', 'vs')}, {us('least(l.ve, r.ve)', 've')}, r.id AS rid, r.st AS rst {PAIRS} UNION ALL SELECT *, NULL, NULL FROM ({ANTI_ORDERS}) UNION ALL SELECT k, NULL, NULL, vs, ve, id, st FROM ({cover(ORDERS_R, ORDERS_L, ALL, KEY, False)})",
    "card_fragmentation": f"SELECT (SELECT count(*) FROM ({ORDERS_L})) AS l, (SELECT count(*) FROM ({ORDERS_R})) AS r, (SELECT count(*) FROM ({ANTI_ORDERS})) AS out_rows",
    "pairs_examined": f"SELECT count(DISTINCT l.k) AS keys, count(*) AS pairs FROM ({ORDERS_L}) l JOIN ({ORDERS_R}) r ON l.k = r.k",
    "coverage_law_orders": f"SELECT CAST(sum(epoch_us(ve) - epoch_us(vs)) AS BIGINT) AS covered FROM ({ORDERS_L})",
    **{f"lemma_{n}": EMPTY for n in ("semi_is_join", "anti_is_minus_semi", "difference_is_anti", "intersection_is_semi", "intersect_all", "complement", "strategies", "coalescing")},
    "agg_rollup": f"SELECT st, count(*) AS violations, grouping(st) AS all_st FROM ({FK}) GROUP BY ROLLUP (st)",
    "agg_cube": f"SELECT st, k % 5 AS g, count(*) AS violations, grouping(st) AS all_st, grouping(k % 5) AS all_g FROM ({FK}) GROUP BY CUBE (st, k % 5)",
    "win_rank": f"SELECT k, id, vs, ve, rank FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY ve - vs DESC, id, vs) AS rank FROM ({FK})) WHERE rank <= 2",
    "topk_violations": f"SELECT k, id, vs, ve FROM ({FK}) ORDER BY ve - vs DESC, id, vs LIMIT 25",
    "json_props": "SELECT event_type, CAST(props ->> '$.k' AS BIGINT) AS n, count(*) AS c FROM events GROUP BY ALL",
    "bitemporal_difference": f"""WITH d AS ({BI_L}), l AS (SELECT * FROM d WHERE vs % 2 = 0), r AS (SELECT * FROM d WHERE vs % 2 = 1),
v AS (SELECT k, unnest([vs, ve]) AS t FROM d), va AS (SELECT k, t AS a, lead(t) OVER (PARTITION BY k ORDER BY t) AS b FROM (SELECT DISTINCT k, t FROM v)),
x AS (SELECT k, unnest([ts, te]) AS t FROM d), xa AS (SELECT k, t AS a, lead(t) OVER (PARTITION BY k ORDER BY t) AS b FROM (SELECT DISTINCT k, t FROM x)),
cell AS (SELECT va.k, va.a, va.b, xa.a AS c, xa.b AS e FROM va JOIN xa USING (k) WHERE va.b IS NOT NULL AND xa.b IS NOT NULL)
SELECT k, CAST(sum((b - a) * (e - c)) AS BIGINT) AS area FROM cell
WHERE EXISTS (SELECT 1 FROM l WHERE l.k = cell.k AND l.vs <= a AND a < l.ve AND l.ts <= c AND c < l.te)
  AND NOT EXISTS (SELECT 1 FROM r WHERE r.k = cell.k AND r.vs <= a AND a < r.ve AND r.ts <= c AND c < r.te) GROUP BY k""",
}
