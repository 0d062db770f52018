"""All driver queries of the lock-conflict engine, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession

from lockscope.plans import cases, fixes, surface, template, workloads as W

ACCESS = """access AS (SELECT o, p, q, row_number() OVER (PARTITION BY o ORDER BY line, p) AS rk FROM
 (SELECT l_orderkey AS o, l_partkey AS p, max(l_quantity) AS q, min(l_linenumber) AS line FROM lineitem GROUP BY 1, 2))"""
GUARDED = ACCESS + ", guarded AS (SELECT o, p, rk, p_size >= q AS guard FROM access JOIN part ON p = p_partkey)"
PAIRS = "SELECT x.o AS a, y.o AS b, min(x.p) AS p FROM {0} x JOIN {0} y ON x.p = y.p AND x.o < y.o {1} GROUP BY 1, 2"
BY_PART = "SELECT p AS part, count(*) AS n_pairs FROM ({}) GROUP BY 1"
SAME_ROW = PAIRS.format("access", "")
GUARD_ROW = PAIRS.format("guarded", "AND x.guard AND y.guard")
FINE = GUARDED + ", fine AS (SELECT g.o, g.p FROM guarded g JOIN (SELECT o FROM guarded GROUP BY o HAVING bool_and(guard)) USING (o))"
FEASIBLE = "SELECT x.o AS a, y.o AS b, count(*) AS shared FROM fine x JOIN fine y ON x.p = y.p AND x.o < y.o GROUP BY 1, 2"
INVERTED = """SELECT DISTINCT x.{t} AS a, y.{t} AS b FROM {r} x JOIN {r} y ON x.{k} = y.{k} AND x.{t} < y.{t}
 JOIN {r} u ON u.{t} = x.{t} AND u.rk > x.rk JOIN {r} v ON v.{t} = y.{t} AND v.{k} = u.{k} AND v.rk < y.rk"""
GAPS = """SELECT gap, count(*) AS waiting, count(*) * (count(*) - 1) // 2 AS n_pairs FROM
 (SELECT m.k, e.k AS gap FROM missing m ASOF LEFT JOIN keys e ON m.k > e.k) GROUP BY gap HAVING count(*) > 1"""
TXN = """cut AS (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 12 HOUR, true) AS fresh FROM events),
t AS (SELECT event_id, ts, user_id, event_type, value, CAST(json_extract(props, '$.k') AS INTEGER) AS k,
 user_id * 100000 + sum(CAST(fresh AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS txn FROM cut)"""
RANKED = TXN + """, ranked AS (SELECT txn, k, row_number() OVER (PARTITION BY txn ORDER BY touched, k) AS rk FROM
 (SELECT txn, k, {}(ts) AS touched FROM t WHERE event_type IN ('signup', 'purchase', 'click') GROUP BY 1, 2))"""
WAITS = TXN + """, span AS (SELECT txn, min(ts) AS begin_ts, max(ts) AS finish_ts FROM t GROUP BY 1),
r AS (SELECT txn, k, CASE WHEN event_type IN ('signup', 'purchase') THEN 'X' ELSE 'S' END AS mode, min(ts) AS at, any_value(begin_ts) AS begin_ts, any_value(finish_ts) AS finish_ts
 FROM t JOIN span USING (txn) WHERE event_type <> 'error' GROUP BY 1, 2, 3),
w AS (SELECT w.txn AS waiter, h.txn AS holder, w.at AS asked, h.at AS held, w.begin_ts AS wb, h.begin_ts AS hb, h.finish_ts AS hf FROM r w JOIN r h
 ON w.k = h.k AND w.txn <> h.txn AND h.at < w.at AND w.at <= h.finish_ts AND (w.mode = 'X' OR h.mode = 'X'))"""
CALLS = "CASE turn % {n} {whens} END"


def _calls(calls: tuple[str, ...]) -> str:
    return CALLS.format(n=len(calls), whens=" ".join(f"WHEN {i} THEN '{c}'" for i, c in enumerate(calls)))


_RANGE = "SELECT '{op}' AS op, (SELECT count(*) FROM part WHERE {exact}) AS exact, (SELECT count(*) FROM part WHERE {sym}) AS symmetric, (SELECT count(*) FROM part WHERE {lit}) AS printed"
_UP, _UPE = "p_size <= (SELECT min(p_size) FROM part WHERE p_size > 25)", "p_size <= (SELECT min(p_size) FROM part WHERE p_size >= 25)"
_DN, _DNE = "p_size >= (SELECT max(p_size) FROM part WHERE p_size < 25)", "p_size >= (SELECT max(p_size) FROM part WHERE p_size <= 25)"
RANGES = " UNION ALL ".join(
    _RANGE.format(op=op, exact=f"p_size {op} 25", sym=s, lit=p)
    for op, s, p in (("=", f"{_UP} AND {_DN}", f"{_UP} AND {_DN}"), ("<", _UPE, _UP), ("<=", _UP, _UP), (">", _DNE, _DNE), (">=", _DN, _DN), ("<>", f"{_UPE} OR {_DNE}", f"{_UP} OR {_DNE}"))
)

#: name -> (query, SQL or None)
TABLE: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {
    "w01_upgrade_pairs_by_part": (W.upgrade_pairs_by_part, f"WITH {ACCESS} {BY_PART.format(SAME_ROW)}"),
    "w01_upgrade_pairs_topk": (W.upgrade_holders_topk, f"WITH {ACCESS} SELECT p AS part, count(*) AS holders, count(*) * (count(*) - 1) // 2 AS n_pairs FROM access GROUP BY 1 ORDER BY 3 DESC, 1 LIMIT 20"),
    "w01g_guarded_by_part": (W.guarded_by_part, f"WITH {GUARDED} {BY_PART.format(GUARD_ROW)}"),
    "w01a_feasible_orders": (W.feasible_pairs, f"WITH {FINE} {FEASIBLE}"),
    "w02_opposite_order_pairs": (W.opposite_order_pairs, f"WITH {ACCESS} " + INVERTED.format(t="o", k="p", r="access")),
    "w03_register_gap_pairs": (W.register_gaps, f"WITH missing AS (SELECT c_custkey AS k FROM customer WHERE c_custkey % 4 <> 0), keys AS (SELECT c_custkey AS k FROM customer WHERE c_custkey % 4 = 0) {GAPS}"),
    "w04_missing_label_gaps": (W.missing_label_gaps, f"WITH keys AS (SELECT doc_id AS k FROM labels), missing AS (SELECT doc_id AS k FROM documents WHERE doc_id NOT IN (SELECT k FROM keys)) {GAPS}"),
    "w05_empty_item_gaps": (W.empty_item_gaps, f"WITH keys AS (SELECT DISTINCT l_orderkey AS k FROM lineitem), missing AS (SELECT o_orderkey AS k FROM orders WHERE o_orderkey NOT IN (SELECT k FROM keys)) {GAPS}"),
    "w06_program_order_pairs": (W.program_order_pairs, "WITH " + RANKED.format("min") + " " + INVERTED.format(t="txn", k="k", r="ranked")),
    "w06_flush_order_pairs": (W.flush_order_pairs, "WITH " + RANKED.format("max") + " " + INVERTED.format(t="txn", k="k", r="ranked")),
    "b07_order_difference": (
        lambda s, d: W.program_order_pairs(s, d).exceptAll(W.flush_order_pairs(s, d)),
        f"SELECT a, b FROM (WITH {RANKED.format('min')} {INVERTED.format(t='txn', k='k', r='ranked')}) EXCEPT SELECT a, b FROM (WITH {RANKED.format('max')} {INVERTED.format(t='txn', k='k', r='ranked')})",
    ),
    "w07_cart_neighbour_pairs": (W.cart_neighbours, "SELECT x.o_orderkey AS a, y.o_orderkey AS b FROM orders x JOIN orders y ON x.o_orderdate = y.o_orderdate AND x.o_orderkey < y.o_orderkey AND abs(x.o_custkey - y.o_custkey) <= 1"),
    "w08_address_pairs": (W.address_pairs, "SELECT x.c_custkey AS a, y.c_custkey AS b FROM customer x JOIN customer y ON x.c_custkey // 10 = y.c_custkey // 10 AND x.c_custkey < y.c_custkey AND abs(x.c_nationkey - y.c_nationkey) <= 1"),
    "w09_enlarged_ranges": (W.enlarged_ranges, RANGES),
    "w10_role_cube": (
        W.role_cube,
        f"""WITH {ACCESS}, pairs AS ({SAME_ROW}), r AS (SELECT least(x.o_orderstatus, y.o_orderstatus) AS role_1, greatest(x.o_orderstatus, y.o_orderstatus) AS role_2
 FROM pairs JOIN orders x ON x.o_orderkey = a JOIN orders y ON y.o_orderkey = b) SELECT role_1, role_2, count(*) AS n_pairs, CAST(grouping(role_1, role_2) AS BIGINT) AS level FROM r GROUP BY CUBE (role_1, role_2)""",
    ),
    "w11_api_counts": (partial(W.api_counts, calls=W.CALLS_A), f"SELECT {_calls(W.CALLS_A)} AS api, count(*) AS n FROM conversations GROUP BY 1"),
    "w11_api_transitions": (
        W.api_transitions,
        f"SELECT api, next_api, count(*) AS n FROM (SELECT {_calls(W.CALLS_A)} AS api, lead({_calls(W.CALLS_A)}) OVER (PARTITION BY conv_id ORDER BY turn) AS next_api FROM conversations) WHERE next_api IS NOT NULL GROUP BY 1, 2",
    ),
    "w12_api_counts_b": (partial(W.api_counts, calls=W.CALLS_B), f"SELECT {_calls(W.CALLS_B)} AS api, count(*) AS n FROM conversations GROUP BY 1"),
    "w13_symbolic_inputs": (
        W.symbolic_inputs,
        r"""SELECT split_part(kv, '=', 1) AS input, count(DISTINCT page_id) AS pages, count(DISTINCT split_part(kv, '=', 2)) AS n_values
 FROM (SELECT page_id, unnest(string_split(regexp_extract(url, '\?([^#]*)', 1), '&')) AS kv FROM pages) WHERE kv LIKE '%=%' GROUP BY 1""",
    ),
    "w14_funnel": (
        W.funnel,
        f"""WITH {FINE} SELECT 'coarse' AS phase, count(DISTINCT o) * (count(DISTINCT o) - 1) // 2 AS n_pairs FROM access
 UNION ALL SELECT 'same_row', count(*) FROM ({SAME_ROW}) UNION ALL SELECT 'guarded', count(*) FROM ({GUARD_ROW}) UNION ALL SELECT 'path', count(*) FROM ({FEASIBLE})""",
    ),
    "w16_wait_edges": (W.wait_edges, f"WITH {WAITS} SELECT DISTINCT waiter, holder FROM w"),
    "w16_two_cycles": (W.two_circles, f"WITH {WAITS} SELECT DISTINCT x.waiter AS a, x.holder AS b FROM w x JOIN w y ON x.waiter = y.holder AND x.holder = y.waiter AND x.waiter < x.holder AND y.held < x.asked AND x.held < y.asked"),
    "w17_wait_die": (partial(W.victims, policy="wait_die"), f"WITH {WAITS} SELECT DISTINCT waiter AS txn FROM w WHERE wb > hb"),
    "w17_wound_wait": (partial(W.victims, policy="wound_wait"), f"WITH {WAITS} SELECT DISTINCT holder AS txn FROM w WHERE wb < hb"),
    "w17_timeout": (partial(W.victims, policy="timeout"), f"WITH {WAITS} SELECT DISTINCT waiter AS txn FROM w WHERE hf - asked > INTERVAL 1 HOUR"),
    "m10_container_log": (
        W.container_log,
        f"""WITH {TXN}, o AS (SELECT *, CASE event_type WHEN 'view' THEN 'get' WHEN 'error' THEN 'remove' ELSE 'put' END AS op,
 CASE event_type WHEN 'view' THEN NULL WHEN 'error' THEN false ELSE true END AS change FROM t),
h AS (SELECT op, coalesce(last_value(change IGNORE NULLS) OVER (PARTITION BY user_id, k ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), false) AS hit FROM o)
SELECT op, hit, CASE WHEN op = 'get' THEN CASE WHEN hit THEN 'key_equal' ELSE 'read_false' END WHEN op = 'put' THEN CASE WHEN hit THEN 'key_equal' ELSE 'read_false,write_true' END
 WHEN hit THEN 'key_equal,write_false' ELSE 'read_false' END AS conditions, count(*) AS n FROM h GROUP BY 1, 2, 3""",
    ),
    "m17_sibling_edges": (W.sibling_edges, f"WITH {ACCESS} SELECT seq, next_seq, count(*) AS n FROM (SELECT rk AS seq, lead(rk) OVER (PARTITION BY o ORDER BY rk) AS next_seq FROM access) WHERE next_seq IS NOT NULL GROUP BY 1, 2"),
    "t02_read_locations": (W.read_locations, "SELECT event_id, CASE WHEN value < 10 THEN 'lazy_read' ELSE 'eager' END AS kind, event_type || ':' || event_id AS loc FROM events WHERE event_type = 'view'"),
    "t03_explicit": (partial(W.write_triggers, explicit=True), f"WITH {TXN} SELECT txn, k, arg_min(event_type || ':' || event_id, (ts, event_id)) AS loc FROM t WHERE event_type IN ('purchase', 'signup') GROUP BY 1, 2"),
    "t04_implicit": (partial(W.write_triggers, explicit=False), f"WITH {TXN} SELECT txn, k, arg_max(event_type || ':' || event_id, (ts, event_id)) AS loc FROM t WHERE event_type = 'click' GROUP BY 1, 2"),
    "b01_table_level_count": (lambda s, d: W.funnel(s, d).where("phase = 'coarse'"), f"WITH {ACCESS} SELECT 'coarse' AS phase, count(DISTINCT o) * (count(DISTINCT o) - 1) // 2 AS n_pairs FROM access"),
}
TABLE |= template.TABLE | cases.TABLE | fixes.TABLE
_BY_KEY = ", by_key AS (SELECT o, p, row_number() OVER (PARTITION BY o ORDER BY p) AS rk FROM access)"
TABLE["w20_orders_by_key"] = (
    fixes.orders_by_key,
    f"WITH {ACCESS}{_BY_KEY} SELECT 'own order' AS config, count(*) AS n_pairs FROM ({INVERTED.format(t='o', k='p', r='access')}) UNION ALL SELECT 'by key', count(*) FROM ({INVERTED.format(t='o', k='p', r='by_key')})",
)
TABLE |= surface.table({
    "TXN": TXN, "ACCESS": ACCESS, "FINE": FINE, "SAME_ROW": SAME_ROW, "FEASIBLE": FEASIBLE, "CONTAINER": TABLE["m10_container_log"][1],
    "PROGRAM": TABLE["w06_program_order_pairs"][1], "FLUSH": TABLE["w06_flush_order_pairs"][1],
})
TABLE["w19_fix_ablation"] = (partial(surface.ablation, table=TABLE), surface.ablation_sql(TABLE))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: q for name, (q, _) in TABLE.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in TABLE.items() if sql}
