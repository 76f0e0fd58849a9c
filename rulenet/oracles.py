"""DuckDB SQL for the rule-net queries; nets are the same integer arithmetic as in ``rulenet.sources.nets``."""

from __future__ import annotations

_LEAD = "SELECT DISTINCT preplace, trans, postplace FROM ({0}) WHERE preplace IS NOT NULL AND postplace IS NOT NULL"
SUCC = _LEAD.format("SELECT l_partkey AS preplace, l_orderkey AS trans, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS postplace FROM lineitem")
DAG = f"SELECT * FROM ({SUCC}) WHERE preplace < postplace"
EVENTS = _LEAD.format("SELECT event_id AS preplace, user_id AS trans, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS postplace FROM events")
CONV = _LEAD.format("SELECT conv_id * 100 + turn AS preplace, conv_id AS trans, lead(conv_id * 100 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS postplace FROM conversations")
_STATE = "CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 WHEN 'view' THEN 5 END"
TYPES = _LEAD.format(f"SELECT CAST({_STATE} AS BIGINT) AS preplace, user_id AS trans, lead(CAST({_STATE} AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS postplace FROM events")
CONTAIN = (
    "SELECT c_custkey + 1000000000000 AS preplace, CAST(1 AS BIGINT) AS trans, c_nationkey + 2000000000000 AS postplace FROM customer"
    " UNION SELECT s_suppkey + 5000000000000, 2, s_nationkey + 2000000000000 FROM supplier"
    " UNION SELECT n_nationkey + 2000000000000, 3, n_regionkey + 3000000000000 FROM nation"
    " UNION SELECT o_orderkey + 4000000000000, 4, o_custkey + 1000000000000 FROM orders"
)
_B = "(SELECT count(*) // 10 FROM part)"
CYL = f"SELECT p_partkey AS preplace, p_partkey * 2 + k AS trans, (p_partkey // {_B} + 1) * {_B} + (p_partkey % {_B} + 7 * k) % {_B} AS postplace FROM part, (SELECT unnest([0, 1]) AS k) WHERE p_partkey // {_B} < 9"


def walk(net: str, goals: str, cap: int, tail: str, keep: str = "TRUE") -> str:
    """Breadth-first levels by a recursive query, and a select over arcs ``x`` with level ``m.d``."""
    return (
        f"WITH RECURSIVE x AS ({net}), lv(place, d) AS (SELECT * FROM (SELECT place, 0 FROM ({goals}) g(place))"
        f" UNION SELECT x.preplace, d + 1 FROM lv JOIN x ON x.postplace = lv.place WHERE d < {cap} AND {keep}),"
        f" m AS (SELECT place, min(d) AS d FROM lv GROUP BY 1) {tail}"
    )


ARCS = "SELECT CAST(x.preplace AS BIGINT) AS preplace, CAST(x.trans AS BIGINT) AS trans, CAST(x.postplace AS BIGINT) AS postplace, CAST(m.d AS INTEGER) AS generation FROM x JOIN m ON x.postplace = m.place"
COUNTS = "SELECT CAST(m.d AS INTEGER) AS generation, CAST(count(*) AS BIGINT) AS new_arcs FROM x JOIN m ON x.postplace = m.place GROUP BY 1"
TOTAL = "SELECT CAST(count(*) AS BIGINT) AS arcs FROM x JOIN m ON x.postplace = m.place"

G_DAG = f"SELECT max(postplace) // 4 FROM ({DAG})"
G_REGION = "SELECT 3000000000001"
PAIRS = f"WITH RECURSIVE x AS ({CONTAIN}), p(source, target, hops) AS (SELECT preplace, postplace, 1 FROM x UNION SELECT x.preplace, p.target, hops + 1 FROM p JOIN x ON x.postplace = p.source WHERE hops < 5)"

WALKS = {
    "w06_cylinder_one_goal": walk(CYL, f"SELECT 9 * {_B}", 10, COUNTS),
    "w07_cylinder_all_goals": walk(CYL, f"SELECT 9 * {_B} + i FROM range({_B}) t(i)", 10, COUNTS),
    "w08_dag_retrieve": walk(DAG, G_DAG, 12, ARCS),
    "w09_cyclic_retrieve": walk(SUCC, "SELECT 7", 8, COUNTS),
    "w10_deep_chain": walk(EVENTS, f"SELECT max(postplace) FROM ({EVENTS})", 90, ARCS),
    "w11_short_chain": walk(CONV, f"SELECT max(postplace) FROM ({CONV})", 80, ARCS),
    "w12_skewed_states": walk(TYPES, "SELECT 3", 5, COUNTS),
    "w13_tree_retrieve": walk(CONTAIN, G_REGION, 5, ARCS),
}


def rules_sql(arcs: list[tuple], goal: int, follow_negative: bool = True) -> str:
    values = ", ".join(f"({a}, {t}, {b})" for a, t, b, kind in arcs if follow_negative or kind == "pos")
    return walk(f"SELECT * FROM (VALUES {values}) v(preplace, trans, postplace)", f"SELECT {goal}", 10, ARCS)


WITHIN = (
    "WITH RECURSIVE li AS (SELECT 'N' AS ik, CAST(n_nationkey AS BIGINT) AS ikey, 'R' AS ok, CAST(n_regionkey AS BIGINT) AS okey FROM nation JOIN region ON n_regionkey = r_regionkey"
    " UNION SELECT 'C', c_custkey, 'N', c_nationkey FROM customer UNION SELECT 'S', s_suppkey, 'N', s_nationkey FROM supplier),"
    " w AS (SELECT * FROM li UNION SELECT li.ik, li.ikey, w.ok, w.okey FROM li JOIN w ON li.ok = w.ik AND li.okey = w.ikey)"
    " SELECT ik, ikey, ok, okey FROM w"
)
BILLABLE = (
    "SELECT c_custkey AS pkey, 'C' AS ptype FROM customer WHERE c_custkey NOT IN ("
    " SELECT o_custkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey"
    " WHERE o_custkey NOT IN (SELECT user_id FROM events WHERE user_id IS NOT NULL))"
)
