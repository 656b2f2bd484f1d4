"""The experiments' answers as SQL for DuckDB: every view recomputed from its changed base."""

from __future__ import annotations

from .workloads import EXAMPLE_DELETES, EXAMPLE_INSERTS, EXAMPLE_LINES, PERCENT

_MONEY = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")
_COLUMNS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", *_MONEY, "l_returnflag", "l_linestatus", "l_shipdate"]
_TYPED = ", ".join(f"{c}::DECIMAL(12,2) AS {c}" if c in _MONEY else c for c in _COLUMNS)
_H = "(31 * l_orderkey + 17 * l_linenumber + 7 * l_partkey + l_suppkey) % 1000"
_SHOWN = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity"
_REVENUE = "sum(l_quantity * l_extendedprice)::DECIMAL(38,4) AS revenue, count(*) AS n_lines"


def lines(keyed: bool = False) -> str:
    raw = f"SELECT {_TYPED} FROM lineitem"
    if not keyed:
        return raw
    rest = ", ".join(c for c in _COLUMNS if c not in ("l_orderkey", "l_linenumber"))
    return f"SELECT * FROM ({raw}) QUALIFY row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY {rest}) = 1"


def _replaced(column: str, by: str, cast: str = "") -> str:
    return ", ".join(f"({by}){cast} AS {c}" if c == column else c for c in _COLUMNS)


def changed(mode: str = "mixed", percent: int = PERCENT, keyed: bool = False, grows: str = "l_partkey") -> str:
    """CTEs l (before), gone, come and after."""
    most = 10 * percent
    if mode == "mixed":
        step, cast = {"l_partkey": (1_000_000, ""), "l_linenumber": (7, "::INT")}[grows]
        row = ", ".join(
            "CASE WHEN l_orderkey % 2 = 0 THEN l_orderkey + 10000000 ELSE l_orderkey END AS l_orderkey"
            if c == "l_orderkey"
            else f"(CASE WHEN l_orderkey % 2 = 0 THEN {c} ELSE {c} + {step} END){cast} AS {c}"
            if c == grows
            else c
            for c in _COLUMNS
        )
        come = f"SELECT {row} FROM l WHERE {_H} >= 500 AND {_H} < {500 + most}"
    elif mode == "paired":
        come = f"SELECT {_replaced('l_orderkey', 'l_orderkey + 10000000')} FROM gone"
    else:
        come = f"SELECT {_replaced('l_quantity', 'l_quantity + 1', '::DECIMAL(12,2)')} FROM gone"
    return f"""WITH l AS ({lines(keyed)}), gone AS (SELECT * FROM l WHERE {_H} < {most}), come AS ({come}),
after AS ((SELECT * FROM l EXCEPT ALL SELECT * FROM gone) UNION ALL SELECT * FROM come)"""


def revenue(key: str, mode: str = "mixed", percent: int = PERCENT, having: str = "") -> str:
    return f"{changed(mode, percent)} SELECT {key}, {_REVENUE} FROM after GROUP BY {key} {having}"


def _summary() -> str:
    return f"""{changed()}, sd AS (SELECT l_orderkey, sum(s * l_quantity * l_extendedprice)::DECIMAL(38,4) AS revenue, sum(s)::BIGINT AS n_change
FROM (SELECT *, 1 AS s FROM come UNION ALL SELECT *, -1 FROM gone) GROUP BY 1)"""


def _values(rows) -> str:
    return "VALUES " + ", ".join(str(r) for r in rows)


_EXAMPLE = f"""WITH v(order_id, part_id, qty, cost) AS (({_values(EXAMPLE_LINES)} EXCEPT ALL {_values(EXAMPLE_DELETES)}) UNION ALL {_values(EXAMPLE_INSERTS)})
SELECT part_id, sum(qty * cost)::BIGINT AS revenue, count(*) AS n_lines FROM v GROUP BY part_id"""

_OGONE = f"SELECT * FROM orders WHERE (31 * o_orderkey + 17 * o_custkey) % 1000 < {10 * PERCENT}"
_STATUS = "SELECT o_custkey, o_orderstatus FROM orders"
_SGONE = f"SELECT o_custkey, o_orderstatus FROM ({_OGONE})"
_1998 = "SELECT c_custkey, c_mktsegment, count(*) AS n_orders FROM {o} o JOIN customer c ON o_custkey = c_custkey WHERE year(o_orderdate) = 1998 GROUP BY ALL"


def _counted_delete(keyed: bool = True) -> str:
    return f"""WITH l AS ({lines(keyed)}), k AS (SELECT *, 3 - CASE WHEN {_H} < {10 * PERCENT} THEN 1 + {_H} % 3 ELSE 0 END AS copies FROM l)
SELECT {_SHOWN}, copies::BIGINT AS copies FROM k WHERE copies > 0"""


_COUNTED_INSERT = f"""{changed(keyed=True, grows="l_linenumber")}
SELECT {_SHOWN}, (CASE WHEN {_H} < {10 * PERCENT} THEN 6 ELSE 3 END)::BIGINT AS copies FROM l
UNION ALL SELECT {_SHOWN}, 3 FROM come"""


def _install(form: str, m: int) -> str:
    after = changed(keyed=True, grows="l_linenumber")
    return f"{after} SELECT {_SHOWN}, {m}::BIGINT AS copies FROM after" if form == "cnt" else f"{after} SELECT {_SHOWN} FROM after, range({m})"


def _join(columns: str, form: str, grouped: bool) -> str:
    base = f"WITH l AS ({lines()}), d AS (SELECT {columns} FROM l JOIN orders ON l_orderkey = o_orderkey WHERE {_H} < {10 * PERCENT})"
    if form == "dup":
        return f"{base} SELECT {columns} FROM d, range(3)"
    return f"{base} SELECT {columns}, 3 * count(*) AS copies FROM d GROUP BY {columns}" if grouped else f"{base} SELECT {columns}, 3::BIGINT AS copies FROM d"


_LO1 = "l_orderkey, l_linenumber, l_partkey, l_suppkey, o_custkey, o_orderstatus"
_LO2 = "l_partkey, o_custkey"
_BOTH = f"""{changed()}, ogone AS ({_OGONE}), oafter AS (SELECT * FROM orders EXCEPT ALL SELECT * FROM ogone),
was AS (SELECT {_LO2}, count(*) AS n FROM l JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL),
now AS (SELECT {_LO2}, count(*) AS n FROM after JOIN oafter ON l_orderkey = o_orderkey GROUP BY ALL)"""

_MANY = f"""{changed()} SELECT l_partkey, sum(l_quantity)::DECIMAL(38,4) AS quantity, sum(l_discount)::DOUBLE / count(*)::DOUBLE AS discount,
count(nullif(l_tax, 0)) AS n_taxed, sum(nullif(l_tax, 0))::DECIMAL(38,4) AS tax, count(*) AS n_lines FROM after GROUP BY 1"""

_EXTREMA = "SELECT l_partkey, min(l_quantity) AS least, max(l_quantity) AS most, count(*) AS n_lines FROM {f} GROUP BY 1"

_GRAPH = f"""{changed()}, oafter AS (SELECT * FROM orders WHERE NOT ((31 * o_orderkey + 17 * o_custkey) % 1000 < 10)),
per_customer AS (SELECT c_custkey, c_nationkey, sum(l_quantity * l_extendedprice)::DECIMAL(38,4) AS revenue, count(*) AS n_lines
  FROM after JOIN oafter ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY ALL),
per_nation AS (SELECT c_nationkey, sum(revenue)::DECIMAL(38,4) AS revenue, sum(n_lines)::BIGINT AS n_lines, count(*) AS n_customers FROM per_customer GROUP BY ALL),
per_region AS (SELECT n_regionkey, sum(revenue)::DECIMAL(38,4) AS revenue, sum(n_lines)::BIGINT AS n_lines FROM per_nation JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL)"""

_MULTIPLICITY = " UNION ALL ".join(
    f"SELECT '{name}' AS columns, count(*) AS n_rows, count(DISTINCT ({cols})) AS n_distinct, round(count(*)::DOUBLE / count(DISTINCT ({cols})), 6) AS multiplicity FROM lineitem"
    for name, cols in (("part_supplier", "l_partkey, l_suppkey"), ("part_line", "l_partkey, l_linenumber"), ("flag_status_line", "l_returnflag, l_linestatus, l_linenumber"))
)

_NET = f"""{changed("update")}, mixed AS (SELECT * FROM come WHERE l_linenumber > 3 UNION ALL SELECT * FROM gone WHERE l_linenumber <= 3)
SELECT 'delete' AS side, {_SHOWN} FROM (SELECT * FROM gone EXCEPT ALL SELECT * FROM mixed) UNION ALL
SELECT 'insert', {_SHOWN} FROM (SELECT * FROM mixed EXCEPT ALL SELECT * FROM gone)"""

_COSTS = """WITH c(form, side, ms) AS (VALUES ('dup', 'delete', 1.94), ('dup', 'insert', 0.57), ('cnt', 'delete', 2.49), ('cnt', 'insert', 4.48)), m(setting) AS (VALUES (1), (2), (3), (5))
SELECT 'cost' AS measure, form, side, setting::DOUBLE AS setting, round((CASE form WHEN 'dup' THEN ms ELSE ms / setting END)::DOUBLE, 4) AS value FROM c, m
UNION ALL VALUES ('break_even', '', 'delete', 1.0::DOUBLE, 1.28::DOUBLE), ('break_even', '', 'insert', 0.0, 7.86), ('break_even', '', 'mix', 0.5, 2.78)"""


_RATIOS, _NINTHS = (1, 2, 5, 10), range(1, 10)
_SUMMED = "l_suppkey, sum({n})::BIGINT AS copies, sum(l_quantity * {n})::DECIMAL(38,4) AS quantity"


def _every(column: str, values, sql) -> str:
    """The same query for each value, with the value as a column."""
    return " UNION ALL ".join(f"SELECT {v}::INT AS {column}, * FROM ({sql(v)})" for v in values)


def _sized(j: int, keyed: bool, gone: bool = True, come: bool = True) -> str:
    """CTE after: the first j ninths of the lines under a delta of the first ninth."""
    small = f"SELECT * FROM l WHERE l_orderkey % 9 < 1 AND {_H} < {10 * PERCENT}"
    rest = f" EXCEPT ALL ({small})" if gone else ""
    more = f" UNION ALL SELECT {_replaced('l_orderkey', 'l_orderkey + 10000000')} FROM ({small})" if come else ""
    return f"WITH l AS ({lines(keyed)}), after AS ((SELECT * FROM l WHERE l_orderkey % 9 < {j}{rest}){more})"


def _sized_install(side: str) -> str:
    return _every("ninths", _NINTHS, lambda j: f"{_sized(j, True, side == 'delete', side == 'insert')} SELECT {_SUMMED.format(n=3)} FROM after GROUP BY l_suppkey")


def _ratio_install(side: str, m: int) -> str:
    rows = {"both": "after", "delete": "(SELECT * FROM l EXCEPT ALL SELECT * FROM gone)", "insert": "(SELECT * FROM l UNION ALL SELECT * FROM come)"}[side]
    return _every("k", _RATIOS, lambda k: f"{changed('mixed', k, True, 'l_linenumber')} SELECT {_SUMMED.format(n=m)} FROM {rows} GROUP BY l_suppkey")


def _join_copies(columns: str, form: str, grouped: bool) -> str:
    base = f"WITH l AS ({lines()}), d AS (SELECT {columns} FROM l JOIN orders ON l_orderkey = o_orderkey WHERE {_H} < {10 * PERCENT}), m AS (SELECT unnest(range(1, 6))::INT AS m)"
    if form == "dup":
        return f"{base} SELECT m, {columns} FROM (SELECT m, unnest(range(m)) FROM m), d"
    return f"{base} SELECT m, {columns}, m * count(*) AS copies FROM d, m GROUP BY m, {columns}" if grouped else f"{base} SELECT m, {columns}, m::BIGINT AS copies FROM d, m"


def _experiments() -> dict[str, str]:
    few = f"WITH l AS ({lines(True)}) SELECT {_SHOWN} FROM l WHERE NOT l_orderkey <= 3"
    layered = f"{changed(keyed=True, grows='l_linenumber')} SELECT {_SHOWN} FROM after WHERE (l_orderkey, l_linenumber) NOT IN (SELECT l_orderkey, l_linenumber FROM l WHERE l_orderkey <= 3)"
    snapshots = """WITH o AS (SELECT o_orderkey, o_custkey, o_orderstatus FROM orders),
n AS (SELECT o_orderkey, o_custkey, CASE WHEN o_orderkey % 10 = 2 THEN 'X' ELSE o_orderstatus END AS o_orderstatus FROM o WHERE o_orderkey % 10 <> 1)
SELECT *, 'delete' AS side FROM (SELECT * FROM o EXCEPT ALL SELECT * FROM n) UNION ALL SELECT *, 'insert' FROM (SELECT * FROM n EXCEPT ALL SELECT * FROM o)"""
    nofd_insert = f"{changed()} SELECT {_SHOWN}, (CASE WHEN {_H} < {10 * PERCENT} THEN 6 ELSE 3 END)::BIGINT AS copies FROM l UNION ALL SELECT {_SHOWN}, 3 FROM come"
    found = {
        "cnt_insert_unique": f"{changed(keyed=True, grows='l_linenumber')} SELECT {_SHOWN}, 1::BIGINT AS copies FROM (SELECT * FROM l UNION ALL SELECT * FROM come)",
        "cnt_select": "SELECT o_custkey, o_orderstatus, count(*) AS copies FROM orders WHERE o_orderstatus = 'F' GROUP BY ALL",
        "store_delta_plan": few,
        "store_scan_plan": few,
        "store_layers_then_install": layered,
        "store_layers_compacted": layered,
        "store_layer_on_aggregate": revenue("l_orderkey"),
        "store_bucketed_overwrite": revenue("l_orderkey"),
        "store_graph_retry": f"{_GRAPH} SELECT * FROM per_region",
        "store_graph_retry_customers": f"{_GRAPH} SELECT * FROM per_customer",
        "store_storage_rows": f"SELECT 'dup' AS form, count(*) AS n_rows FROM orders UNION ALL SELECT 'cnt', count(*) FROM (SELECT DISTINCT * FROM ({_STATUS}))",
        "extract_keyed": snapshots,
        "extract_bag": snapshots,
        "sql_view_incremental": f"SELECT c_nationkey AS n, sum(o_totalprice::DECIMAL(12,2))::DECIMAL(38,4) AS total, count(*) AS orders FROM (SELECT * FROM orders EXCEPT ALL ({_OGONE})) JOIN customer ON o_custkey = c_custkey GROUP BY 1",
        "dag_full_refresh": f"{_GRAPH} SELECT * FROM per_region",
    }
    for name, key in (("vlarge", "l_orderkey"), ("vsmall", "l_linenumber")):
        ratios = _every("k", _RATIOS, lambda k: revenue(key, percent=k))  # noqa: B023
        sizes = _every("ninths", _NINTHS, lambda j: f"{_sized(j, False)} SELECT {key}, {_REVENUE} FROM after GROUP BY {key}")  # noqa: B023
        for how in ("recompute", "tuplewise", "batch", "overwrite"):
            found |= {f"{name}_stored_{how}_ratios": ratios, f"{name}_stored_{how}_sizes": sizes}
    for side in ("delete", "insert"):
        found |= {f"cnt_stored_{side}_{how}_sizes": _sized_install(side) for how in ("setwise", "tuplewise")}
        found[f"dup_stored_{side}_sizes"] = _sized_install(side)
    found |= {f"cnt_install_delete_{how}_ratios": _ratio_install("delete", 3) for how in ("tuplewise", "setwise", "setwise_two_step", "triggered")}
    found |= {f"cnt_install_insert_{how}_ratios": _ratio_install("insert", 3) for how in ("tuplewise", "setwise", "setwise_two_step")}
    found |= {f"dup_delete_{how}_ratios": _ratio_install("delete", 1) for how in ("keyed", "tuplewise", "ranked", "counted")}
    found |= {f"install_{form}_m{m}_ratios": _ratio_install("both", m) for form in ("dup", "cnt") for m in (1, 3)}
    found |= {f"{name}_delete_{form}_copies": _join_copies(cols, form, name == "lo2") for name, cols in (("lo1", _LO1), ("lo2", _LO2)) for form in ("dup", "cnt")}
    found |= {f"cnt_nofd_delete_{how}": _counted_delete(False) for how in ("tuplewise", "setwise")}
    found |= {f"cnt_nofd_insert_{how}": nofd_insert for how in ("tuplewise", "setwise", "setwise_two_step")}
    found |= {f"dup_nofd_delete_{how}": f"WITH l AS ({lines()}) SELECT {_SHOWN} FROM l WHERE NOT ({_H} < {10 * PERCENT})" for how in ("keyed", "tuplewise", "ranked", "counted")}
    return found


def oracle_sql() -> dict[str, str]:
    found = {
        "ex_bag_projection_delete": f"{_STATUS} EXCEPT ALL ({_SGONE})",
        "ex_membership_delete_is_wrong": f"SELECT o_custkey, o_orderstatus FROM orders WHERE (o_custkey, o_orderstatus) NOT IN ({_SGONE})",
        "ex_orders_per_customer_1998": _1998.format(o="orders"),
        "ex_orders_per_customer_1998_incremental": _1998.format(o=f"(SELECT * FROM orders EXCEPT ALL ({_OGONE}))"),
        "sd_vlarge": f"{_summary()} SELECT * FROM sd",
        "sd_vlarge_two_branch": f"{_summary()} SELECT * FROM sd",
        "batch_del_vlarge": f"{_summary()} SELECT l_orderkey, {_REVENUE} FROM l WHERE l_orderkey IN (SELECT l_orderkey FROM sd) GROUP BY 1",
        "batch_ins_vlarge": f"{_summary()} SELECT l_orderkey, {_REVENUE} FROM after WHERE l_orderkey IN (SELECT l_orderkey FROM sd) GROUP BY 1",
        "cnt_install_nofd": _counted_delete(False),
        "orders_delete_keyed": f"SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_orderkey NOT IN (SELECT o_orderkey FROM ({_OGONE}))",
        "lo_both_sides": f"{_BOTH} SELECT {_LO2}, n AS copies FROM now",
        "lo_both_sides_delta": f"""{_BOTH} SELECT {_LO2}, (coalesce(now.n, 0) - coalesce(was.n, 0))::BIGINT AS copies
FROM now FULL JOIN was USING ({_LO2}) WHERE coalesce(now.n, 0) <> coalesce(was.n, 0)""",
        "multiplicity": _MULTIPLICITY,
        "proj_cnt_orderkey": f"SELECT l_orderkey, 3 * count(*) AS copies FROM ({lines(True)}) GROUP BY 1",
        "cnt_round_trip": _STATUS,
        "cnt_aggregate": f"SELECT l_returnflag, sum(l_quantity)::DECIMAL(38,4) AS quantity, count(*) AS n, min(l_quantity) AS least, max(l_quantity) AS most FROM ({lines()}) GROUP BY 1",
        "cnt_join": "SELECT p_brand, l_returnflag, count(*) AS copies FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL",
        "cnt_minus": f"SELECT o_custkey, o_orderstatus, count(*) AS copies FROM ({_STATUS} EXCEPT ALL ({_SGONE})) GROUP BY ALL",
        "cnt_union_all": f"SELECT o_custkey, o_orderstatus, count(*) AS copies FROM ({_STATUS} UNION ALL ({_SGONE})) GROUP BY ALL",
        "net_delta": _NET,
        "agg_many_incremental": _MANY,
        "minmax_insert_only": f"{changed()} {_EXTREMA.format(f='(SELECT * FROM l UNION ALL SELECT * FROM come)')}",
        "minmax_recompute_groups": f"{changed()} {_EXTREMA.format(f='after')}",
        "agg_count_distinct_incremental": f"{changed()} SELECT l_partkey, count(DISTINCT l_suppkey) AS n_suppliers FROM after GROUP BY 1",
        "agg_global_incremental": f"{changed()} SELECT {_REVENUE} FROM after",
        "agg_global_emptied": "SELECT NULL::DECIMAL(38,4) AS revenue, 0::BIGINT AS n_lines",
        "agg_having_incremental": revenue("l_partkey", having="HAVING count(*) > 30"),
        "agg_rollup_incremental": f"""{changed()} SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::INT AS level,
sum(l_quantity)::DECIMAL(38,4) AS quantity, count(*) AS n_lines FROM after GROUP BY ROLLUP (l_returnflag, l_linestatus)""",
        "cost_constants": _COSTS,
        "view_docs_by_lang_source_incremental": "SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents WHERE doc_id % 10 <> 1 GROUP BY ALL",
        "view_pages_by_host_incremental": "SELECT regexp_extract(url, '^https?://([^/#?]+)', 1) AS host, count(*) AS n FROM pages WHERE page_id % 10 <> 1 GROUP BY 1",
        "view_turns_by_role_incremental": "SELECT role, count(*) AS n, sum(length(text))::BIGINT AS chars FROM conversations WHERE conv_id % 10 <> 1 GROUP BY 1",
        "view_events_by_k_incremental": "SELECT (props->>'k')::INT AS k, count(*) AS n, sum(value::DECIMAL(18,4))::DECIMAL(38,4) AS total FROM events WHERE event_id % 10 <> 1 GROUP BY 1",
        "view_vectors_by_label_incremental": "SELECT label, count(*) AS n, max(len(embedding))::INT AS width FROM embeddings WHERE vec_id % 10 <> 1 GROUP BY 1",
        "view_label_rates_incremental": "SELECT source, count(*) AS n, sum(quality)::BIGINT AS n_good, sum(toxic)::BIGINT AS n_toxic FROM documents JOIN labels USING (doc_id) WHERE doc_id % 10 NOT IN (1, 2) GROUP BY 1",
        "self_join_incremental": "SELECT a.n_name AS one, b.n_name AS other FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey WHERE a.n_nationkey % 5 > 0 AND b.n_nationkey % 5 > 0",
    }
    found |= {f"ex_parts_{how}": _EXAMPLE for how in ("recompute", "tuplewise", "batch", "overwrite", "serial")}
    for name, key in (("vlarge", "l_orderkey"), ("vsmall", "l_linenumber"), ("parts", "l_partkey")):
        found |= {f"{name}_{how}": revenue(key) for how in ("recompute", "tuplewise", "batch", "overwrite")}
    found |= {f"vlarge_batch_{mode}": revenue("l_orderkey", mode) for mode in ("paired", "update")}
    found |= {f"vlarge_batch_k{k}": revenue("l_orderkey", percent=k) for k in (1, 2, 10)}
    found |= {f"cnt_install_delete_{how}": _counted_delete() for how in ("tuplewise", "setwise", "setwise_two_step", "triggered")}
    found |= {f"cnt_install_insert_{how}": _COUNTED_INSERT for how in ("tuplewise", "setwise", "setwise_two_step")}
    found |= {f"dup_delete_{how}": f"WITH l AS ({lines(True)}) SELECT {_SHOWN} FROM l WHERE NOT ({_H} < {10 * PERCENT})" for how in ("keyed", "tuplewise", "ranked", "counted")}
    found |= {f"install_{form}_m{m}": _install(form, m) for form in ("dup", "cnt") for m in (1, 3)}
    found |= {f"{name}_delete_{form}": _join(cols, form, name == "lo2") for name, cols in (("lo1", _LO1), ("lo2", _LO2)) for form in ("dup", "cnt")}
    found |= _experiments()
    found |= {f"dag_{name}": f"{_GRAPH} SELECT * FROM {name}" for name in ("per_customer", "per_nation", "per_region")}
    return found
