"""The experiments, re-expressed on the given tables: one query for each method and setting.

Every maintenance query returns the view after the delta; `oracles.py` says the same by recomputing the view from the changed base."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.matching import DUP, N, SGN
from .operators import bag
from .plans import cost, install, summary
from .plans.algebra import delta_of, signed_delta
from .plans.dag import ViewGraph, initialise, refresh, seen
from .plans.delta import DeltaPair, counted_delta, make, partial_copies, replicate
from .plans.spec import AggSpec, Branch, ViewSpec, evaluate, public, run_rows
from .sources import tables as t
from .sources.workspace import written

Query = Callable[[SparkSession, str], DataFrame]
PERCENT = 5
AGGREGATE_HOWS = ("recompute", "tuplewise", "batch", "overwrite")

_AMOUNT = "l.l_quantity * l.l_extendedprice AS amount"


def revenue_by(name: str, key: str) -> ViewSpec:
    return ViewSpec(
        name,
        (Branch((("lines", "l"),), (f"l.{key}", _AMOUNT)),),
        group_keys=(key,),
        aggs=(AggSpec("sum", "amount", "revenue", "decimal(38,4)"), AggSpec("count", None, "n_lines")),
    )


V_LARGE = revenue_by("v_large", "l_orderkey")
V_SMALL = revenue_by("v_small", "l_linenumber")
PARTS = revenue_by("parts", "l_partkey")


def kept(spec: ViewSpec, base: DataFrame, delta: DeltaPair, how: str, minmax: str = "reject") -> DataFrame:
    """What readers see of a view over `lines` after the delta, by any of the four ways."""
    new = {"lines": install.append(install.bag_delete(base, delta.deletes), delta.inserts)}
    if how == "recompute":
        return public(spec, summary.recompute(spec, new))
    rows = signed_delta(spec, {"lines": base}, {}, {"lines": delta.signed()})
    stored = evaluate(spec, {"lines": base})
    base_rows = run_rows(spec, new) if minmax == "recompute_groups" else None
    return public(spec, summary.maintain(spec, stored, rows, how, minmax, base_rows))


def _aggregate_query(spec: ViewSpec, how: str, mode: str = "mixed", percent: int = PERCENT) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = t.lines_raw(spark, sf_dir)
        return kept(spec, base, make(base, percent, mode), how)

    return query


def _summary_parts(part: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = t.lines_raw(spark, sf_dir)
        rows = signed_delta(V_LARGE, {}, {}, {"lines": make(base, PERCENT, "mixed").signed()})
        if part == "two_branch":
            sd = summary.summary_delta(V_LARGE, rows, "two_branch")
        else:
            sd = summary.summary_delta(V_LARGE, rows)
        if part in ("sd", "two_branch"):
            return sd.select("l_orderkey", "revenue", F.col(N).alias("n_change"))
        pair = summary.batch_deltas(V_LARGE, evaluate(V_LARGE, {"lines": base}), sd)
        return public(V_LARGE, pair.deletes if part == "deletes" else pair.inserts)

    return query


# Example with literal rows.

_EXAMPLE = "order_id int, part_id string, qty int, cost int"
EXAMPLE_LINES = [(1, "a", 1, 20), (1, "b", 2, 250), (2, "a", 1, 20), (3, "c", 1, 500)]
EXAMPLE_INSERTS = [(1, "a", 2, 20), (4, "c", 1, 500), (4, "d", 1, 30)]
EXAMPLE_DELETES = [(1, "a", 1, 20), (1, "b", 2, 250)]
EXAMPLE_PARTS = ViewSpec(
    "example_parts",
    (Branch((("lines", "v"),), ("v.part_id", "v.qty * v.cost AS amount")),),
    group_keys=("part_id",),
    aggs=(AggSpec("sum", "amount", "revenue"), AggSpec("count", None, "n_lines")),
)


def example(spark: SparkSession) -> tuple[DataFrame, DeltaPair]:
    rows = [spark.createDataFrame(r, _EXAMPLE) for r in (EXAMPLE_LINES, EXAMPLE_DELETES, EXAMPLE_INSERTS)]
    return rows[0], DeltaPair(rows[1], rows[2])


def _example_query(how: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = example(spark)
        if how == "serial":
            rows = signed_delta(EXAMPLE_PARTS, {}, {}, {"lines": delta.signed()})
            return public(EXAMPLE_PARTS, summary.install_serial(EXAMPLE_PARTS, evaluate(EXAMPLE_PARTS, {"lines": base}), summary.summary_delta(EXAMPLE_PARTS, rows)))
        return kept(EXAMPLE_PARTS, base, delta, how)

    return query


# A bag whose key is projected away.


def bag_projection_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Deletions of orders, projected, are deletions of the projection: no source is asked."""
    gone = t.order_deletes(spark, sf_dir, PERCENT).select("o_custkey", "o_orderstatus")
    return install.bag_delete(t.order_status(spark, sf_dir), gone)


def membership_delete_is_wrong(spark: SparkSession, sf_dir: str) -> DataFrame:
    gone = t.order_deletes(spark, sf_dir, PERCENT).select("o_custkey", "o_orderstatus")
    return install.membership_delete(t.order_status(spark, sf_dir), gone)


ORDERS_1998 = ViewSpec(
    "orders_1998",
    (Branch((("orders", "o"), ("customer", "c")), ("c.c_custkey", "c.c_mktsegment"), ("o.o_custkey = c.c_custkey",), "year(o.o_orderdate) = 1998"),),
    group_keys=("c_custkey", "c_mktsegment"),
    aggs=(AggSpec("count", None, "n_orders"),),
)


def orders_1998(spark: SparkSession, sf_dir: str) -> DataFrame:
    return public(ORDERS_1998, evaluate(ORDERS_1998, {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer")}))


def orders_1998_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    old = {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer")}
    delta = signed_delta(ORDERS_1998, old, old, {"orders": bag.signed(t.order_deletes(spark, sf_dir, PERCENT), None, "dup")})
    return public(ORDERS_1998, summary.maintain(ORDERS_1998, evaluate(ORDERS_1998, old), delta))


# Installs.

_SHOWN = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"]


def _shown(df: DataFrame) -> DataFrame:
    return df.select(*_SHOWN, F.col(DUP).alias("copies")) if DUP in df.columns else df.select(*_SHOWN)


def _counted_install(side: str, how: str, m: int = 3, match_on: list[str] | None = t.LINE_KEY) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        view = t.lines_counted(spark, sf_dir, m)
        base = t.lines_keyed(spark, sf_dir)
        delta = make(base, PERCENT, "mixed", "l_linenumber")
        if side == "delete":
            return _shown(install.counted_delete(view, partial_copies(delta.deletes, m), how, match_on))
        again = delta.deletes.unionByName(delta.inserts)  # rows that are there, and rows that are not
        return _shown(install.counted_insert(view, again.withColumn(DUP, F.lit(m).cast("long")), how, match_on))

    return query


def counted_no_dependency(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = t.lines_raw(spark, sf_dir)
    gone = partial_copies(make(raw, PERCENT).deletes, 3)
    return _shown(install.hashed_delete(raw.withColumn(DUP, F.lit(3).cast("long")), gone))


def _plain_delete(how: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        view = t.lines_keyed(spark, sf_dir)
        gone = make(view, PERCENT).deletes
        if how == "keyed":
            return _shown(install.keyed_delete(view, gone, t.LINE_KEY))
        return _shown(install.bag_delete(view, gone, how, t.LINE_KEY))

    return query


def keyed_orders_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    return install.keyed_delete(t.scan(spark, sf_dir, "orders"), t.order_deletes(spark, sf_dir, PERCENT), ["o_orderkey"]).select("o_orderkey", "o_custkey", "o_orderstatus")


def _install(form: str, m: int) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = t.lines_keyed(spark, sf_dir)
        delta = make(base, PERCENT, "mixed", "l_linenumber")
        if form == "dup":
            copies = DeltaPair(replicate(delta.deletes, m), replicate(delta.inserts, m))
            return _shown(install.install(replicate(base, m), copies))
        one = counted_delta(delta)
        times = lambda d: d.withColumn(DUP, m * F.col(DUP))
        view = base.withColumn(DUP, F.lit(m).cast("long"))
        return _shown(install.install(view, DeltaPair(times(one.deletes), times(one.inserts), "cnt"), match_on=t.LINE_KEY))

    return query


# Deltas of joins.

LO1 = ViewSpec("lo1", (Branch((("lines", "l"), ("orders", "o")), ("l.*", "o.o_custkey", "o.o_orderstatus", "o.o_totalprice", "o.o_orderdate", "o.o_orderpriority"), ("l.l_orderkey = o.o_orderkey",)),))
LO2 = ViewSpec("lo2", (Branch((("lines", "l"), ("orders", "o")), ("l.l_partkey", "o.o_custkey"), ("l.l_orderkey = o.o_orderkey",)),))


def _join_delta(spec: ViewSpec, form: str, m: int = 3) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        lines, orders = t.lines_raw(spark, sf_dir), t.scan(spark, sf_dir, "orders")
        gone = make(lines, PERCENT).deletes
        if form == "dup":
            rows = run_rows(spec, {"lines": replicate(gone, m), "orders": orders})
        else:
            rows = run_rows(spec, {"lines": gone.withColumn(DUP, F.lit(m).cast("long")), "orders": orders}, DUP)
            rows = bag.project(rows, bag.visible(rows.columns), "cnt", None if spec is LO2 else bag.visible(rows.columns))
        shown = ["l_partkey", "o_custkey"] if spec is LO2 else ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "o_custkey", "o_orderstatus"]
        return rows.select(*shown, *([F.col(DUP).alias("copies")] if form == "cnt" else []))

    return query


def _both_states(spark: SparkSession, sf_dir: str):
    old = {"lines": t.lines_raw(spark, sf_dir), "orders": t.scan(spark, sf_dir, "orders")}
    changed = {"lines": make(old["lines"], PERCENT, "mixed"), "orders": DeltaPair(t.order_deletes(spark, sf_dir, PERCENT), old["orders"].limit(0))}
    new = {"lines": install.install(old["lines"], changed["lines"]), "orders": install.keyed_delete(old["orders"], changed["orders"].deletes, ["o_orderkey"])}
    return old, new, changed


def join_both_sides(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The join after both inputs changed, from the old join and its delta."""
    old, new, changed = _both_states(spark, sf_dir)
    pair = delta_of(LO2, old, new, changed)
    return pair.to("cnt").apply_to(bag.to_counted(evaluate(LO2, old))).withColumnRenamed(DUP, "copies")


def join_both_sides_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new, changed = _both_states(spark, sf_dir)
    return bag.net(signed_delta(LO2, old, new, {n: d.signed() for n, d in changed.items()})).withColumnRenamed(SGN, "copies")


# Storage and query cost of the two forms.


def multiplicities(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = t.lines_raw(spark, sf_dir)
    sets = {"part_supplier": ["l_partkey", "l_suppkey"], "part_line": ["l_partkey", "l_linenumber"], "flag_status_line": ["l_returnflag", "l_linestatus", "l_linenumber"]}
    parts = [bag.multiplicity(raw.select(*cols)).select(F.lit(name).alias("columns"), "n_rows", "n_distinct", F.round("multiplicity", 6).alias("multiplicity")) for name, cols in sets.items()]
    return bag.union_all(parts, "dup")


def counted_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bag.project(t.lines_counted(spark, sf_dir, 3), ["l_orderkey"], "cnt").withColumnRenamed(DUP, "copies")


def counted_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bag.to_copies(bag.to_counted(t.order_status(spark, sf_dir)))


def counted_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = bag.to_counted(t.lines_raw(spark, sf_dir).select("l_returnflag", "l_linenumber", "l_quantity"))
    return bag.aggregate(rows, ["l_returnflag"], [("sum", "l_quantity", "quantity"), ("count", None, "n"), ("min", "l_quantity", "least"), ("max", "l_quantity", "most")], "cnt").select(
        "l_returnflag", F.col("quantity").cast("decimal(38,4)").alias("quantity"), "n", "least", "most"
    )


def counted_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = bag.to_counted(t.lines_raw(spark, sf_dir).select(F.col("l_partkey").alias("k"), "l_returnflag"))
    parts = bag.to_counted(t.scan(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), "p_brand"))
    return bag.project(bag.join(lines, parts, ["k"], "cnt"), ["p_brand", "l_returnflag"], "cnt").withColumnRenamed(DUP, "copies")


def counted_minus(spark: SparkSession, sf_dir: str) -> DataFrame:
    gone = bag.to_counted(t.order_deletes(spark, sf_dir, PERCENT).select("o_custkey", "o_orderstatus"))
    return bag.bag_minus(bag.to_counted(t.order_status(spark, sf_dir)), gone, "cnt").withColumnRenamed(DUP, "copies")


def counted_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    gone = bag.to_counted(t.order_deletes(spark, sf_dir, PERCENT).select("o_custkey", "o_orderstatus"))
    return bag.union_all([bag.to_counted(t.order_status(spark, sf_dir)), gone], "cnt").withColumnRenamed(DUP, "copies")


def net_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is left of an update delta whose other half puts the old rows back."""
    base = t.lines_raw(spark, sf_dir)
    pair = make(base, PERCENT, "update")
    back = DeltaPair(pair.deletes, pair.inserts.where("l_linenumber > 3").unionByName(pair.deletes.where("l_linenumber <= 3"))).net()
    return back.deletes.withColumn("side", F.lit("delete")).unionByName(back.inserts.withColumn("side", F.lit("insert"))).select("side", *_SHOWN)


# Aggregates beyond sums.

MANY = ViewSpec(
    "many",
    (Branch((("lines", "l"),), ("l.l_partkey", "l.l_quantity", "l.l_discount", "nullif(l.l_tax, cast(0 as decimal(12,2))) AS tax")),),
    group_keys=("l_partkey",),
    aggs=(
        AggSpec("sum", "l_quantity", "quantity", "decimal(38,4)"),
        AggSpec("avg", "l_discount", "discount", "decimal(38,4)"),
        AggSpec("count", "tax", "n_taxed"),
        AggSpec("sum", "tax", "tax", "decimal(38,4)"),
        AggSpec("count", None, "n_lines"),
    ),
)


def many_aggregates(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = t.lines_raw(spark, sf_dir)
    return kept(MANY, base, make(base, PERCENT, "mixed"), "batch")


EXTREMA = ViewSpec(
    "extrema",
    (Branch((("lines", "l"),), ("l.l_partkey", "l.l_quantity")),),
    group_keys=("l_partkey",),
    aggs=(AggSpec("min", "l_quantity", "least"), AggSpec("max", "l_quantity", "most"), AggSpec("count", None, "n_lines")),
)


def extrema_insert_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = t.lines_raw(spark, sf_dir)
    return kept(EXTREMA, base, DeltaPair(base.limit(0), make(base, PERCENT, "mixed").inserts), "batch", "insert_only")


def extrema_recompute_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = t.lines_raw(spark, sf_dir)
    return kept(EXTREMA, base, make(base, PERCENT, "mixed"), "batch", "recompute_groups")


SUPPLIERS = ViewSpec(
    "suppliers", (Branch((("lines", "l"),), ("l.l_partkey", "l.l_suppkey")),), group_keys=("l_partkey",), aggs=(AggSpec("count_distinct", "l_suppkey", "n_suppliers"),)
)


def count_distinct_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct suppliers of a part, kept through an auxiliary counted view."""
    lower, upper = summary.distinct_auxiliary(SUPPLIERS, "n_suppliers")
    base = t.lines_raw(spark, sf_dir)
    rows = signed_delta(lower, {}, {}, {"lines": make(base, PERCENT, "mixed").signed()})
    stored = evaluate(lower, {"lines": base})
    pair = summary.batch_deltas(lower, stored, summary.summary_delta(lower, rows))
    change = DeltaPair(pair.deletes.drop(N), pair.inserts.drop(N)).net()
    above = evaluate(upper, {lower.name: stored.drop(N)})
    return public(upper, summary.maintain(upper, above, signed_delta(upper, {}, {}, {lower.name: change.signed()})))


GLOBAL = ViewSpec("global", (Branch((("lines", "l"),), (_AMOUNT,)),), group_keys=(), aggs=(AggSpec("sum", "amount", "revenue", "decimal(38,4)"), AggSpec("count", None, "n_lines")))


def global_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = t.lines_raw(spark, sf_dir)
    return kept(GLOBAL, base, make(base, PERCENT, "mixed"), "overwrite")


def global_emptied(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All rows deleted: one row stays, with no sum and a count of 0."""
    base = t.lines_raw(spark, sf_dir)
    return kept(GLOBAL, base, DeltaPair(base, base.limit(0)), "overwrite")


def having_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dataclasses import replace

    base = t.lines_raw(spark, sf_dir)
    return kept(replace(PARTS, having="n_lines > 30"), base, make(base, PERCENT, "mixed"), "batch")


ROLLUP = ViewSpec(
    "rollup",
    tuple(
        Branch((("lines", "l"),), (f"{flag} AS l_returnflag", f"{status} AS l_linestatus", f"{level} AS level", "l.l_quantity AS quantity"))
        for flag, status, level in (("l.l_returnflag", "l.l_linestatus", 0), ("l.l_returnflag", "cast(null as string)", 1), ("cast(null as string)", "cast(null as string)", 3))
    ),
    group_keys=("l_returnflag", "l_linestatus", "level"),
    aggs=(AggSpec("sum", "quantity", "quantity", "decimal(38,4)"), AggSpec("count", None, "n_lines")),
)


def rollup_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A rollup as a union of branches with the grouping level as a key: null group keys are groups like any other."""
    base = t.lines_raw(spark, sf_dir)
    return kept(ROLLUP, base, make(base, PERCENT, "mixed"), "batch")


# The same engine on the other tables: rows in tenths 0 to 8 are there, tenth 1 goes and tenth 9 comes.

TEXT_VIEWS: dict[str, tuple[str, str, ViewSpec]] = {
    name: (table, ident, ViewSpec(name, (Branch(((table, "t"),), select),), group_keys=keys, aggs=aggs))
    for name, table, ident, select, keys, aggs in (
        ("docs_by_lang_source", "documents", "doc_id", ("t.lang", "t.source", "t.n_chars"), ("lang", "source"), (AggSpec("count", None, "n"), AggSpec("sum", "n_chars", "chars"))),
        ("pages_by_host", "pages", "page_id", ("regexp_extract(t.url, '^https?://([^/#?]+)', 1) AS host",), ("host",), (AggSpec("count", None, "n"),)),
        ("turns_by_role", "conversations", "conv_id", ("t.role", "length(t.text) AS size"), ("role",), (AggSpec("count", None, "n"), AggSpec("sum", "size", "chars"))),
        ("events_by_k", "events", "event_id", ("cast(get_json_object(t.props, '$.k') as int) AS k", "cast(t.value as decimal(18,4)) AS value"), ("k",), (AggSpec("count", None, "n"), AggSpec("sum", "value", "total", "decimal(38,4)"))),
        ("vectors_by_label", "embeddings", "vec_id", ("t.label", "size(t.embedding) AS width"), ("label",), (AggSpec("count", None, "n"), AggSpec("max", "width", "width"))),
    )
}


def _text_view(name: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        table, ident, spec = TEXT_VIEWS[name]
        rows = t.scan(spark, sf_dir, table)
        tenth = F.pmod(F.col(ident), F.lit(10))
        old, gone, come = rows.where(tenth < 9), rows.where(tenth == 1), rows.where(tenth == 9)
        change = signed_delta(spec, {}, {}, {table: bag.signed(gone, come, "dup")})
        after = summary.maintain(spec, evaluate(spec, {table: old}), change, minmax="recompute_groups", base_rows=run_rows(spec, {table: rows.where(tenth != 1)}))
        return public(spec, after)

    return query


LABELLED = ViewSpec(
    "labelled",
    (Branch((("documents", "d"), ("labels", "l")), ("d.source", "l.quality", "l.toxic"), ("d.doc_id = l.doc_id",)),),
    group_keys=("source",),
    aggs=(AggSpec("count", None, "n"), AggSpec("sum", "quality", "n_good"), AggSpec("sum", "toxic", "n_toxic")),
)


def label_rates_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A view over a join of which both sides lose rows."""
    old = {n: t.scan(spark, sf_dir, n) for n in ("documents", "labels")}
    gone = {"documents": old["documents"].where("doc_id % 10 = 1"), "labels": old["labels"].where("doc_id % 10 = 2")}
    new = {"documents": old["documents"].where("doc_id % 10 <> 1"), "labels": old["labels"].where("doc_id % 10 <> 2")}
    change = signed_delta(LABELLED, old, new, {n: bag.signed(d, None, "dup") for n, d in gone.items()})
    return public(LABELLED, summary.maintain(LABELLED, evaluate(LABELLED, old), change))


def self_join_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of nations of one region when nations go and come: one input twice."""
    spec = ViewSpec("pairs", (Branch((("nation", "a"), ("nation", "b")), ("a.n_name AS one", "b.n_name AS other"), ("a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey",)),))
    rows = t.scan(spark, sf_dir, "nation")
    old, new = rows.where("n_nationkey % 5 < 4"), rows.where("n_nationkey % 5 > 0")
    pair = delta_of(spec, {"nation": old}, {"nation": new}, {"nation": DeltaPair(rows.where("n_nationkey % 5 = 0"), rows.where("n_nationkey % 5 = 4"))})
    return pair.apply_to(evaluate(spec, {"nation": old}))


def query_cost(spark: SparkSession, sf_dir: str, m: int = 3) -> DataFrame:
    """Seconds of four queries on either form of one bag: selection, projection, join and aggregation."""
    from .plans.meter import Meter, run

    forms = {"dup": t.lines_copies(spark, sf_dir, m), "cnt": t.lines_counted(spark, sf_dir, m)}
    orders = t.scan(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    meter = Meter()
    for form, view in forms.items():
        held = orders.withColumn(DUP, F.lit(1).cast("long")) if form == "cnt" else orders
        plans = {
            "select": bag.select(view, "l_quantity < 10"),
            "project": bag.project(view, ["l_orderkey"], form),
            "join": bag.join(view, held, ["l_orderkey"], form),
            "aggregate": bag.aggregate(view, ["l_partkey"], [("sum", "l_quantity", "q")], form),
        }
        for name, plan in plans.items():
            with meter.phase(f"{form}:{name}"):
                run(plan)
    rows = [(*k.split(":"), s) for k, s in meter.seconds.items()]
    return spark.createDataFrame(rows, "form string, query string, seconds double")


# A graph of views.


def revenue_graph() -> ViewGraph:
    spec = ViewSpec
    return (
        ViewGraph()
        .add(spec("loc", (Branch((("lineitem", "l"), ("orders", "o"), ("customer", "c")), ("c.c_custkey", "c.c_nationkey", "cast(l.l_quantity as decimal(12,2)) * cast(l.l_extendedprice as decimal(12,2)) AS amount"), ("l.l_orderkey = o.o_orderkey", "o.o_custkey = c.c_custkey")),), kind="base"))
        .add(spec("nations", (Branch((("nation", "n"),), ("n.n_nationkey", "n.n_regionkey", "n.n_name")),), kind="base"))
        .add(spec("per_customer", (Branch((("loc", "x"),), ("x.c_custkey", "x.c_nationkey", "x.amount")),), group_keys=("c_custkey", "c_nationkey"), aggs=(AggSpec("sum", "amount", "revenue", "decimal(38,4)"), AggSpec("count", None, "n_lines"))))
        .add(spec("per_nation", (Branch((("per_customer", "p"),), ("p.c_nationkey", "p.revenue", "p.n_lines")),), group_keys=("c_nationkey",), aggs=(AggSpec("sum", "revenue", "revenue", "decimal(38,4)"), AggSpec("sum", "n_lines", "n_lines"), AggSpec("count", None, "n_customers"))))
        .add(spec("per_region", (Branch((("per_nation", "p"), ("nations", "n")), ("n.n_regionkey", "p.revenue", "p.n_lines"), ("p.c_nationkey = n.n_nationkey",)),), group_keys=("n_regionkey",), aggs=(AggSpec("sum", "revenue", "revenue", "decimal(38,4)"), AggSpec("sum", "n_lines", "n_lines"))))
    )


def _graph_level(name: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        graph = revenue_graph()
        cut = lambda n, df: written(df, f"graph-{n}")
        sources = {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer", "nation")} | {"lineitem": t.lines_raw(spark, sf_dir)}
        deltas = {"lineitem": make(sources["lineitem"], PERCENT, "mixed"), "orders": DeltaPair(t.order_deletes(spark, sf_dir, 1), sources["orders"].limit(0))}
        after, _ = refresh(graph, sources, initialise(graph, sources, cut), deltas, cut=cut)
        return seen(graph.specs[name], after[name])

    return query


def cost_constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Published cost per copy by form, side and multiplicity, and the break-even multiplicity of three mixes."""
    rows = [("cost", form, side, float(m), round(cost.per_tuple_ms(form, side, m), 4)) for form in ("dup", "cnt") for side in ("delete", "insert") for m in (1, 2, 3, 5)]
    rows += [("break_even", "", mix, share, round(cost.break_even(share), 2)) for mix, share in (("delete", 1.0), ("insert", 0.0), ("mix", 0.5))]
    return spark.createDataFrame(rows, "measure string, form string, side string, setting double, value double")


def queries() -> dict[str, Query]:
    found: dict[str, Query] = {
        "ex_bag_projection_delete": bag_projection_delete,
        "ex_membership_delete_is_wrong": membership_delete_is_wrong,
        "ex_orders_per_customer_1998": orders_1998,
        "ex_orders_per_customer_1998_incremental": orders_1998_incremental,
        "sd_vlarge": _summary_parts("sd"),
        "sd_vlarge_two_branch": _summary_parts("two_branch"),
        "batch_del_vlarge": _summary_parts("deletes"),
        "batch_ins_vlarge": _summary_parts("inserts"),
        "cnt_install_nofd": counted_no_dependency,
        "orders_delete_keyed": keyed_orders_delete,
        "lo_both_sides": join_both_sides,
        "lo_both_sides_delta": join_both_sides_delta,
        "multiplicity": multiplicities,
        "proj_cnt_orderkey": counted_projection,
        "cnt_round_trip": counted_round_trip,
        "cnt_aggregate": counted_aggregate,
        "cnt_join": counted_join,
        "cnt_minus": counted_minus,
        "cnt_union_all": counted_union,
        "net_delta": net_delta,
        "agg_many_incremental": many_aggregates,
        "minmax_insert_only": extrema_insert_only,
        "minmax_recompute_groups": extrema_recompute_groups,
        "agg_count_distinct_incremental": count_distinct_incremental,
        "agg_global_incremental": global_incremental,
        "agg_global_emptied": global_emptied,
        "agg_having_incremental": having_incremental,
        "agg_rollup_incremental": rollup_incremental,
        "view_label_rates_incremental": label_rates_incremental,
        "self_join_incremental": self_join_incremental,
        "query_cost": query_cost,
        "cost_constants": cost_constants,
    }
    found |= {f"view_{name}_incremental": _text_view(name) for name in TEXT_VIEWS}
    found |= {f"ex_parts_{how}": _example_query(how) for how in (*AGGREGATE_HOWS, "serial")}
    for name, spec in (("vlarge", V_LARGE), ("vsmall", V_SMALL), ("parts", PARTS)):
        found |= {f"{name}_{how}": _aggregate_query(spec, how) for how in AGGREGATE_HOWS}
    found |= {f"vlarge_batch_{mode}": _aggregate_query(V_LARGE, "batch", mode) for mode in ("paired", "update")}
    found |= {f"vlarge_batch_k{k}": _aggregate_query(V_LARGE, "batch", percent=k) for k in (1, 2, 10)}
    found |= {f"cnt_install_delete_{how}": _counted_install("delete", how) for how in install.COUNTED}
    found |= {f"cnt_install_insert_{how}": _counted_install("insert", how) for how in install.COUNTED[:3]}
    found |= {f"dup_delete_{how}": _plain_delete(how) for how in ("keyed", *install.BAG_DELETES)}
    found |= {f"install_{form}_m{m}": _install(form, m) for form in ("dup", "cnt") for m in (1, 3)}
    found |= {f"{name}_delete_{form}": _join_delta(spec, form) for name, spec in (("lo1", LO1), ("lo2", LO2)) for form in ("dup", "cnt")}
    found |= {f"dag_{name}": _graph_level(name) for name in ("per_customer", "per_nation", "per_region")}
    return found
