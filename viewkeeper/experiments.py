"""The experiments on stored views: by method, update ratio, size of the view and multiplicity; and the store's own promises.

The stored old view is prepared before anything is timed and kept for all methods: each installs into its first version, so
no method computes the old view from the base. A sweep yields for each setting what the install did (an InstallReport) and the view."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as w
from .functions.matching import DUP
from .operators import bag
from .plans import cost, install, summary
from .plans.algebra import signed_delta
from .plans.dag import initialise, seen, stored_refresh
from .plans.delta import DeltaPair, make, partial_copies, replicate
from .plans.spec import ViewSpec, evaluate, public
from .plans.sqlfront import define
from .sources import tables as t
from .sources.extract import snapshot_diff
from .sources.store import InstallReport, Store
from .sources.workspace import new_path

RATIOS = (1, 2, 5, 10)
NINTHS = tuple(range(1, 10))
COPIES = 3
VIEWS = {"vlarge": w.V_LARGE, "vsmall": w.V_SMALL}

_prepared: dict[tuple, Store] = {}


def prepared(spark: SparkSession, sf_dir: str, label: str, name: str, view: Callable[[], DataFrame], key: Sequence[str], layout: str = "sliced", slices: int = 16) -> Store:
    """A store with the view as its version 0; written once in a session."""
    at = (spark.sparkContext.applicationId, sf_dir, label, layout, slices)
    if at not in _prepared or not _prepared[at].versions(name):
        store = Store(spark, new_path(spark, "views"))
        store.create(name, view(), key, layout, slices)
        _prepared[at] = store
    return _prepared[at]


# Aggregate views.

Setting = tuple[int, DataFrame, DeltaPair]


def ratio_settings(spark: SparkSession, sf_dir: str, percents: Sequence[int] = RATIOS) -> list[Setting]:
    """The whole base, and deltas that grow with it."""
    raw = t.lines_raw(spark, sf_dir)
    return [(k, raw, make(raw, k, "mixed")) for k in percents]


def size_settings(spark: SparkSession, sf_dir: str, ninths: Sequence[int] = NINTHS) -> list[Setting]:
    """Bases that grow, and one delta."""
    raw = t.lines_raw(spark, sf_dir)
    return [(j, t.prefix(raw, j), make(t.prefix(raw, 1), w.PERCENT)) for j in ninths]


def local_settings(spark: SparkSession, sf_dir: str, at: Sequence[int], grows: str) -> list[Setting]:
    """Deltas of a few orders: 8 of them on bases that grow, or 2 a step on the whole base."""
    raw = t.lines_raw(spark, sf_dir)
    few = lambda orders: make(t.prefix(raw, 1).where(F.col("l_orderkey") < 9 * orders), 50)
    return [(j, t.prefix(raw, j), few(8)) for j in at] if grows == "base" else [(k, raw, few(2 * k)) for k in at]


def changed(spec: ViewSpec, base: DataFrame, delta: DeltaPair) -> DataFrame:
    """The base after a delta whose deletions were taken from it, in the columns that the view reads. As every deletion is there, both may be projected first."""
    texts = [text for b in spec.branches for text in (*b.select, *b.on, b.where or "")]
    read = [c for c in base.columns if any(x.endswith(".*") or re.search(rf"\b{re.escape(c)}\b", x, re.I) for x in texts)] or base.columns
    return install.append(install.bag_delete(base.select(*read), delta.deletes.select(*read)), delta.inserts.select(*read))


def keep(spark: SparkSession, sf_dir: str, spec: ViewSpec, how: str, label: str, base: DataFrame, delta: DeltaPair, slices: int = 16, plan: str = "auto") -> tuple[InstallReport, DataFrame]:
    """The stored view after the delta by one of the four ways, and what that took."""
    store = prepared(spark, sf_dir, f"{spec.name}-{label}", spec.name, lambda: evaluate(spec, {"lines": base}), spec.group_keys, slices=slices)
    if how == "recompute":
        path = new_path(spark, "changed")
        after = changed(spec, base, delta)
        after.write.parquet(path)
        report = store.recompute(spec, {"lines": spark.read.schema(after.schema).parquet(path)}, since=0)
        store.fs.delete(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path), True)
    else:
        report, _ = store.install_summary(spec, signed_delta(spec, {}, {}, {"lines": delta.signed()}), how, plan=plan, since=0, counted=True)
    return report, public(spec, store.read(spec.name, report.version))


def aggregate_sweep(spark: SparkSession, sf_dir: str, spec: ViewSpec, how: str, grows: str, at: Sequence[int] | None = None) -> Iterator[tuple[int, InstallReport, DataFrame]]:
    """grows: "ratio" or "size"."""
    settings = ratio_settings(spark, sf_dir, at or RATIOS) if grows == "ratio" else size_settings(spark, sf_dir, at or NINTHS)
    for n, base, delta in settings:
        report, view = keep(spark, sf_dir, spec, how, "whole" if grows == "ratio" else f"ninths{n}", base, delta)
        yield n, report, view


def _joined(parts: Iterator[tuple[int, object, DataFrame]], column: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [df.withColumn(column, F.lit(n)) for n, _, df in parts])


def _aggregate_query(spec: ViewSpec, how: str, grows: str) -> w.Query:
    return lambda spark, sf_dir: _joined(aggregate_sweep(spark, sf_dir, spec, how, grows), "k" if grows == "ratio" else "ninths")


# Views of rows, with copies or counted.


def _summed(df: DataFrame) -> DataFrame:
    """Copies and their quantity by supplier: small enough to compare, and changed by every row that is wrong."""
    copies = F.col(DUP) if DUP in df.columns else F.lit(1).cast("long")
    return df.groupBy("l_suppkey").agg(F.sum(copies).alias("copies"), F.sum(F.col("l_quantity") * copies).cast("decimal(38,4)").alias("quantity"))


def _times(df: DataFrame, form: str, m: int) -> DataFrame:
    return replicate(df, m) if form == "dup" else df.withColumn(DUP, F.lit(m).cast("long"))


def install_sweep(spark: SparkSession, sf_dir: str, form: str, side: str, how: str, ninths: Sequence[int] = NINTHS, m: int = COPIES) -> Iterator[tuple[int, InstallReport, DataFrame]]:
    """One delta of deletions, or of insertions, into views of growing size with m copies of each row."""
    keyed = t.lines_keyed(spark, sf_dir)
    delta = make(t.prefix(keyed, 1), w.PERCENT)
    none = _times(keyed.limit(0), form, 1)
    for j in ninths:
        store = prepared(spark, sf_dir, f"lines-{form}-{m}-ninths{j}", "lines", lambda: _times(t.prefix(keyed, j), form, m), t.LINE_KEY)  # noqa: B023
        pair = DeltaPair(_times(delta.deletes, form, m), none, form) if side == "delete" else DeltaPair(none, _times(delta.inserts, form, m), form)
        report = store.install("lines", pair, how, t.LINE_KEY, since=0)
        report.delete_s, report.insert_s = (report.install_s, 0.0) if side == "delete" else (0.0, report.install_s)
        yield j, report, _summed(store.read("lines", report.version))


def _install_query(form: str, side: str, how: str) -> w.Query:
    return lambda spark, sf_dir: _joined(install_sweep(spark, sf_dir, form, side, how), "ninths")


def _ratio_query(form: str, how: str, m: int, side: str = "both") -> w.Query:
    """Installs over DataFrames for each update ratio."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        keyed, parts = t.lines_keyed(spark, sf_dir), []
        for k in RATIOS:
            delta, view = make(keyed, k, "mixed", "l_linenumber"), _times(keyed, form, m)
            none = _times(keyed.limit(0), form, 1)
            gone = none if side == "insert" else _times(delta.deletes, form, m)
            come = none if side == "delete" else _times(delta.inserts, form, m)
            # Only a key tells apart rows of which all copies go.
            after = install.install(view, DeltaPair(gone, come, form), how, t.LINE_KEY)
            parts.append((k, None, _summed(after)))
        return _joined(iter(parts), "k")

    return query


def _join_delta_query(spec: ViewSpec, form: str) -> w.Query:
    """The deletions of a join by multiplicity."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return reduce(DataFrame.unionByName, [w._join_delta(spec, form, m)(spark, sf_dir).withColumn("m", F.lit(m)) for m in range(1, 6)])

    return query


def _no_key(form: str, side: str, how: str) -> w.Query:
    """Installs that must match all columns, as no dependency is known."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        raw = t.lines_raw(spark, sf_dir)
        delta = make(raw, w.PERCENT, "mixed")
        if form == "dup":
            gone = install.keyed_delete(raw, delta.deletes) if how == "keyed" else install.bag_delete(raw, delta.deletes, how)
            return w._shown(gone)
        view = _times(raw, "cnt", COPIES)
        if side == "delete":
            return w._shown(install.counted_delete(view, partial_copies(delta.deletes, COPIES), how))
        return w._shown(install.counted_insert(view, _times(delta.deletes.unionByName(delta.inserts), "cnt", COPIES), how))

    return query


def insert_unique(spark: SparkSession, sf_dir: str) -> DataFrame:
    """New rows into a counted view without duplicates: appended, after a check that none is there."""
    keyed = t.lines_keyed(spark, sf_dir)
    come = make(keyed, w.PERCENT, "mixed", "l_linenumber").inserts
    return w._shown(install.append(_times(keyed, "cnt", 1), _times(come, "cnt", 1), unique=True, match_on=t.LINE_KEY))


# What the store promises.

_FEW = "l_orderkey <= 3"


def _lines_store(spark: SparkSession, sf_dir: str) -> Store:
    return prepared(spark, sf_dir, "lines-few", "lines", lambda: t.lines_keyed(spark, sf_dir), t.LINE_KEY, slices=64)


def _after_plan(plan: str) -> w.Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        store, keyed = _lines_store(spark, sf_dir), t.lines_keyed(spark, sf_dir)
        report = store.install("lines", DeltaPair(keyed.where(_FEW), keyed.limit(0)), plan=plan, since=0)
        assert report.plan == plan and (plan == "scan") == (report.slices_touched == 64)
        return w._shown(store.read("lines", report.version))

    return query


def _after_layers(then: str) -> w.Query:
    """A delta laid as layers, then one installed in the few slices that it touches; or the layers merged."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        keyed = t.lines_keyed(spark, sf_dir)
        delta = make(keyed, w.PERCENT, "mixed", "l_linenumber")
        store = Store(spark, new_path(spark, "views"))
        store.create("lines", keyed, t.LINE_KEY, slices=64)
        store.install_layer("lines", DeltaPair(delta.deletes, keyed.limit(0)))
        store.install_layer("lines", DeltaPair(keyed.limit(0), delta.inserts))
        if then == "compact":
            store.compact("lines")
        store.install("lines", DeltaPair(keyed.where(_FEW), keyed.limit(0)), plan="delta")
        return w._shown(store.read("lines"))

    return query


def layer_on_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The change of an aggregate view's stored rows laid on it as a layer, hidden counters and all."""
    base = t.lines_raw(spark, sf_dir)
    rows = signed_delta(w.V_LARGE, {}, {}, {"lines": make(base, w.PERCENT, "mixed").signed()})
    store = Store(spark, new_path(spark, "views"))
    store.create("v_large", evaluate(w.V_LARGE, {"lines": base}), w.V_LARGE.group_keys, slices=4)
    store.install_layer("v_large", summary.batch_deltas(w.V_LARGE, store.read("v_large"), summary.summary_delta(w.V_LARGE, rows)))
    return public(w.V_LARGE, store.read("v_large"))


def bucketed_overwrite(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = t.lines_raw(spark, sf_dir)
    store = prepared(spark, sf_dir, "v_large-bucketed", "v_large", lambda: evaluate(w.V_LARGE, {"lines": base}), w.V_LARGE.group_keys, "bucketed", 4)
    rows = signed_delta(w.V_LARGE, {}, {}, {"lines": make(base, w.PERCENT, "mixed").signed()})
    report, _ = store.install_summary(w.V_LARGE, rows, "overwrite", since=0)
    return public(w.V_LARGE, store.read("v_large", report.version))


class Interrupted(RuntimeError):
    pass


class FailingStore(Store):
    """A store that fails once, when one view is to be installed: for tests of what a retry finds."""

    fails_on: str | None = None

    def _swap(self, name: str, *args, **kwargs):
        if name == self.fails_on:
            self.fails_on = None
            raise Interrupted(name)
        return super()._swap(name, *args, **kwargs)


def _graph_retry(name: str) -> w.Query:
    """A refresh of stored views that fails between two levels, and its retry in the same epoch."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        graph = w.revenue_graph()
        sources = {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer", "nation")} | {"lineitem": t.lines_raw(spark, sf_dir)}
        deltas = {"lineitem": make(sources["lineitem"], w.PERCENT, "mixed"), "orders": DeltaPair(t.order_deletes(spark, sf_dir, 1), sources["orders"].limit(0))}
        store = FailingStore(spark, new_path(spark, "graph"))
        for n, df in initialise(graph, sources, lambda n, df: w.written(df, f"graph-{n}")).items():
            store.create(n, df, graph.specs[n].group_keys or None, slices=4)
        store.fails_on = "per_nation"
        try:
            stored_refresh(graph, store, sources, deltas, epoch=1)
            raise AssertionError("the refresh was to fail")
        except Interrupted:
            stored_refresh(graph, store, sources, deltas, epoch=1)
        return seen(graph.specs[name], store.read(name, store.graph()[name]))

    return query


def storage_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of either form of one bag, from the manifests alone."""
    rows = []
    for form in ("dup", "cnt"):
        store = prepared(spark, sf_dir, f"status-{form}", "status", lambda: bag.in_form(t.order_status(spark, sf_dir), form), ["o_custkey", "o_orderstatus"], slices=4)  # noqa: B023
        rows.append((form, store.storage_cost("status", 0)["rows"]))
    return spark.createDataFrame(rows, "form string, n_rows long")


# Around the views.


def counted_selection(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bag.select(bag.to_counted(t.order_status(spark, sf_dir)), "o_orderstatus = 'F'").withColumnRenamed(DUP, "copies")


def _snapshots(key: list[str] | None) -> w.Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old = t.scan(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus")
        new = old.where("o_orderkey % 10 <> 1").withColumn("o_orderstatus", F.when(F.expr("o_orderkey % 10 = 2"), F.lit("X")).otherwise(F.col("o_orderstatus")))
        pair = snapshot_diff(old, new, key)
        return pair.deletes.withColumn("side", F.lit("delete")).unionByName(pair.inserts.withColumn("side", F.lit("insert")))

    return query


def defined_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A view defined by SQL text, kept from deletions of orders."""
    text = "SELECT c.c_nationkey AS n, sum(cast(o.o_totalprice AS decimal(12,2))) AS total, count(*) AS orders FROM orders o JOIN customer c ON o.o_custkey = c.c_custkey GROUP BY c.c_nationkey"
    spec = define(spark, "by_nation", text)
    old = {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer")}
    change = signed_delta(spec, old, old, {"orders": bag.signed(t.order_deletes(spark, sf_dir, w.PERCENT), None, "dup")})
    return public(spec, summary.maintain(spec, evaluate(spec, old), change)).withColumn("total", F.col("total").cast("decimal(38,4)"))


def full_refresh(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The graph's top view computed from its changed sources: the baseline of every refresh."""
    graph = w.revenue_graph()
    old = {n: t.scan(spark, sf_dir, n) for n in ("orders", "customer", "nation")} | {"lineitem": t.lines_raw(spark, sf_dir)}
    new = old | {"lineitem": install.install(old["lineitem"], make(old["lineitem"], w.PERCENT, "mixed")), "orders": install.keyed_delete(old["orders"], t.order_deletes(spark, sf_dir, 1), ["o_orderkey"])}
    return seen(graph.specs["per_region"], initialise(graph, new)["per_region"])


# Sensitivity, measured.


def work(report: InstallReport) -> int:
    """Rows of the base, the delta and the stored view that an install read, and rows that it wrote."""
    return report.base_rows + report.delta_rows + report.rows_read + report.rows_written


#: Slices for each ninth of the base, where their number grows with the view and their size does not.
SLICES_OF_A_NINTH = 8


def sensitivity_points(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """Every method on stored views, as the base grows under one delta and as the delta grows under one base: a view whose size grows
    with the base, under deltas spread over it and under deltas of a few orders with slices of a fixed size, and a view of fixed size."""
    for group, spec in (("fixed_ratio", w.V_LARGE), ("fixed_ratio_local", w.V_LARGE), ("fixed_size", w.V_SMALL)):
        for grows, at in (("base", (3, 9)), ("delta", (1, 9))):
            local = group == "fixed_ratio_local"
            settings = local_settings(spark, sf_dir, at, grows) if local else size_settings(spark, sf_dir, at) if grows == "base" else ratio_settings(spark, sf_dir, at)
            for n, base, delta in settings:
                slices = SLICES_OF_A_NINTH * (n if grows == "base" else 9) if local else 16
                for how in w.AGGREGATE_HOWS:
                    r, _ = keep(spark, sf_dir, spec, how, f"ninths{n}" if grows == "base" else "whole", base, delta, slices, "delta" if local else "auto")
                    yield {"view": group, "method": how, "grows": grows, "at": n, "work": work(r), "seconds": r.compute_s + r.install_s, "base_rows": r.base_rows, "delta_rows": r.delta_rows, "rows_read": r.rows_read, "rows_written": r.rows_written, "slices": r.slices_touched, "of": slices}


def sensitivity_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """0 to 3 by method and by what grows, from the counters of installs that were run: the same on every run, unlike time."""
    points: dict[tuple[str, str, str], list[tuple[float, float]]] = {}
    for p in sensitivity_points(spark, sf_dir):
        points.setdefault((p["view"], p["method"], p["grows"]), []).append((p["at"], p["work"]))
    rows = [(*k, cost.sensitivity(v), round(cost.slope(v), 3)) for k, v in points.items()]
    return spark.createDataFrame(rows, "view string, method string, grows string, level int, exponent double")


def queries() -> dict[str, w.Query]:
    found: dict[str, w.Query] = {
        "sensitivity_table": sensitivity_table,
        "cnt_insert_unique": insert_unique,
        "cnt_select": counted_selection,
        "store_delta_plan": _after_plan("delta"),
        "store_scan_plan": _after_plan("scan"),
        "store_layers_then_install": _after_layers("install"),
        "store_layers_compacted": _after_layers("compact"),
        "store_layer_on_aggregate": layer_on_aggregate,
        "store_bucketed_overwrite": bucketed_overwrite,
        "store_graph_retry": _graph_retry("per_region"),
        "store_graph_retry_customers": _graph_retry("per_customer"),
        "store_storage_rows": storage_rows,
        "extract_keyed": _snapshots(["o_orderkey"]),
        "extract_bag": _snapshots(None),
        "sql_view_incremental": defined_in_sql,
        "dag_full_refresh": full_refresh,
    }
    for name, spec in VIEWS.items():
        for how in w.AGGREGATE_HOWS:
            found |= {f"{name}_stored_{how}_{grows}s": _aggregate_query(spec, how, grows) for grows in ("ratio", "size")}
    for side in ("delete", "insert"):
        found |= {f"cnt_stored_{side}_{how}_sizes": _install_query("cnt", side, how) for how in ("setwise", "tuplewise")}
        found[f"dup_stored_{side}_sizes"] = _install_query("dup", side, "setwise")
    found |= {f"cnt_install_delete_{how}_ratios": _ratio_query("cnt", how, COPIES, "delete") for how in install.COUNTED}
    found |= {f"cnt_install_insert_{how}_ratios": _ratio_query("cnt", how, COPIES, "insert") for how in install.COUNTED[:3]}
    found |= {f"dup_delete_{how}_ratios": _ratio_query("dup", how, 1, "delete") for how in ("keyed", *install.BAG_DELETES)}
    found |= {f"install_{form}_m{m}_ratios": _ratio_query(form, "setwise", m) for form in ("dup", "cnt") for m in (1, 3)}
    found |= {f"{name}_delete_{form}_copies": _join_delta_query(spec, form) for name, spec in (("lo1", w.LO1), ("lo2", w.LO2)) for form in ("dup", "cnt")}
    found |= {f"cnt_nofd_delete_{how}": _no_key("cnt", "delete", how) for how in ("tuplewise", "setwise")}
    found |= {f"cnt_nofd_insert_{how}": _no_key("cnt", "insert", how) for how in install.COUNTED[:3]}
    found |= {f"dup_nofd_delete_{how}": _no_key("dup", "delete", how) for how in ("keyed", *install.BAG_DELETES)}
    return found
