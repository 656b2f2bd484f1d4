"""Stored views: versions, plans, layers, epochs, graphs, streams; definitions, extractors, costs."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from viewkeeper import experiments
from viewkeeper import workloads as w
from viewkeeper.functions.matching import SGN
from viewkeeper.operators import bag
from viewkeeper.plans import cost, meter, summary
from viewkeeper.plans.algebra import signed_delta
from viewkeeper.plans.dag import ViewGraph, initialise, refresh, seen, stored_refresh
from viewkeeper.plans.delta import DeltaPair, make
from viewkeeper.plans.spec import AggSpec, Branch, SpecError, ViewSpec, evaluate, public
from viewkeeper.plans.sqlfront import define
from viewkeeper.sources import tables as t
from viewkeeper.sources.extract import snapshot_diff
from viewkeeper.sources.integrate import base_deltas
from viewkeeper.sources.store import Conflict, Store
from viewkeeper.streaming import refresh as streaming


@pytest.fixture
def store(spark, tmp_path):
    return Store(spark, str(tmp_path / "views"))


def rows(df):
    return Counter(tuple(r) for r in df.collect())


def frame(spark, data):
    return spark.createDataFrame(data, "k int, v string")


@pytest.mark.parametrize("how", ["setwise", "tuplewise", "ranked"])
@pytest.mark.parametrize("plan", ["delta", "scan"])
def test_installs_make_versions(spark, store, how, plan):
    r = random.Random(1)
    old = [(r.randrange(40), r.choice("ab")) for _ in range(80)] + [(None, "a")]
    store.create("b", frame(spark, old), ["k"], slices=8)
    before = store.read("b")
    gone, come = [*old[:2], (None, "a"), (99, "z")], [(5, "c"), (None, "q")]
    report = store.install("b", DeltaPair(frame(spark, gone), frame(spark, come)), how, plan=plan)
    assert rows(store.read("b")) == Counter(old) - Counter(gone) + Counter(come)
    assert rows(before) == rows(store.read("b", 0)) == Counter(old)  # readers of the old version see it whole
    touched = len(store.slices_of("b", frame(spark, gone), frame(spark, come)))
    assert report.slices_touched == (touched if plan == "delta" else 8) and report.plan == plan
    if plan == "delta":
        assert report.rows_read < len(old)
    assert store.storage_cost("b")["rows"] == len(old) - 3 + 2


def test_epochs_conflicts_and_vacuum(spark, store):
    store.create("b", frame(spark, [(1, "a"), (2, "b")]), ["k"], slices=4)
    pair = DeltaPair(frame(spark, [(1, "a")]), frame(spark, [(3, "c")]))
    store.install("b", pair, epoch=0)
    assert store.install("b", pair, epoch=0).skipped and rows(store.read("b")) == {(2, "b"): 1, (3, "c"): 1}
    taken = store.manifest("b")
    with pytest.raises(Conflict):
        store._commit("b", taken)
    store.install("b", pair.inverse(), epoch=1)
    assert rows(store.read("b")) == {(1, "a"): 1, (2, "b"): 1}
    assert store.vacuum("b", keep=1) > 0 and store.versions("b") == [2]
    assert rows(store.read("b")) == {(1, "a"): 1, (2, "b"): 1}


@pytest.mark.parametrize("form", ["dup", "cnt"])
def test_layers_merge_on_read(spark, store, form):
    old = [(1, "a"), (1, "a"), (2, "b")]
    start = frame(spark, old)
    store.create("b", bag.to_counted(start) if form == "cnt" else start, ["k", "v"], slices=4)
    store.install_layer("b", DeltaPair(frame(spark, [(1, "a")]), frame(spark, [(4, "d"), (4, "d")])))
    report = store.install_layer("b", DeltaPair(frame(spark, [(2, "b")]), frame(spark, [])))
    want = Counter({(1, "a"): 1, (4, "d"): 2})
    read = lambda: rows(bag.in_form(store.read("b"), "dup"))
    assert read() == want and report.rows_written == 0
    store.compact("b")
    assert read() == want and store.manifest("b").layers == []


@pytest.mark.parametrize("form", ["dup", "cnt"])
def test_installs_after_layers_keep_them(spark, store, form):
    start = frame(spark, [(k, "a") for k in range(40)])
    store.create("b", bag.to_counted(start) if form == "cnt" else start, ["k"], slices=8)
    store.install_layer("b", DeltaPair(frame(spark, [(k, "a") for k in range(10)]), frame(spark, [(k, "b") for k in range(40, 60)])))
    want = Counter({(k, "a"): 1 for k in range(10, 40)} | {(k, "b"): 1 for k in range(40, 60)})
    read = lambda: rows(bag.in_form(store.read("b"), "dup"))
    how = "setwise" if form == "cnt" else "ranked"
    delta = lambda data: bag.in_form(frame(spark, data), form)
    none = delta([])
    assert store.install("b", DeltaPair(none, none), how, plan="delta").slices_touched == 0 and read() == want
    for gone, new in [((50, "b"), (50, "c")), ((11, "a"), (11, "c"))]:
        report = store.install("b", DeltaPair(delta([gone]), delta([new])), how)
        want = want - Counter([gone]) + Counter([new])
        assert report.plan == "delta" and report.slices_touched == 1 and read() == want
    store.install_layer("b", DeltaPair(frame(spark, [(50, "c")]), frame(spark, [(51, "d")])))
    want = want - Counter([(50, "c")]) + Counter([(51, "d")])
    assert read() == want
    store.install("b", DeltaPair(delta([(51, "d")]), none), how)
    want = want - Counter([(51, "d")])
    assert read() == want
    store.vacuum("b", keep=1)
    assert read() == want
    store.install("b", DeltaPair(none, delta([(99, "e")])), how, plan="scan")
    assert read() == want + Counter([(99, "e")]) and store.manifest("b").layers == []


@pytest.mark.parametrize("how", ["batch", "tuplewise", "overwrite"])
@pytest.mark.parametrize("layout", ["sliced", "bucketed"])
def test_stored_aggregates(spark, sf, store, how, layout):
    base = t.lines_raw(spark, sf)
    delta = make(base, 5, "mixed")
    store.create("v_large", evaluate(w.V_LARGE, {"lines": base}), ["l_orderkey"], layout, slices=4)
    report, change = store.install_summary(w.V_LARGE, signed_delta(w.V_LARGE, {}, {}, {"lines": delta.signed()}), how)
    want = w.kept(w.V_LARGE, base, delta, "recompute")
    assert meter.equal_bags(public(w.V_LARGE, store.read("v_large")), want)
    assert (change is not None) == (how == "batch" and layout == "sliced") and report.commit_s < 1
    if change:
        assert change.deletes.count() == 386 and change.inserts.count() == 523


def test_bucketed_merge_needs_no_shuffle(spark, sf, store):
    base = t.lines_raw(spark, sf)
    view = evaluate(w.V_LARGE, {"lines": base})
    store.create("v_large", view, ["l_orderkey"], "bucketed", 4)
    store.create("change", summary.summary_delta(w.V_LARGE, signed_delta(w.V_LARGE, {}, {}, {"lines": make(base, 5).signed()})), ["l_orderkey"], "bucketed", 4)
    spark.conf.set("spark.sql.sources.bucketing.autoBucketedScan.enabled", "false")
    merged = summary.overwrite_merge(w.V_LARGE, store.read("v_large"), store.read("change"))
    assert meter.exchanges(merged) == 0 and meter.python_nodes(merged) == []
    assert merged.count() > 0
    store.analyze("v_large")
    spark.conf.unset("spark.sql.sources.bucketing.autoBucketedScan.enabled")


def test_plan_shapes(spark, sf):
    base = t.lines_raw(spark, sf)
    sd = summary.summary_delta(w.V_LARGE, signed_delta(w.V_LARGE, {}, {}, {"lines": make(base, 5, "mixed").signed()}))
    assert meter.exchanges(sd) == 1
    assert any("o_orderdate" in f for f in meter.pushed_filters(t.scan(spark, sf, "orders").where("o_orderdate >= TIMESTAMP_NTZ'1998-01-01'")))


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_formats_round_trip(spark, tmp_path, kind):
    from viewkeeper.sources import sinks

    old = frame(spark, [(1, "a"), (2, "b")])
    sinks.append(old, str(tmp_path / kind), kind)
    sinks.append(old.limit(1), str(tmp_path / kind), kind)
    assert sum(rows(t.read(spark, kind, str(tmp_path / kind), "k int, v string")).values()) == 3
    with pytest.raises(ValueError):
        t.read(spark, "nothing")


def test_sinks(spark, tmp_path):
    from viewkeeper.sources import sinks

    path = str(tmp_path / "parts")
    sinks.append(frame(spark, [(1, "a"), (2, "b")]), path, by=["v"])
    sinks.overwrite_partitions(frame(spark, [(9, "b")]), path, ["v"])
    assert rows(spark.read.parquet(path).select("k", "v")) == {(1, "a"): 1, (9, "b"): 1}
    sinks.bucketed(frame(spark, [(1, "a"), (1, "b")]), "vk_sink", ["k"], 2, str(tmp_path / "buckets"))
    spark.conf.set("spark.sql.sources.bucketing.autoBucketedScan.enabled", "false")
    assert meter.exchanges(spark.table("vk_sink").groupBy("k").count()) == 0
    spark.conf.unset("spark.sql.sources.bucketing.autoBucketedScan.enabled")
    spark.sql("DROP TABLE vk_sink")


def test_versions_are_described(spark, store):
    store.create("b", frame(spark, [(i, "a") for i in range(50)]), ["k"], slices=4)
    got = store.describe("b").collect()
    assert sum(r["n_rows"] for r in got) == 50 and all(r["n_bytes"] > 0 for r in got)


# Graphs.


def test_graph_refresh_equals_recomputation(spark, sf, store):
    graph = w.revenue_graph()
    sources = {n: t.scan(spark, sf, n) for n in ("orders", "customer", "nation")} | {"lineitem": t.lines_raw(spark, sf)}
    deltas = {"lineitem": make(sources["lineitem"], 5, "mixed"), "orders": DeltaPair(t.order_deletes(spark, sf, 2), sources["orders"].limit(0))}
    state = initialise(graph, sources)
    after, changes = refresh(graph, sources, state, deltas)
    again = initialise(graph, {n: deltas[n].apply_to(d) if n in deltas else d for n, d in sources.items()})
    for n in graph.specs:
        assert meter.equal_bags(seen(graph.specs[n], after[n]), seen(graph.specs[n], again[n])), n
    assert after["nations"] is state["nations"] and set(changes) == set(graph.specs) - {"nations"}
    found = base_deltas(graph, sources, deltas)
    assert meter.equal_bags(found["loc"].apply_to(state["loc"]), after["loc"])
    small = {n: s for n, s in state.items() if n != "loc"}
    for n, df in state.items():
        store.create(n, df, slices=2)
    assert store.graph() == {}
    reports = stored_refresh(graph, store, sources, deltas, epoch=0)
    assert set(small) - {"nations"} <= set(reports) and store.graph()["per_region"] == 1 and store.graph()["nations"] == 0
    assert stored_refresh(graph, store, sources, deltas, epoch=0).keys() <= {"nations"}
    assert meter.equal_bags(store.read("per_region"), again["per_region"])


def numbers_graph():
    return (
        ViewGraph()
        .add(ViewSpec("b", (Branch((("src", "s"),), ("s.k", "s.g")),), kind="base"))
        .add(ViewSpec("p", (Branch((("b", "x"),), ("x.k", "x.g")),), group_keys=("k", "g"), aggs=(AggSpec("count", None, "n"),)))
        .add(ViewSpec("q", (Branch((("p", "y"),), ("y.g", "y.n")),), group_keys=("g",), aggs=(AggSpec("count", None, "groups"), AggSpec("sum", "n", "rows"))))
        .add(ViewSpec("top", (Branch((("q", "z"),), ("z.groups",)),), group_keys=(), aggs=(AggSpec("max", "groups", "most"), AggSpec("count", None, "n"))))
    )


@pytest.mark.parametrize("fails_on", [("b",), ("p",), ("p", "q"), ("b", "q", "q")])
def test_a_retried_epoch_gives_the_recomputed_views(spark, tmp_path, fails_on):
    graph, store = numbers_graph(), experiments.FailingStore(spark, str(tmp_path / "g"))
    src = spark.createDataFrame([(i, i % 3) for i in range(30)], "k int, g int")
    delta = DeltaPair(src.where("k < 4"), spark.createDataFrame([(100 + i, i % 3) for i in range(5)] + [(7, 1)], "k int, g int"))
    for n, df in initialise(graph, {"src": src}).items():
        store.create(n, df, graph.specs[n].group_keys or None, slices=4)
    for name in fails_on:
        store.fails_on = name
        with pytest.raises(experiments.Interrupted):
            stored_refresh(graph, store, {"src": src}, {"src": delta}, epoch=0)
        store.fails_on = None
    before = initialise(graph, {"src": src})
    assert all(meter.equal_bags(store.read(n, store.graph()[n]), before[n]) for n in graph.specs)  # readers still see the old state
    stored_refresh(graph, store, {"src": src}, {"src": delta}, epoch=0)
    again = initialise(graph, {"src": delta.apply_to(src)})
    for n in graph.specs:
        assert meter.equal_bags(store.read(n, store.graph()[n]), again[n]), n
    assert stored_refresh(graph, store, {"src": src}, {"src": delta}, epoch=0) == {} and store.graph_epoch() == 0
    new = delta.apply_to(src)
    more = DeltaPair(new.where("k = 29"), new.limit(0))
    stored_refresh(graph, store, {"src": new}, {"src": more}, epoch=1)
    last = initialise(graph, {"src": more.apply_to(new)})
    assert all(meter.equal_bags(store.read(n), last[n]) for n in graph.specs)


def test_refresh_without_epochs_starts_from_the_last_commit(spark, tmp_path):
    graph, store = numbers_graph(), experiments.FailingStore(spark, str(tmp_path / "g"))
    src = spark.createDataFrame([(i, i % 3) for i in range(30)], "k int, g int")
    for n, df in initialise(graph, {"src": src}).items():
        store.create(n, df, graph.specs[n].group_keys or None, slices=4)
    delta = DeltaPair(src.where("k < 4"), src.limit(0))
    store.fails_on = "q"
    with pytest.raises(experiments.Interrupted):
        stored_refresh(graph, store, {"src": src}, {"src": delta})
    stored_refresh(graph, store, {"src": src}, {"src": delta})
    again = initialise(graph, {"src": delta.apply_to(src)})
    assert all(meter.equal_bags(store.read(n, store.graph()[n]), again[n]) for n in graph.specs)


def test_refresh_writes_touched_slices_only(spark, tmp_path):
    graph, store = numbers_graph(), Store(spark, str(tmp_path / "g"))
    src = spark.createDataFrame([(i, i % 3) for i in range(300)], "k int, g int")
    for n, df in initialise(graph, {"src": src}).items():
        store.create(n, df, graph.specs[n].group_keys or None, slices=16)
    reports = stored_refresh(graph, store, {"src": src}, {"src": DeltaPair(src.where("k = 5"), src.limit(0))}, epoch=0)
    assert reports["b"].slices_touched == reports["p"].slices_touched == reports["q"].slices_touched == 1
    assert reports["p"].rows_written < 60


@pytest.mark.parametrize("order", ["layer install layer install", "install layer compact install", "layer layer install compact layer", "layer vacuum install vacuum layer install"])
@pytest.mark.parametrize("plan", ["delta", "scan"])
def test_layers_and_installs_in_any_order(spark, store, order, plan):
    r = random.Random(order)
    held = Counter((k, "a") for k in range(60))
    store.create("b", frame(spark, list(held.elements())), ["k"], slices=8)
    for i, step in enumerate(order.split()):
        if step in ("layer", "install"):
            gone = r.sample(sorted(held), 3)
            come = [(100 + 10 * i + j, "n") for j in range(2)]
            pair = DeltaPair(frame(spark, gone), frame(spark, come))
            report = store.install_layer("b", pair) if step == "layer" else store.install("b", pair, plan=plan)
            assert report.version == store.versions("b")[-1]
            held = held - Counter(gone) + Counter(come)
        elif step == "compact":
            store.compact("b")
        else:
            store.vacuum("b", keep=1)
        assert rows(store.read("b")) == held, (i, step)


def test_layers_on_aggregates_keep_hidden_counters(spark, sf, store):
    base = t.lines_raw(spark, sf)
    first, second = make(base, 5, "mixed"), make(base, 2, "update")
    store.create("v_large", evaluate(w.V_LARGE, {"lines": base}), ["l_orderkey"], slices=8)
    store.install_layer("v_large", summary.batch_deltas(w.V_LARGE, store.read("v_large"), summary.summary_delta(w.V_LARGE, signed_delta(w.V_LARGE, {}, {}, {"lines": first.signed()}))))
    changed = first.apply_to(base)
    assert meter.equal_bags(store.read("v_large"), evaluate(w.V_LARGE, {"lines": changed}))
    none = signed_delta(w.V_LARGE, {}, {}, {"lines": DeltaPair(base.limit(0), base.limit(0)).signed()})
    store.install_summary(w.V_LARGE, none)
    assert meter.equal_bags(store.read("v_large"), evaluate(w.V_LARGE, {"lines": changed}))
    rest = DeltaPair(second.deletes.exceptAll(first.deletes), second.inserts.limit(0))
    store.install_summary(w.V_LARGE, signed_delta(w.V_LARGE, {}, {}, {"lines": rest.signed()}), plan="delta")
    assert meter.equal_bags(store.read("v_large"), evaluate(w.V_LARGE, {"lines": rest.apply_to(changed)}))
    assert store.storage_cost("v_large", 1)["layer_bytes"] > 0


def test_unique_views_refuse_what_they_hold(spark):
    from viewkeeper.plans import install

    view = bag.to_counted(frame(spark, [(1, "a"), (None, "b")]))
    new = bag.to_counted(frame(spark, [(2, "a")]))
    assert rows(install.append(view, new, unique=True)) == rows(view.union(new))
    for bad in (bag.to_counted(frame(spark, [(None, "b")])), new.union(new)):
        with pytest.raises(Exception, match="there already"):
            install.append(view, bad, unique=True).collect()


def test_kinds_of_deltas_are_timed_apart(spark, store):
    store.create("b", frame(spark, [(k, "a") for k in range(40)]), ["k"], slices=4)
    report = store.install_apart("b", DeltaPair(frame(spark, [(1, "a")]), frame(spark, [(99, "b")])))
    assert report.delete_s > 0 and report.insert_s > 0 and report.delta_rows == 2
    assert rows(store.read("b")) == Counter([(k, "a") for k in range(40) if k != 1] + [(99, "b")])


def test_incremental_methods_do_not_read_the_base(spark, sf):
    by = {how: [r for _, r, _ in experiments.aggregate_sweep(spark, sf, w.V_LARGE, how, "size", (3, 9))] for how in w.AGGREGATE_HOWS}
    assert by["recompute"][1].base_rows > 2.5 * by["recompute"][0].base_rows > 0
    for how in ("tuplewise", "batch", "overwrite"):
        assert all(r.base_rows == 0 and r.delta_rows > 0 for r in by[how]) and by[how][0].delta_rows == by[how][1].delta_rows


def test_graph_is_validated():
    base = ViewSpec("b", (Branch((("src", "s"),), ("s.k",)),), kind="base")
    top = ViewSpec("d", (Branch((("b", "x"),), ("x.k",)),))
    graph = ViewGraph().add(base).add(top)
    assert graph.levels() == [["b"], ["d"]] and graph.parents("b") == ["d"]
    for bad in (
        ViewSpec("d", top.branches),
        ViewSpec("x", (Branch((("src", "s"),), ("s.k",)),)),
        ViewSpec("y", (Branch((("b", "x"),), ("x.k",)),), kind="base"),
        ViewSpec("z", base.branches, kind="base", group_keys=("k",)),
        ViewSpec("q", (Branch((("b", "x"),), ("x.k",), where="x.k IN (SELECT 1)"),)),
        ViewSpec("a", top.branches, aggs=(AggSpec("count", None, "n"),)),
        ViewSpec("m", top.branches, group_keys=("k",), aggs=(AggSpec("median", "k", "n"),)),
    ):
        with pytest.raises(SpecError):
            graph.add(bad)


def test_views_from_sql(spark, sf):
    spec = define(spark, "big", "SELECT o.o_custkey AS k, sum(cast(o.o_totalprice AS decimal(12,2))) AS total, count(*) AS n FROM orders o JOIN customer c ON o.o_custkey = c.c_custkey WHERE c.c_mktsegment <> 'X (SELECT)' GROUP BY o.o_custkey HAVING n > 3")
    inputs = {n: t.scan(spark, sf, n) for n in ("orders", "customer")}
    for n, df in inputs.items():
        df.createOrReplaceTempView(n)
    want = spark.sql("SELECT o_custkey AS k, sum(cast(o_totalprice AS decimal(12,2))) AS total, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 3")
    assert {tuple(map(str, r)) for r in public(spec, evaluate(spec, inputs)).collect()} == {(str(r["k"]), f"{r['total']}", str(r["n"])) for r in want.collect()}
    two = define(spark, "two", "SELECT o_custkey FROM orders UNION ALL SELECT c_custkey FROM customer", kind="base")
    assert evaluate(two, inputs).count() == inputs["orders"].count() + inputs["customer"].count()
    for bad in ("SELECT k FROM a ORDER BY k", "SELECT k + 1 FROM a", "SELECT k FROM a WHERE k IN (SELECT 1)", "SELECT k, max(v) AS m FROM a GROUP BY k, v", "SELECT DISTINCT k FROM a", "SELECT k FROM a JOIN b"):
        with pytest.raises(SpecError):
            define(spark, "bad", bad)


@pytest.mark.parametrize("key", [None, ["k"]])
def test_extractor(spark, key):
    old, new = frame(spark, [(1, "a"), (2, "b"), (None, "n")]), frame(spark, [(1, "x"), (3, "c"), (None, "n")])
    pair = snapshot_diff(old, new, key)
    assert rows(pair.deletes) == {(1, "a"): 1, (2, "b"): 1} and rows(pair.inserts) == {(1, "x"): 1, (3, "c"): 1}
    assert rows(pair.apply_to(old)) == rows(new)


# Costs.


def test_published_constants():
    assert [round(cost.break_even(s), 2) for s in (1.0, 0.0, 0.5)] == [1.28, 7.86, 2.78]
    assert cost.per_tuple_ms("cnt", "delete", 3) == pytest.approx(0.83)
    assert cost.per_tuple(2.0, 1000) == 2.0 and cost.agg_ratio(1, 4) == 0.25
    assert [cost.sensitivity([(x, x**e) for x in (1, 2, 4, 8)]) for e in (0, 0.2, 0.5, 1)] == [0, 1, 2, 3]


def test_sensitivities_are_those_of_the_counters(spark, sf):
    level = {(r["view"], r["method"], r["grows"]): (r["level"], r["exponent"]) for r in experiments.sensitivity_table(spark, sf).collect()}
    for view in ("fixed_ratio", "fixed_ratio_local", "fixed_size"):
        assert level[view, "recompute", "delta"][0] == 0 and level[view, "recompute", "base"][0] == 3
    for how in ("tuplewise", "batch", "overwrite"):
        # Spread deltas touch every slice, so all three read and write the view, and the delta besides.
        assert level["fixed_ratio", how, "base"][0] == 3 and level["fixed_ratio", how, "delta"][0] >= 1
        assert level["fixed_size", how, "base"][0] == 0 and level["fixed_size", how, "delta"][0] >= 1
    for how in ("tuplewise", "batch"):
        assert level["fixed_ratio_local", how, "base"][1] < level["fixed_ratio_local", "overwrite", "base"][1]
        assert level["fixed_ratio_local", how, "delta"][1] > level["fixed_ratio_local", "overwrite", "delta"][1]


def test_recomputation_gets_the_changed_base_once_in_the_columns_it_reads(spark, sf):
    from viewkeeper.plans import install

    raw = t.lines_raw(spark, sf)
    delta = make(raw, 10, "mixed")
    after = install.append(install.bag_delete(raw, delta.deletes), delta.inserts)
    for spec in (w.V_LARGE, w.V_SMALL):
        few = experiments.changed(spec, raw, delta)
        assert set(few.columns) < set(raw.columns)
        assert rows(few) == rows(after.select(*few.columns))
        report, view = experiments.keep(spark, sf, spec, "recompute", "changed-test", raw, delta)
        assert report.base_rows == after.count() and rows(view) == rows(public(spec, evaluate(spec, {"lines": after})))


@pytest.mark.parametrize(
    ("stats", "want"),
    [
        (cost.Stats(10**6, 10**3, has_key=True), {"form": "dup"}),
        (cost.Stats(10**6, 10**3, multiplicity=2), {"form": "dup"}),
        (cost.Stats(10**6, 10**3, multiplicity=4), {"form": "cnt", "insert_how": "delta"}),
        (cost.Stats(10**6, 10**5, multiplicity=4), {"insert_how": "setwise", "delete_how": "delta"}),
        (cost.Stats(10**9, 10**3, slices=10**5), {"aggregate_how": "tuplewise"}),
        (cost.Stats(10**4, 5000), {"aggregate_how": "overwrite", "layout": "bucketed"}),
        (cost.Stats(10**5, 5000), {"aggregate_how": "batch"}),
        (cost.Stats(10**5, 5000, feeds_views=True, must_not_lock=True), {"aggregate_how": "batch"}),
        (cost.Stats(10**5, 5000, must_not_lock=True), {"aggregate_how": "overwrite"}),
        (cost.Stats(10**5, 5000, minmax_with_deletes=True), {"aggregate_how": "recompute_groups"}),
    ],
)
def test_advice(stats, want):
    got = cost.advise(stats)
    assert {k: getattr(got, k) for k in want} == want and got.why


def test_touched_share():
    assert cost.touched_share(16, 1) == pytest.approx(1 / 16) and cost.touched_share(16, 10**4) == pytest.approx(1)


# Streams.


def test_stream_replay_changes_nothing(spark, sf, store):
    events = t.scan(spark, sf, "events")
    spec = streaming.EVENTS_BY_TYPE
    store.create(spec.name, evaluate(spec, {"events": events.limit(0)}), spec.group_keys, slices=2)
    each = streaming.refresher(store, spec, "events", sign="s")
    first = events.where("event_id < 500").withColumn("s", F.lit(1))
    each(first, 0)
    each(first, 0)
    each(events.where("event_id < 100").withColumn("s", F.lit(-1)), 1)
    want = evaluate(spec, {"events": events.where("event_id >= 100 AND event_id < 500")})
    assert meter.equal_bags(store.read(spec.name), want)
    assert store.manifest(spec.name).epoch == 1 and SGN not in store.read(spec.name).columns
