"""Bags, deltas, installs, summary deltas and joins: worked examples, properties and negative controls."""

import random
from collections import Counter
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from viewkeeper import workloads as w
from viewkeeper.functions.matching import DUP, N, SGN
from viewkeeper.operators import bag
from viewkeeper.plans import install, meter, summary
from viewkeeper.plans.algebra import delta_of, signed_delta
from viewkeeper.plans.delta import DeltaPair, make
from viewkeeper.plans.spec import AggSpec, Branch, SpecError, ViewSpec, evaluate, public, run_rows
from viewkeeper.sources import tables as t

ROW = "k int, v string"


def bag_of(df):
    if DUP in df.columns:
        return Counter({tuple(r[c] for c in df.columns if c != DUP): r[DUP] for r in df.collect()})
    return Counter(tuple(r) for r in df.collect())


def random_rows(seed, n, keys=5):
    r = random.Random(seed)
    return [(r.choice([None, *range(keys)]), r.choice([None, "a", "b"])) for _ in range(n)]


def frame(spark, rows, schema=ROW):
    return spark.createDataFrame(rows, schema)


# The worked examples.


def test_three_copies_less_two(spark):
    view, gone = frame(spark, [(1, "a")] * 3), frame(spark, [(1, "a")] * 2)
    for how in install.BAG_DELETES:
        assert bag_of(install.bag_delete(view, gone, how)) == {(1, "a"): 1}
    assert bag_of(install.serial_delete(view, gone)) == {(1, "a"): 1}
    assert bag_of(install.membership_delete(view, gone)) == {}


def test_two_forms_of_one_bag(spark):
    rows = frame(spark, [(1, "a"), (1, "a"), (1, "b")])
    assert bag_of(bag.to_counted(rows)) == {(1, "a"): 2, (1, "b"): 1}


def test_summary_delta_of_the_example(spark):
    base, delta = w.example(spark)
    rows = signed_delta(w.EXAMPLE_PARTS, {}, {}, {"lines": delta.signed()})
    for form in ("one_pass", "two_branch"):
        sd = summary.summary_delta(w.EXAMPLE_PARTS, rows, form)
        assert {r["part_id"]: (r["revenue"], r[N]) for r in sd.collect()} == {"a": (20, 0), "b": (-500, -1), "c": (500, 1), "d": (30, 1)}
    stored = evaluate(w.EXAMPLE_PARTS, {"lines": base})
    pair = summary.batch_deltas(w.EXAMPLE_PARTS, stored, sd)
    # Affected rows are the stored ones, and their successors the merged ones.
    assert {r["part_id"]: (r["revenue"], r[N]) for r in pair.deletes.collect()} == {"a": (40, 2), "b": (500, 1), "c": (500, 1)}
    assert {r["part_id"]: (r["revenue"], r[N]) for r in pair.inserts.collect()} == {"a": (60, 2), "c": (1000, 2), "d": (30, 1)}
    for how in (*w.AGGREGATE_HOWS, "serial"):
        got = w.queries()[f"ex_parts_{how}"](spark, "")
        assert {tuple(r) for r in got.collect()} == {("a", 60, 2), ("c", 1000, 2), ("d", 30, 1)}


# Properties of bags.


@pytest.mark.parametrize("seed", range(3))
def test_counted_operators_commute_with_copies(spark, seed):
    a, b = frame(spark, random_rows(seed, 30)), frame(spark, random_rows(seed + 50, 20))
    ca, cb = bag.to_counted(a), bag.to_counted(b)
    assert bag_of(bag.to_copies(ca)) == bag_of(a)
    assert bag_of(bag.project(ca, ["k"], "cnt")) == bag_of(a.select("k"))
    assert bag_of(bag.select(ca, "v = 'a'")) == bag_of(a.where("v = 'a'"))
    assert bag_of(bag.union_all([ca, cb], "cnt")) == bag_of(a.union(b))
    assert bag_of(bag.bag_minus(ca, cb, "cnt")) == bag_of(a) - bag_of(b) == bag_of(bag.bag_minus(a, b, "dup"))
    joined = bag.join(ca, cb.withColumnRenamed("v", "u"), ["k"], "cnt")
    assert bag_of(joined) == bag_of(bag.join(a, b.withColumnRenamed("v", "u"), ["k"], "dup"))
    aggs = [("sum", "k", "s"), ("count", None, "n"), ("count", "k", "nk"), ("avg", "k", "m"), ("min", "k", "lo"), ("max", "k", "hi")]
    assert bag_of(bag.aggregate(ca, ["v"], aggs, "cnt")) == bag_of(bag.aggregate(a, ["v"], aggs, "dup"))
    assert bag.bag_distance(a, ca).isEmpty() and not bag.bag_distance(a, b).isEmpty()
    m = bag.multiplicity(a).first()
    assert (m["n_rows"], m["n_distinct"]) == (30, len(bag_of(a)))


def test_projection_that_keeps_the_key_does_not_aggregate(spark):
    counted = bag.to_counted(frame(spark, random_rows(1, 9)))
    assert meter.exchanges(bag.project(frame(spark, [(1, "a", 1)], f"{ROW}, {DUP} long"), ["k"], "cnt", ["k"])) == 0
    assert counted.columns == ["k", "v", DUP]


def test_counter_of_zero_gives_no_copy(spark):
    assert bag_of(bag.to_copies(frame(spark, [(1, "a", 0), (2, "b", -3), (3, "c", 2)], f"{ROW}, {DUP} long"))) == {(3, "c"): 2}


def test_maps_cannot_be_matched(spark):
    with pytest.raises(TypeError):
        bag.to_counted(spark.sql("SELECT map(1, 2) AS m"))


# Installs.


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("how", install.BAG_DELETES)
def test_bag_installs(spark, seed, how):
    view, gone, come = random_rows(seed, 40), random_rows(seed + 1, 25), random_rows(seed + 2, 10)
    want = Counter(view) - Counter(gone)
    assert bag_of(install.bag_delete(frame(spark, view), frame(spark, gone), how)) == want
    pair = DeltaPair(frame(spark, gone), frame(spark, come))
    assert bag_of(install.install(frame(spark, view), pair, how)) == want + Counter(come)


@pytest.mark.parametrize("how", install.COUNTED)
@pytest.mark.parametrize("seed", range(2))
def test_counted_installs(spark, how, seed):
    view, gone, come = random_rows(seed, 40), random_rows(seed + 1, 25), random_rows(seed + 2, 30)
    cv, cg, cc = (bag.to_counted(frame(spark, x)) for x in (view, gone, come))
    want = Counter(view) - Counter(gone)
    assert bag_of(install.counted_delete(cv, cg, how)) == want
    assert bag_of(install.hashed_delete(cv, cg)) == want
    assert bag_of(install.install(cv, DeltaPair(cg, cc, "cnt"), how)) == want + Counter(come)


@pytest.mark.parametrize("how", ["tuplewise", "setwise"])
def test_empty_sides(spark, how):
    some, none = frame(spark, [(1, "a"), (1, "a")]), frame(spark, [])
    for v, d, i in ((some, none, none), (none, some, none), (none, none, some), (some, some, some)):
        want = Counter(bag_of(v)) - Counter(bag_of(d)) + Counter(bag_of(i))
        counted = DeltaPair(bag.to_counted(d), bag.to_counted(i), "cnt")
        assert bag_of(install.install(bag.to_counted(v), counted, how)) == want
        assert bag_of(install.install(v, DeltaPair(d, i), how)) == want


def test_a_side_without_rows_needs_no_loop(spark):
    view, none = bag.to_counted(frame(spark, [(1, "a"), (1, "a")])), bag.to_counted(frame(spark, [(1, "a")])).limit(0)
    loops = lambda pair: install.install(view, pair, "tuplewise")._jdf.queryExecution().optimizedPlan().toString().count("CoGroup")
    assert [loops(DeltaPair(*pair, "cnt")) for pair in ((none, none), (view, none), (none, view), (view, view))] == [0, 1, 1, 2]


@pytest.mark.parametrize("sign", [-1, 1])
def test_counted_loop_takes_little_beside_the_slice(sign):
    import tracemalloc

    import pyarrow as pa

    names = ["k", "v", "x", "y", "z", DUP]
    rows = pa.table({n: list(range(50_000)) if n == "k" else [3] * 50_000 for n in names})
    changes = pa.table({n: [7, 7, 7, 60_000, 60_000] if n == "k" else [1, 2, 4, 5, 6] for n in names})
    tracemalloc.start()
    after = install.counted_loop(rows, changes, names, ["k"], sign)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 100 * rows.num_rows  # a row as a dict of Python's takes more than 300 bytes
    got = {r["k"]: r for r in after.to_pylist()}
    assert len(got) == after.num_rows == 50_000 + sign and got[8] == dict.fromkeys(names, 3) | {"k": 8}
    if sign > 0:
        assert got[7] == dict.fromkeys(names, 3) | {"k": 7, DUP: 10} and got[60_000] == dict.fromkeys(names, 5) | {"k": 60_000, DUP: 11}


def test_strict_deletions_must_be_there(spark):
    view, gone = frame(spark, [(1, "a")]), frame(spark, [(1, "a"), (1, "a")])
    with pytest.raises(Exception, match="not in the view"):
        install.bag_delete(view, gone, strict=True).collect()
    with pytest.raises(Exception, match="not in the view"):
        install.counted_delete(bag.to_counted(view), bag.to_counted(gone), strict=True).collect()
    assert bag_of(install.bag_delete(view, view, strict=True)) == {}


def test_net_and_inverse(spark):
    base, gone, come = random_rows(1, 40), random_rows(2, 10), random_rows(3, 10)
    pair = DeltaPair(frame(spark, gone), frame(spark, come))
    net = pair.net()
    assert bag_of(net.deletes) == Counter(gone) - Counter(come) and bag_of(net.inserts) == Counter(come) - Counter(gone)
    held = frame(spark, base + gone)
    assert bag_of(net.inverse().apply_to(pair.apply_to(held))) == Counter(base + gone)


# Aggregates.

FULL = ViewSpec(
    "full",
    (Branch((("b", "b"),), ("b.k", "b.x", "cast(b.x as bigint) AS y")),),
    group_keys=("k",),
    aggs=(AggSpec("sum", "x", "s"), AggSpec("avg", "x", "m"), AggSpec("count", "x", "nx"), AggSpec("count", None, "n"), AggSpec("min", "y", "lo"), AggSpec("max", "y", "hi")),
)
PLAIN = ViewSpec("plain", FULL.branches, group_keys=("k",), aggs=FULL.aggs[:4])
SCHEMA = "k int, x decimal(12,2)"


def measured(seed, n):
    r = random.Random(seed)
    return [(r.choice([None, *range(6)]), r.choice([None, *map(Decimal, range(-3, 4))])) for _ in range(n)]


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("how", ["tuplewise", "batch", "overwrite"])
@pytest.mark.parametrize("keys", [("k",), ()])
def test_summary_deltas_equal_recomputation(spark, seed, how, keys):
    from dataclasses import replace

    spec = replace(PLAIN, group_keys=keys)
    old = measured(seed, 30)
    gone = random.Random(seed).sample(old, 30 if seed == 2 else 12)
    come = measured(seed + 9, 0 if seed == 2 else 15)
    pair = DeltaPair(frame(spark, gone, SCHEMA), frame(spark, come, SCHEMA))
    base = frame(spark, old, SCHEMA)
    new = frame(spark, list(((Counter(old) - Counter(gone)) + Counter(come)).elements()), SCHEMA)
    after = summary.maintain(spec, evaluate(spec, {"b": base}), signed_delta(spec, {}, {}, {"b": pair.signed()}), how)
    assert bag_of(public(spec, after)) == bag_of(public(spec, evaluate(spec, {"b": new})))
    assert bag_of(after) == bag_of(evaluate(spec, {"b": new}).select(*after.columns))


@pytest.mark.parametrize("seed", range(3))
def test_batch_deltas_have_the_right_shape(spark, seed):
    old, come = measured(seed, 30), measured(seed + 4, 8)
    gone = old[:9]
    rows = signed_delta(PLAIN, {}, {}, {"b": DeltaPair(frame(spark, gone, SCHEMA), frame(spark, come, SCHEMA)).signed()})
    view, sd = evaluate(PLAIN, {"b": frame(spark, old, SCHEMA)}), summary.summary_delta(PLAIN, rows)
    pair = summary.batch_deltas(PLAIN, view, sd)
    v, d, i = (bag_of(x) for x in (view, pair.deletes, pair.inserts))
    changed = {r["k"] for r in sd.collect()}
    assert not d - v and {r[0] for r in d} == {r[0] for r in v} & changed
    assert not {r[0] for r in i} & {r[0] for r in (v - d)}
    assert all(r[N] > 0 for r in pair.inserts.collect())
    assert sum(r[N] for r in sd.collect()) == len(come) - len(gone)
    assert summary.drop_noop(PLAIN, sd).count() <= sd.count()


def test_extrema(spark):
    old = [(1, Decimal(1)), (1, Decimal(5)), (2, Decimal(2)), (2, Decimal(2))]
    base = frame(spark, old, SCHEMA)
    stored = evaluate(FULL, {"b": base})
    rows = lambda gone, come: signed_delta(FULL, {}, {}, {"b": DeltaPair(frame(spark, gone, SCHEMA), frame(spark, come, SCHEMA)).signed()})
    with pytest.raises(Exception, match="min and max"):
        summary.maintain(FULL, stored, rows([(1, Decimal(5))], [])).collect()
    grown = summary.maintain(FULL, stored, rows([], [(1, Decimal(9)), (3, None)]), minmax="insert_only")
    assert {r["k"]: (r["lo"], r["hi"]) for r in grown.collect()} == {1: (1, 9), 2: (2, 2), 3: (None, None)}
    left = frame(spark, [(1, Decimal(1)), (2, Decimal(2))], SCHEMA)
    gone = [(1, Decimal(5)), (2, Decimal(2))]
    again = summary.maintain(FULL, stored, rows(gone, []), minmax="recompute_groups", base_rows=run_rows(FULL, {"b": left}))
    assert {r["k"]: (r["lo"], r["hi"], r["n"]) for r in again.collect()} == {1: (1, 1, 1), 2: (2, 2, 1)}
    redo = summary.extrema_to_redo(FULL, stored, rows([(1, Decimal(5))], []))
    assert [r["k"] for r in redo.collect()] == [1]


def test_floating_sums_are_refused(spark):
    from dataclasses import replace

    base = {"b": frame(spark, [(1, 0.1)], "k int, x double")}
    with pytest.raises(SpecError, match="decimal"):
        evaluate(PLAIN, base)
    assert evaluate(replace(PLAIN, allow_float=True), base).count() == 1


def test_sum_types_do_not_grow(spark):
    base = frame(spark, measured(1, 9), SCHEMA)
    view = evaluate(PLAIN, {"b": base})
    for _ in range(3):
        rows = signed_delta(PLAIN, {}, {}, {"b": DeltaPair(base.limit(0), base).signed()})
        new = summary.maintain(PLAIN, view, rows)
        assert new.schema.simpleString() == view.schema.simpleString()
        view = new


def test_no_source_is_read_for_a_projection(spark, sf):
    spec = ViewSpec("p", (Branch((("orders", "o"),), ("o.o_custkey", "o.o_orderstatus")),))
    gone = frame(spark, [(1, 2, "F")], "o_orderkey long, o_custkey long, o_orderstatus string")
    pair = delta_of(spec, {}, {}, {"orders": DeltaPair(gone, gone.limit(0))})
    assert "parquet" not in meter.plan_of(pair.deletes).lower()


# Joins.


@pytest.mark.parametrize("seed", range(3))
def test_delta_of_join_when_both_sides_change(spark, seed):
    spec = ViewSpec("j", (Branch((("a", "x"), ("b", "y")), ("x.k", "x.v", "y.v AS u"), ("x.k = y.k",)), Branch((("a", "x"), ("a", "z")), ("x.k", "x.v", "z.v AS u"), ("x.v = z.v",), "x.k > 1")))
    make_bag = lambda s, n: random_rows(s, n, 3)
    old, gone, come = {}, {}, {}
    for i, n in enumerate("ab"):
        old[n] = make_bag(seed + i, 12)
        gone[n], come[n] = old[n][:4], make_bag(seed + 20 + i, 5)
    df = lambda rows: frame(spark, rows)
    new = {n: list((Counter(old[n]) - Counter(gone[n]) + Counter(come[n])).elements()) for n in old}
    o, m = ({n: df(r) for n, r in s.items()} for s in (old, new))
    pair = delta_of(spec, o, m, {n: DeltaPair(df(gone[n]), df(come[n])) for n in old})
    before, after = bag_of(evaluate(spec, o)), bag_of(evaluate(spec, m))
    assert Counter(before) - bag_of(pair.deletes) + bag_of(pair.inserts) == after
    wrong = signed_delta(spec, o, o, {n: DeltaPair(df(gone[n]), df(come[n])).signed() for n in old})
    net = Counter({tuple(r)[:-1]: r[SGN] for r in bag.net(wrong).collect()})
    assert {k: v for k in before | net if (v := before[k] + net[k])} != after  # both in the old state: the classic mistake


# Published counts at the smallest table.


@pytest.mark.parametrize(
    ("spec", "v", "sd", "out", "come", "after"),
    [(w.V_LARGE, 1473, 532, 386, 523, 1610), (w.V_SMALL, 7, 7, 7, 7, 7), (w.PARTS, 200, 286, 180, 286, 306)],
)
def test_counts_of_the_mixed_delta(spark, sf, spec, v, sd, out, come, after):
    base = t.lines_raw(spark, sf)
    delta = make(base, 5, "mixed")
    assert (delta.deletes.count(), delta.inserts.count()) == (313, 297)
    view = evaluate(spec, {"lines": base})
    change = summary.summary_delta(spec, signed_delta(spec, {}, {}, {"lines": delta.signed()}))
    pair = summary.batch_deltas(spec, view, change)
    new = summary.install_batch(spec, view, pair)
    assert (view.count(), change.count(), pair.deletes.count(), pair.inserts.count(), new.count()) == (v, sd, out, come, after)
