"""Keeping aggregate views: recomputation, and the summary delta with three ways to install it.

A summary delta has for each group the net change of its aggregates and counters. It goes into the
view row by row ("tuplewise"), as a delta of stored rows ("batch"), or by making the whole view anew
from the old one ("overwrite"). Groups whose counter falls to zero vanish; a group at net zero change stays.
The one group of a view without group keys always stays.
"""

from __future__ import annotations

from collections.abc import Mapping
from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.matching import N, SGN, null_safe_join, slice_of
from .delta import DeltaPair
from .spec import EXTREMA, SpecError, ViewSpec, evaluate, group, stored_columns

#: Rows that a driver loop may hold: it exists for the worked example only.
SERIAL_LIMIT = 10_000
MINMAX = ("reject", "insert_only", "recompute_groups")


def recompute(spec: ViewSpec, inputs: Mapping[str, DataFrame]) -> DataFrame:
    """The view from its whole inputs in their new state: the baseline."""
    return evaluate(spec, inputs)


def _additive(spec: ViewSpec) -> list[str]:
    """Stored columns that changes are added to."""
    extreme = {a.alias for a in spec.aggs if a.fn in EXTREMA}
    return [c for c in stored_columns(spec) if c not in extreme and c not in (spec.group_keys or ())]


def check_minmax(spec: ViewSpec, minmax: str, deletes: bool) -> None:
    if minmax not in MINMAX:
        raise ValueError(f"minmax {minmax} is none of {MINMAX}")
    if deletes and minmax == "reject" and any(a.fn in EXTREMA for a in spec.aggs):
        raise SpecError(f"{spec.name}: min and max cannot be kept from a delta with deletions; say minmax='recompute_groups'")


def summary_delta(spec: ViewSpec, rows: DataFrame, form: str = "one_pass") -> DataFrame:
    """Net change by group from the signed change of the view's rows before grouping.

    one_pass: signed sums in one aggregation, combined before its one shuffle. two_branch: either sign alone, then added."""
    if form == "one_pass":
        return group(spec, rows, SGN)
    if form != "two_branch":
        raise ValueError(f"form {form} is neither one_pass nor two_branch")
    sides = []
    for sign in (-1, 1):
        own = group(spec, rows.where(F.col(SGN) * sign > 0).withColumn(SGN, F.abs(SGN)), SGN)
        sides.append(own.select(*[(sign * F.col(c)).cast(own.schema[c].dataType).alias(c) if c in _additive(spec) else F.col(c) for c in own.columns]))
    gone, come = sides
    extreme = [a.alias for a in spec.aggs if a.fn in EXTREMA]
    gone = gone.withColumns({c: F.lit(None).cast(gone.schema[c].dataType) for c in extreme})
    return merge_groups(spec, come, gone, keep_empty=True)


def drop_noop(spec: ViewSpec, sd: DataFrame) -> DataFrame:
    """The summary delta without the groups that it would leave as they are."""
    changed = F.lit(False)
    for c in _additive(spec):
        changed = changed | (F.col(c) != 0)
    for a in spec.aggs:
        if a.fn in EXTREMA:
            changed = changed | F.col(a.alias).isNotNull()
    return sd.where(changed)


def merge_groups(spec: ViewSpec, stored: DataFrame, sd: DataFrame, keep_empty: bool = False) -> DataFrame:
    """Stored rows and changes added up by group; empty groups go unless told to stay. Types stay the stored ones."""
    kinds = stored.schema
    made = []
    extreme = {a.alias: a.fn for a in spec.aggs if a.fn in EXTREMA}
    for c in stored_columns(spec)[len(spec.group_keys) :]:
        made.append((getattr(F, extreme[c])(c) if c in extreme else F.coalesce(F.sum(c), F.lit(0))).cast(kinds[c].dataType).alias(c))
    merged = stored.unionByName(sd.select(*stored.columns)).groupBy(*spec.group_keys).agg(*made)
    return merged if keep_empty or not spec.group_keys else merged.where(F.col(N) > 0)


def affected(spec: ViewSpec, view: DataFrame, sd: DataFrame) -> DataFrame:
    """Stored rows of the groups that the summary delta names."""
    if not spec.group_keys:
        return view
    return null_safe_join(view, sd, list(spec.group_keys), "left_semi")


def batch_deltas(spec: ViewSpec, view: DataFrame, sd: DataFrame) -> DeltaPair:
    """The change of the stored rows themselves: affected rows out, their merged successors in. Views on top can use it."""
    out = affected(spec, view, sd)
    return DeltaPair(out, merge_groups(spec, out, sd))


def install_batch(spec: ViewSpec, view: DataFrame, delta: DeltaPair) -> DataFrame:
    """Out by key, then in."""
    if not spec.group_keys:
        return delta.inserts.select(*view.columns)
    return null_safe_join(view, delta.deletes, list(spec.group_keys), "left_anti").unionByName(delta.inserts)


def overwrite_merge(spec: ViewSpec, view: DataFrame, sd: DataFrame) -> DataFrame:
    """The whole new view from the whole old one. On a view bucketed by its keys there is no shuffle of the view."""
    return merge_groups(spec, view, sd)


def _step(spec: ViewSpec, held: dict, change: dict) -> None:
    """One row of a summary delta into a table of stored rows by key: change, insert or delete."""
    key = tuple(change[k] for k in spec.group_keys)
    row = held.get(key)
    if row is None:
        if change[N] > 0 or not spec.group_keys:
            held[key] = dict(change)
        return
    extreme = {a.alias: min if a.fn == "min" else max for a in spec.aggs if a.fn in EXTREMA}
    for c, v in change.items():
        if c in extreme:
            both = [x for x in (row[c], v) if x is not None]
            row[c] = extreme[c](both) if both else None
        elif c not in spec.group_keys:
            row[c] += v
    if row[N] <= 0 and spec.group_keys:
        del held[key]


def install_tuplewise(spec: ViewSpec, view: DataFrame, sd: DataFrame, slices: int = 64) -> DataFrame:
    """The summary delta row by row, each finding its group: a loop in every slice of the view, in Python. The prior way, and a baseline."""
    import pyarrow as pa

    columns, keys = list(view.columns), list(spec.group_keys)

    def loop(rows: pa.Table, changes: pa.Table) -> pa.Table:
        schema = pa.schema([f for f in (rows.schema if rows.num_columns else changes.schema) if f.name != "__slice"])
        held = {tuple(r[k] for k in keys): r for r in rows.select(columns).to_pylist()} if rows.num_rows else {}
        for change in changes.select(columns).to_pylist() if changes.num_rows else []:
            _step(spec, held, change)
        return pa.Table.from_pylist(list(held.values()), schema=pa.schema([schema.field(c) for c in columns]))

    part = slice_of(keys, slices) if keys else F.lit(0)
    typed = sd.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in columns])
    a, b = view.withColumn("__slice", part).groupBy("__slice"), typed.withColumn("__slice", part).groupBy("__slice")
    return a.cogroup(b).applyInArrow(loop, view.schema)


def install_serial(spec: ViewSpec, view: DataFrame, sd: DataFrame) -> DataFrame:
    """The same loop on the driver, for the worked example; refuses larger inputs."""
    changes = sd.select(*view.columns).limit(SERIAL_LIMIT + 1).collect()
    rows = view.limit(SERIAL_LIMIT + 1).collect()
    if max(len(changes), len(rows)) > SERIAL_LIMIT:
        raise ValueError(f"a serial install takes {SERIAL_LIMIT} rows at most")
    held = {tuple(r[k] for k in spec.group_keys): r.asDict() for r in rows}
    for change in changes:
        _step(spec, held, change.asDict())
    kinds = {f.name: f.dataType for f in view.schema}
    made = [tuple(Decimal(v) if kinds[c].typeName() == "decimal" and v is not None else v for c, v in ((c, r[c]) for c in view.columns)) for r in held.values()]
    return view.sparkSession.createDataFrame(made, view.schema)


def extrema_to_redo(spec: ViewSpec, view: DataFrame, rows: DataFrame) -> DataFrame:
    """Keys of the groups that lost a row holding their stored minimum or maximum."""
    keys = list(spec.group_keys)
    args = {a.alias: a for a in spec.aggs if a.fn in EXTREMA}
    gone = rows.where(F.col(SGN) < 0).groupBy(*keys).agg(*[getattr(F, a.fn)(F.expr(a.arg)).alias(f"__gone_{alias}") for alias, a in args.items()])
    v, g = view.alias("v"), gone.alias("g")
    hit = F.lit(False)
    for alias, a in args.items():
        lost, kept = F.col(f"g.__gone_{alias}"), F.col(f"v.{alias}")
        hit = hit | (lost <= kept if a.fn == "min" else lost >= kept)
    if not keys:
        return v.crossJoin(g).where(hit).select(F.lit(1).alias("__one"))
    on = F.lit(True)
    for k in keys:
        on = on & F.col(f"v.`{k}`").eqNullSafe(F.col(f"g.`{k}`"))
    return v.join(g, on & hit, "inner").select(*[F.col(f"v.`{k}`") for k in keys])


def recompute_groups(spec: ViewSpec, view: DataFrame, rows: DataFrame, base_rows: DataFrame) -> DataFrame:
    """A view with minimum or maximum after a delta with deletions: groups that lost their extremum are computed from the
    new base rows, all others by merging. rows: the signed change; base_rows: the rows before grouping in their new state."""
    keys = list(spec.group_keys)
    if not keys:
        return group(spec, base_rows)
    redo = extrema_to_redo(spec, view, rows)
    sd = summary_delta(spec, rows)
    merged = null_safe_join(merge_groups(spec, view, sd), redo, keys, "left_anti")
    again = group(spec, null_safe_join(base_rows, redo, keys, "left_semi"))
    return merged.unionByName(again.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in view.columns]))


def maintain(spec: ViewSpec, view: DataFrame, rows: DataFrame, how: str = "batch", minmax: str = "reject", base_rows: DataFrame | None = None) -> DataFrame:
    """The new stored view from the old one and the signed change of its rows, as one plan."""
    extreme = any(a.fn in EXTREMA for a in spec.aggs)
    if extreme and minmax == "recompute_groups":
        if base_rows is None:
            raise ValueError("recompute_groups needs the base rows in their new state")
        return recompute_groups(spec, view, rows, base_rows)
    if extreme:
        # Deletions are only known when the plan runs: the first one found stops it.
        check_minmax(spec, minmax, False)
        told = F.raise_error(F.lit(f"{spec.name}: min and max cannot be kept from a delta with deletions"))
        rows = rows.where(F.when(F.col(SGN) < 0, told.cast("boolean")).otherwise(F.lit(True)))
    sd = summary_delta(spec, rows)
    if how == "tuplewise":
        return install_tuplewise(spec, view, sd)
    if how == "overwrite":
        return overwrite_merge(spec, view, sd)
    if how == "batch":
        return install_batch(spec, view, batch_deltas(spec, view, sd))
    raise ValueError(f"no way to install called {how}")


def distinct_auxiliary(spec: ViewSpec, alias: str) -> tuple[ViewSpec, ViewSpec]:
    """count_distinct as two views: a counted view of (keys, argument), and groups over it that count its rows."""
    from dataclasses import replace

    from .spec import AggSpec, Branch

    agg = next(a for a in spec.aggs if a.alias == alias and a.fn == "count_distinct")
    keys = tuple(spec.group_keys)
    lower = replace(spec, name=f"{spec.name}__{alias}", group_keys=(*keys, "__value"), aggs=(), branches=tuple(replace(b, select=(*b.select, f"{agg.arg} AS __value")) for b in spec.branches), having=None)
    upper = ViewSpec(
        name=spec.name,
        branches=(Branch(((lower.name, "d"),), tuple(f"d.`{k}` AS `{k}`" for k in keys) + ("d.__value AS __value",)),),
        group_keys=keys,
        aggs=(AggSpec("count", "__value", alias),),
    )
    return lower, upper


def diff_versions(old: DataFrame, new: DataFrame) -> DeltaPair:
    """Deletions and insertions between two states of a stored view, for ways of installing that do not yield them."""
    from ..operators.bag import bag_distance

    moved = bag_distance(new, old)
    return DeltaPair.from_signed(moved, "dup")


