"""Installing a delta in a stored view: as plans over DataFrames, without storage.

Deletions come before insertions. `match_on` are the columns that tell rows apart; all columns
unless a functional dependency is known to make fewer enough. In strict mode a deletion that the view does not hold
raises; in lenient mode it takes what there is.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.matching import DUP, narrowed, null_safe_join, slice_of, visible
from ..operators.bag import to_counted
from .delta import DeltaPair

BAG_DELETES = ("tuplewise", "ranked", "counted")
COUNTED = ("tuplewise", "setwise", "setwise_two_step", "triggered")
SERIAL_LIMIT = 10_000


def _columns(view: DataFrame, match_on: Sequence[str] | None) -> list[str]:
    return list(match_on or visible(view.columns))


def keyed_delete(view: DataFrame, deletes: DataFrame, key: Sequence[str] | None = None) -> DataFrame:
    """Every row whose key is among the deletions goes. Right only if the key is one, or the view has no duplicates."""
    return null_safe_join(view, deletes, _columns(view, key), "left_anti")


def append(view: DataFrame, inserts: DataFrame, unique: bool = False, match_on: Sequence[str] | None = None) -> DataFrame:
    """Insertion where copies need not be found: bags of copies, and counted bags of new rows.

    unique: the view has each row once, and must still: an insertion that is there already, or comes twice, raises."""
    come = inserts.select(*view.columns)
    return view.unionByName(_each_new(view, come, _columns(view, match_on)) if unique else come)


def _each_new(view: DataFrame, inserts: DataFrame, on: list[str]) -> DataFrame:
    told = F.raise_error(F.lit("an insertion into a view without duplicates is there already")).cast("boolean")
    numbered = inserts.withColumn("__nth", F.row_number().over(Window.partitionBy(*on).orderBy(F.lit(1)))).alias("i")
    held = view.select(*on).withColumn("__held", F.lit(True)).alias("v")
    bad = (F.col("i.__nth") > 1) | F.col("v.__held").isNotNull()
    return numbered.join(held, _equal(on, "i", "v"), "left").where(F.when(bad, told).otherwise(F.lit(True))).select(*[F.col(f"i.`{c}`") for c in inserts.columns])


def membership_delete(view: DataFrame, deletes: DataFrame) -> DataFrame:
    """Deletion by membership. WRONG on a bag, as it takes every copy; kept to show that."""
    return null_safe_join(view, deletes, visible(view.columns), "left_anti")


def bag_delete(view: DataFrame, deletes: DataFrame, how: str = "counted", match_on: Sequence[str] | None = None, strict: bool = False, slices: int = 64) -> DataFrame:
    """From a bag of copies each deletion takes one.

    counted: deletions are counted and a row's copies numbered, so the deletions' side is combined before its shuffle.
    ranked: copies are numbered on both sides and equal numbers meet. tuplewise: a loop over deletions in every slice."""
    on = _columns(view, match_on)
    if strict:
        deletes = deletes.unionByName(_missing(to_counted(view.select(*on)), to_counted(deletes.select(*on)), on, deletes))
    if how == "tuplewise":
        return _consume(view, deletes, on, slices)
    number = Window.partitionBy(*on).orderBy(F.lit(1))
    ranked = view.withColumn("__nth", F.row_number().over(number))
    if how == "ranked":
        out = deletes.select(*on).withColumn("__nth", F.row_number().over(number))
        return null_safe_join(ranked, out, [*on, "__nth"], "left_anti").drop("__nth")
    if how != "counted":
        raise ValueError(f"how {how} is none of {BAG_DELETES}")
    if len(on) == len(view.columns):
        return view.exceptAll(deletes.select(*view.columns))
    counts = deletes.groupBy(*on).agg(F.count(F.lit(1)).alias("__gone"))
    v, g = ranked.alias("v"), counts.alias("g")
    return v.join(g, _equal(on, "v", "g"), "left").where(F.col("v.__nth") > F.coalesce("g.__gone", F.lit(0))).select(*[F.col(f"v.`{c}`") for c in view.columns])


def _equal(columns: Sequence[str], left: str, right: str) -> Column:
    out = F.lit(True)
    for c in columns:
        out = out & F.col(f"{left}.`{c}`").eqNullSafe(F.col(f"{right}.`{c}`"))
    return out


def _missing(held: DataFrame, asked: DataFrame, on: list[str], like: DataFrame) -> DataFrame:
    """No row with the columns of `like`, or an error if more is asked for than held."""
    a, h = asked.alias("a"), held.alias("h")
    told = F.raise_error(F.lit("a deletion is not in the view")).cast("boolean")
    # One expression, as filters may change places.
    lacking = F.col(f"a.{DUP}") > F.coalesce(f"h.{DUP}", F.lit(0))
    short = a.join(h, _equal(on, "a", "h"), "left").where(F.when(lacking, told).otherwise(F.lit(False)))
    return short.select(*[F.col(f"a.`{c}`") if c in on else F.lit(None).cast(like.schema[c].dataType).alias(c) for c in like.columns])


def _consume(view: DataFrame, deletes: DataFrame, on: list[str], slices: int) -> DataFrame:
    import pyarrow as pa

    columns = list(view.columns)

    def loop(rows: pa.Table, gone: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return pa.Table.from_pylist([], schema=pa.schema([rows.schema.field(c) for c in columns])) if rows.num_columns else None
        held: dict[tuple, list[int]] = {}
        for i, r in enumerate(zip(*(rows.column(c).to_pylist() for c in on), strict=True)):
            held.setdefault(r, []).append(i)
        kept = [True] * rows.num_rows
        if gone.num_rows:
            for r in zip(*(gone.column(c).to_pylist() for c in on), strict=True):
                if held.get(r):
                    kept[held[r].pop()] = False
        return rows.filter(pa.array(kept)).select(columns)

    part = slice_of(on, slices)
    typed = deletes.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in on])
    return view.withColumn("__slice", part).groupBy("__slice").cogroup(typed.withColumn("__slice", part).groupBy("__slice")).applyInArrow(loop, view.schema)


@dataclass(frozen=True)
class RowHook:
    """What a trigger does to rows that an update has changed: rows that meet the predicate go."""

    predicate: Callable[[], Column] = lambda: F.col(DUP) <= 0
    action: str = "delete"


def counted_delete(
    view: DataFrame, deletes: DataFrame, how: str = "setwise", match_on: Sequence[str] | None = None, strict: bool = False, slices: int = 64, hook: RowHook | None = None
) -> DataFrame:
    """From a counted bag each deletion takes its number of copies; a row without copies goes.

    setwise: one left join. setwise_two_step: the decrement, then the deletion of rows at zero, each over the view.
    triggered: the decrement, and a row hook on the rows it changed. tuplewise: a loop over deletions in every slice."""
    on = _columns(view, match_on)
    deletes = deletes.groupBy(*on).agg(F.sum(DUP).alias(DUP))
    if strict:
        deletes = deletes.unionByName(_missing(view.select(*on, DUP), deletes, on, deletes))
    if how == "tuplewise":
        return _count_loop(view, deletes, on, slices, -1)
    v, d = view.alias("v"), deletes.withColumnRenamed(DUP, "__gone").alias("d")
    joined = v.join(d, _equal(on, "v", "d"), "left")
    rest = [F.col(f"v.`{c}`") for c in view.columns if c != DUP]
    left = (F.col(f"v.{DUP}") - F.coalesce("d.__gone", F.lit(0))).alias(DUP)
    if how == "setwise":
        return joined.select(*rest, left).where(F.col(DUP) > 0).select(*view.columns)
    if how == "setwise_two_step":
        lowered = joined.select(*rest, left).select(*view.columns)
        return null_safe_join(lowered, lowered.where(F.col(DUP) <= 0), on, "left_anti")
    if how == "triggered":
        hook = hook or RowHook()
        lowered = joined.select(*rest, left, F.col("d.__gone").isNotNull().alias("__changed"))
        return lowered.where(~(F.col("__changed") & hook.predicate())).select(*view.columns)
    raise ValueError(f"how {how} is none of {COUNTED}")


def counted_insert(view: DataFrame, inserts: DataFrame, how: str = "setwise", match_on: Sequence[str] | None = None, slices: int = 64) -> DataFrame:
    """Into a counted bag each insertion adds to its row's counter, or is a new row."""
    on = _columns(view, match_on)
    if how == "tuplewise":
        return _count_loop(view, inserts.select(*view.columns), on, slices, 1)
    others = [c for c in visible(view.columns) if c not in on]
    if how == "setwise":
        both = view.unionByName(inserts.select(*view.columns))
        return both.groupBy(*on).agg(*[F.first(c, ignorenulls=True).alias(c) for c in others], F.sum(DUP).alias(DUP)).select(*view.columns)
    if how != "setwise_two_step":
        raise ValueError(f"how {how} is none of {COUNTED[:3]}")
    summed = inserts.groupBy(*on).agg(*[F.first(c, ignorenulls=True).alias(c) for c in others], F.sum(DUP).alias(DUP))
    v, s = view.alias("v"), summed.alias("s")
    raised = v.join(s, _equal(on, "v", "s"), "left").select(*[F.col(f"v.`{c}`") for c in visible(view.columns)], (F.col(f"v.{DUP}") + F.coalesce(f"s.{DUP}", F.lit(0))).alias(DUP))
    return raised.select(*view.columns).unionByName(null_safe_join(summed, view, on, "left_anti").select(*view.columns))


def counted_loop(rows, changes, columns: list[str], on: list[str], sign: int):
    """One slice of a counted view (Arrow tables) after each change in turn has found its row and moved its counter. Rows are looked
    up by place and stay in Arrow; only counters that change are Python's."""
    import pyarrow as pa
    import pyarrow.compute as pc

    source = rows if rows.num_columns else changes
    if source.num_columns < len(columns):
        return None
    schema = pa.schema([source.schema.field(c) for c in columns])
    view = rows.select(columns) if rows.num_columns else schema.empty_table()
    keys = lambda table: zip(*(table.column(c).to_pylist() for c in on), strict=True) if table.num_rows else iter(())
    asked = set(keys(changes))
    places = {k: i for i, k in enumerate(keys(view)) if k in asked} if asked else {}
    left = dict(zip(places.values(), view.column(DUP).take(pa.array(places.values(), pa.int64())).to_pylist(), strict=True))
    come: dict[tuple, list[int]] = {}  # the new rows: place in the changes, copies
    for i, (key, n) in enumerate(zip(keys(changes), changes.column(DUP).to_pylist() if asked else (), strict=True)):
        at, new = places.get(key), come.get(key)
        if at is not None:
            left[at] += sign * n
            if left[at] <= 0:
                del places[key]
        elif new is not None:
            new[1] += n
            if new[1] <= 0:
                del come[key]
        elif sign > 0:
            come[key] = [i, n]
    counter = columns.index(DUP)
    if left:
        touched = [False] * view.num_rows
        for at in left:
            touched[at] = True
        column = pc.replace_with_mask(view.column(DUP).combine_chunks(), pa.array(touched), pa.array([left[at] for at in sorted(left)], schema.field(DUP).type))
        view = view.set_column(counter, schema.field(DUP), column)
        gone = [at for at, n in left.items() if n <= 0]
        if gone:
            kept = [True] * view.num_rows
            for at in gone:
                kept[at] = False
            view = view.filter(pa.array(kept))
    if come:
        fresh = changes.select(columns).take([i for i, _ in come.values()])
        fresh = fresh.set_column(counter, schema.field(DUP), pa.array([n for _, n in come.values()], schema.field(DUP).type))
        view = pa.concat_tables([view, fresh.cast(schema)])
    return view


def _count_loop(view: DataFrame, delta: DataFrame, on: list[str], slices: int, sign: int) -> DataFrame:
    import pyarrow as pa

    columns = list(view.columns)
    given = columns if sign > 0 else [*on, DUP]

    def loop(rows: pa.Table, changes: pa.Table) -> pa.Table:
        return counted_loop(rows, changes, columns, on, sign)

    part = slice_of(on, slices)
    typed = delta.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in given])
    if sign < 0:  # so that an empty view side still has every column
        typed = typed.select(*[F.col(c) if c in given else F.lit(None).cast(view.schema[c].dataType).alias(c) for c in columns])
    return view.withColumn("__slice", part).groupBy("__slice").cogroup(typed.withColumn("__slice", part).groupBy("__slice")).applyInArrow(loop, view.schema)


def surely_empty(df: DataFrame) -> bool:
    """Whether the plan alone says that there is no row."""
    most = df._jdf.queryExecution().optimizedPlan().maxRows()
    return most.isDefined() and most.get() == 0


def hashed_delete(view: DataFrame, deletes: DataFrame) -> DataFrame:
    """Counted deletion without any dependency: a hash of all columns is compared first, the columns decide."""
    on = visible(view.columns)
    v = narrowed(view, on).alias("v")
    d = narrowed(deletes.groupBy(*on).agg(F.sum(DUP).alias("__gone")), on).alias("d")
    joined = v.join(d, (F.col("v.__hash") == F.col("d.__hash")) & _equal(on, "v", "d"), "left")
    return joined.select(*[F.col(f"v.`{c}`") for c in on], (F.col(f"v.{DUP}") - F.coalesce("d.__gone", F.lit(0))).alias(DUP)).where(F.col(DUP) > 0)


def install(view: DataFrame, delta: DeltaPair, how: str = "setwise", match_on: Sequence[str] | None = None, strict: bool = False) -> DataFrame:
    """Deletions, then insertions, in the delta's form. how: as for the form's deletions, or "keyed"."""
    if how == "keyed":
        return append(keyed_delete(view, delta.deletes, match_on), delta.inserts)
    if delta.form == "dup":
        return append(bag_delete(view, delta.deletes, "counted" if how == "setwise" else how, match_on, strict), delta.inserts)
    if how == "tuplewise":  # a loop over no change would still load every slice
        left = view if surely_empty(delta.deletes) else counted_delete(view, delta.deletes, how, match_on, strict)
        return left if surely_empty(delta.inserts) else counted_insert(left, delta.inserts, how, match_on)
    insert_how = "setwise_two_step" if how == "setwise_two_step" else "setwise"
    return counted_insert(counted_delete(view, delta.deletes, how, match_on, strict), delta.inserts, insert_how, match_on)


def serial_delete(view: DataFrame, deletes: DataFrame) -> DataFrame:
    """Tuple at a time on the driver, for worked examples; refuses more than SERIAL_LIMIT rows."""
    gone, rows = deletes.limit(SERIAL_LIMIT + 1).collect(), view.limit(SERIAL_LIMIT + 1).collect()
    if max(len(gone), len(rows)) > SERIAL_LIMIT:
        raise ValueError(f"a serial install takes {SERIAL_LIMIT} rows at most")
    for g in gone:
        if g in rows:
            rows.remove(g)
    return view.sparkSession.createDataFrame(rows, view.schema)


def choose_plan(touched: int, slices: int, delta_rows: int, view_rows: int, most_touched: float = 0.3) -> str:
    """"delta" (read only the touched slices) or "scan" (the whole view): by the share of slices that a delta touches.

    With keys spread evenly d rows touch 1-(1-1/B)**d of B slices; beyond `most_touched` the scan's plan, which needs no pruning, costs as much."""
    if slices <= 0 or view_rows <= 0:
        return "scan"
    return "delta" if touched / slices <= most_touched and delta_rows <= view_rows else "scan"
