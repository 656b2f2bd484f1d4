"""Bags in two forms: every copy a row ("dup"), or distinct rows with a counter of copies ("cnt").

An operator on counted bags gives what the same operator gives on the rows spelled out. Selection is
free in either form; projection costs counted bags an aggregate, as rows may fall together, unless
the columns kept contain a key; joins multiply counters.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.matching import DUP, SGN, check_matchable, visible


def to_counted(df: DataFrame, columns: Sequence[str] | None = None) -> DataFrame:
    """Distinct rows with their number of copies."""
    columns = list(columns or df.columns)
    check_matchable(df, columns)
    return df.groupBy(*columns).agg(F.count(F.lit(1)).alias(DUP))


def to_copies(df: DataFrame) -> DataFrame:
    """Each row as often as its counter says; a counter of 0 or less gives no row."""
    positive = df.where(F.col(DUP) > 0)
    return positive.withColumn("__copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col(DUP)))).drop("__copy", DUP)


def in_form(df: DataFrame, form: str) -> DataFrame:
    counted = DUP in df.columns
    if form == "cnt":
        return df if counted else to_counted(df)
    return to_copies(df) if counted else df


def project(df: DataFrame, columns: Sequence[str], form: str, key: Sequence[str] | None = None) -> DataFrame:
    """Projection. A counted bag is summed again unless the columns contain the key of its distinct rows."""
    if form == "dup":
        return df.select(*columns)
    if key is not None and set(key) <= set(columns):
        return df.select(*columns, DUP)
    return df.groupBy(*columns).agg(F.sum(DUP).alias(DUP))


def select(df: DataFrame, predicate: Column | str) -> DataFrame:
    """Selection, the same in both forms."""
    return df.where(predicate)


def join(left: DataFrame, right: DataFrame, on: Sequence[str], form: str, how: str = "inner") -> DataFrame:
    """Equijoin; the counters of counted bags multiply."""
    if form == "dup":
        return left.join(right, list(on), how)
    other = right.withColumnRenamed(DUP, "__other")
    return left.join(other, list(on), how).withColumn(DUP, F.col(DUP) * F.col("__other")).drop("__other")


def weighted(fn: str, arg: str | None, weight: Column | None) -> Column:
    """One aggregate over rows that each stand for `weight` copies (None: for themselves)."""
    x = F.expr(arg) if arg else None
    if fn in ("min", "max"):
        return getattr(F, fn)(x)
    if weight is None:
        return {"sum": F.sum, "count": F.count, "avg": F.avg}[fn](F.lit(1) if x is None else x)
    there = F.when(x.isNotNull(), weight).otherwise(F.lit(0)) if x is not None else weight
    if fn == "count":
        return F.coalesce(F.sum(there), F.lit(0)).cast("long")
    if fn == "sum":
        return F.sum(x * weight)
    if fn == "avg":
        return F.try_divide(F.sum(x * weight).cast("double"), F.sum(there).cast("double"))
    raise ValueError(f"no aggregate {fn}")


def aggregate(df: DataFrame, keys: Sequence[str], aggs: Sequence[tuple[str, str | None, str]], form: str) -> DataFrame:
    """Groups with aggregates (function, argument, alias) over either form."""
    weight = F.col(DUP) if form == "cnt" else None
    return df.groupBy(*keys).agg(*[weighted(fn, arg, weight).alias(alias) for fn, arg, alias in aggs])


def union_all(bags: Sequence[DataFrame], form: str) -> DataFrame:
    """Bag sum."""
    out = bags[0]
    for b in bags[1:]:
        out = out.unionByName(b)
    return out if form == "dup" else out.groupBy(*visible(out.columns)).agg(F.sum(DUP).alias(DUP))


bag_plus = union_all


def bag_minus(left: DataFrame, right: DataFrame, form: str) -> DataFrame:
    """Bag difference: copies of the right are taken from the left, at most all of them."""
    if form == "dup":
        return left.exceptAll(right.select(*left.columns))
    cols = visible(left.columns)
    both = left.unionByName(right.withColumn(DUP, -F.col(DUP)))
    gone = both.groupBy(*cols).agg(F.sum(DUP).alias(DUP))
    return gone.where(F.col(DUP) > 0)


def signed(deletes: DataFrame | None, inserts: DataFrame | None, form: str) -> DataFrame:
    """Both sides as one signed bag: deletions count below zero."""
    weight = F.col(DUP) if form == "cnt" else F.lit(1).cast("long")
    parts = [df.withColumn(SGN, s * weight).drop(DUP) for df, s in ((deletes, -1), (inserts, 1)) if df is not None]
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def net(df: DataFrame) -> DataFrame:
    """A signed bag with each distinct row once and none at zero. Hidden counters of aggregate views are part of a row."""
    return df.groupBy(*[c for c in df.columns if c not in (DUP, SGN)]).agg(F.sum(SGN).alias(SGN)).where(F.col(SGN) != 0)


def multiplicity(df: DataFrame, columns: Sequence[str] | None = None, approximate: bool = False) -> DataFrame:
    """n_rows, n_distinct, multiplicity: copies per distinct row. approximate: by a sketch, one pass without a shuffle of rows."""
    row = F.struct(*(columns or visible(df.columns)))
    n = F.sum(DUP) if DUP in df.columns else F.count(F.lit(1))
    distinct = F.approx_count_distinct(row) if approximate else F.count_distinct(row)
    return df.agg(n.cast("long").alias("n_rows"), distinct.cast("long").alias("n_distinct")).withColumn("multiplicity", F.try_divide(F.col("n_rows").cast("double"), F.col("n_distinct").cast("double")))


def bag_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one bag has more often than the other, with the signed surplus; empty if the bags are equal."""
    forms = ["cnt" if DUP in x.columns else "dup" for x in (a, b)]
    other = signed(None, b, forms[1]).withColumn(SGN, -F.col(SGN))
    return net(signed(None, a, forms[0]).unionByName(other))
