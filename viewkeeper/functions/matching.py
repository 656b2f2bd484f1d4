"""Names of the hidden columns, and joins that treat null as a value that equals itself."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Copies of a row of a counted bag.
DUP = "__dup"
#: Signed copies of a row of a signed bag: below zero for deletions.
SGN = "__sgn"
#: Input rows behind a group of an aggregate view.
N = "__n"
#: Input rows behind a group whose argument is not null, by alias of the aggregate.
NN = "__nn_"
#: Running sum of an average, by alias.
SUM_OF = "__sum_"

HIDDEN = (DUP, SGN, N)
#: Rows are told apart by value, so these types cannot be match columns before they are made canonical.
UNMATCHABLE = (T.MapType, T.VariantType, T.CalendarIntervalType)


def visible(columns: list[str]) -> list[str]:
    return [c for c in columns if c not in HIDDEN]


def check_matchable(df: DataFrame, columns: list[str]) -> None:
    def holds(kind: T.DataType) -> bool:
        if isinstance(kind, UNMATCHABLE):
            return True
        if isinstance(kind, T.ArrayType):
            return holds(kind.elementType)
        return isinstance(kind, T.StructType) and any(holds(f.dataType) for f in kind.fields)

    bad = [c for c in columns if holds(df.schema[c].dataType)]
    if bad:
        raise TypeError(f"columns {bad} cannot be compared; turn maps into array_sort(map_entries(m)) and variants into to_json(v) first")


def same(left: DataFrame, right: DataFrame, columns: list[str]) -> Column:
    """All the columns equal, null to null."""
    return reduce(lambda a, b: a & b, [left[c].eqNullSafe(right[c]) for c in columns], F.lit(True))


def null_safe_join(left: DataFrame, right: DataFrame, columns: list[str], how: str) -> DataFrame:
    """Semi or anti join on values, null equal to null."""
    a, b = left.alias("__l"), right.select(*columns).alias("__r")
    return a.join(b, reduce(lambda x, y: x & y, [F.col(f"__l.`{c}`").eqNullSafe(F.col(f"__r.`{c}`")) for c in columns]), how)


def narrowed(df: DataFrame, columns: list[str]) -> DataFrame:
    """df with a hash of the columns: joins compare it first and the columns only where it agrees."""
    return df.withColumn("__hash", F.xxhash64(*columns))


def slice_of(columns: list[str], slices: int) -> Column:
    """The slice of a stored view that a row belongs to."""
    return F.pmod(F.xxhash64(*columns), F.lit(slices)).cast("int")
