"""Extractors: what changed in a source between two snapshots."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.delta import DeltaPair


def snapshot_diff(old: DataFrame, new: DataFrame, key: Sequence[str] | None = None) -> DeltaPair:
    """By key: rows that meet and differ are updates, told by a hash of their columns and by the columns. Without one: bag differences."""
    if key is None:
        return DeltaPair(old.exceptAll(new), new.exceptAll(old))
    columns = old.columns
    a, b = old.alias("a"), new.select(*columns).alias("b")
    on, same = F.lit(True), F.lit(True)
    for k in key:
        on = on & F.col(f"a.`{k}`").eqNullSafe(F.col(f"b.`{k}`"))
    for c in columns:
        same = same & F.col(f"a.`{c}`").eqNullSafe(F.col(f"b.`{c}`"))
    pairs = a.withColumn("__a", F.lit(True)).alias("a").join(b.withColumn("__b", F.lit(True)).alias("b"), on, "full_outer")
    gone = pairs.where(F.col("__a").isNotNull() & (F.col("__b").isNull() | ~same)).select(*[F.col(f"a.`{c}`") for c in columns])
    come = pairs.where(F.col("__b").isNotNull() & (F.col("__a").isNull() | ~same)).select(*[F.col(f"b.`{c}`") for c in columns])
    return DeltaPair(gone, come)
