"""Deltas: a bag of deletions and a bag of insertions, and the deterministic ones of the experiments."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.matching import DUP, SGN
from ..operators.bag import in_form, net, signed, to_copies, to_counted


@dataclass(frozen=True)
class DeltaPair:
    """Rows to take out of a view and rows to put in, both with the view's columns and in one form."""

    deletes: DataFrame
    inserts: DataFrame
    form: str = "dup"

    @staticmethod
    def from_updates(old: DataFrame, new: DataFrame, form: str = "dup") -> DeltaPair:
        """Updates are deletions of the old rows and insertions of the new."""
        return DeltaPair(old, new, form)

    @staticmethod
    def from_signed(bag: DataFrame, form: str = "dup") -> DeltaPair:
        """The two sides of a signed bag with each distinct row once."""
        sides = [bag.where(F.col(SGN) * s > 0).withColumn(DUP, F.abs(SGN)).drop(SGN) for s in (-1, 1)]
        return DeltaPair(*(in_form(x, form) for x in sides), form)

    def signed(self) -> DataFrame:
        return signed(self.deletes, self.inserts, self.form)

    def net(self) -> DeltaPair:
        """Copies on both sides cancel."""
        return DeltaPair.from_signed(net(self.signed()), self.form)

    def to(self, form: str) -> DeltaPair:
        return self if form == self.form else DeltaPair(in_form(self.deletes, form), in_form(self.inserts, form), form)

    def inverse(self) -> DeltaPair:
        return DeltaPair(self.inserts, self.deletes, self.form)

    def apply_to(self, bag: DataFrame) -> DataFrame:
        """The state after the delta as a counted or plain bag: what a store would hold. Copies below zero vanish."""
        form = "cnt" if DUP in bag.columns else "dup"
        after = net(signed(None, bag, form).unionByName(self.to(form).signed()))
        after = after.where(F.col(SGN) > 0).withColumnRenamed(SGN, DUP)
        return after if form == "cnt" else to_copies(after)


MODES = ("paired", "mixed", "update", "partial")
SHIFT = 10_000_000


def selector() -> Column:
    """0 to 999 from a line's key columns by plain arithmetic, so that any engine selects the same rows."""
    return (31 * F.col("l_orderkey") + 17 * F.col("l_linenumber") + 7 * F.col("l_partkey") + F.col("l_suppkey")) % 1000


def make(lines: DataFrame, percent: int, mode: str = "paired", grows: str = "l_partkey") -> DeltaPair:
    """The experiments' delta of `percent` on lines of lineitem's columns.

    paired: the deleted rows come back as new orders. mixed: other rows, half as new orders, half as new lines of the old
    ones. update: the deleted rows come back with one more piece. partial: as paired, on lines that are copies."""
    h, most = selector(), 10 * percent
    gone = lines.where(h < most)
    if mode in ("paired", "partial"):
        return DeltaPair(gone, gone.withColumn("l_orderkey", F.col("l_orderkey") + SHIFT))
    if mode == "update":
        return DeltaPair.from_updates(gone, gone.withColumn("l_quantity", (F.col("l_quantity") + 1).cast(lines.schema["l_quantity"].dataType)))
    if mode != "mixed":
        raise ValueError(f"mode {mode} is none of {MODES}")
    step = {"l_partkey": 1_000_000, "l_linenumber": 7}[grows]
    even = F.col("l_orderkey") % 2 == 0
    some = lines.where((h >= 500) & (h < 500 + most))
    order, grown = F.when(even, F.col("l_orderkey") + SHIFT).otherwise(F.col("l_orderkey")), F.when(even, F.col(grows)).otherwise(F.col(grows) + step)
    return DeltaPair(gone, some.select(*[order.alias(c) if c == "l_orderkey" else grown.cast(lines.schema[c].dataType).alias(c) if c == grows else F.col(c) for c in lines.columns]))


def replicate(df: DataFrame, m: int) -> DataFrame:
    """Every row m times."""
    return df.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.lit(m)))).drop("__copy") if m != 1 else df


def partial_copies(counted: DataFrame, m: int) -> DataFrame:
    """Of the selected rows of a counted bag 1 to m copies each."""
    return counted.withColumn(DUP, 1 + selector() % m)


def counted_delta(delta: DeltaPair, columns: Sequence[str] | None = None) -> DeltaPair:
    return DeltaPair(to_counted(delta.deletes, columns), to_counted(delta.inserts, columns), "cnt")


