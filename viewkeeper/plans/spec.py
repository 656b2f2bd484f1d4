"""What a view is: select-join branches, combined by UNION ALL, and one grouping on top."""

from __future__ import annotations

import re
from collections.abc import Mapping, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.matching import DUP, HIDDEN, N, NN, SGN, SUM_OF
from ..operators.bag import union_all

ADDITIVE = ("sum", "count", "avg")
EXTREMA = ("min", "max")


class SpecError(ValueError):
    pass


@dataclass(frozen=True)
class AggSpec:
    """One aggregate of a view. arg is an expression over the branches' columns; None counts rows."""

    fn: str
    arg: str | None
    alias: str
    kind: str | None = None  # type of the stored value, such as decimal(38,4)


@dataclass(frozen=True)
class Branch:
    """inputs: (name, alias) in join order. on: for each input after the first, its join condition."""

    inputs: tuple[tuple[str, str], ...]
    select: tuple[str, ...]
    on: tuple[str, ...] = ()
    where: str | None = None


@dataclass(frozen=True)
class Layout:
    """How a stored view lies on disk: "sliced" installs rewrite only slices; "bucketed" merges need no shuffle."""

    kind: str = "sliced"
    slices: int = 16


@dataclass(frozen=True)
class ViewSpec:
    name: str
    branches: tuple[Branch, ...]
    kind: str = "derived"
    group_keys: tuple[str, ...] | None = None
    aggs: tuple[AggSpec, ...] = ()
    having: str | None = None
    key: tuple[str, ...] | None = None
    match_on: tuple[str, ...] | None = None
    form: str = "dup"
    layout: Layout = field(default_factory=Layout)
    allow_float: bool = False

    @property
    def aggregated(self) -> bool:
        return self.group_keys is not None

    @property
    def sources(self) -> list[str]:
        return list(dict.fromkeys(name for b in self.branches for name, _ in b.inputs))


def unquoted(text: str) -> str:
    """The text without what stands in quotes."""
    return re.sub(r"'[^']*'|\"[^\"]*\"|`[^`]*`", "''", text)


def validate(spec: ViewSpec) -> ViewSpec:
    """The spec, if it is a view this package can keep; else SpecError says why."""
    if not spec.branches:
        raise SpecError(f"{spec.name}: no branch")
    if spec.kind == "base" and spec.aggregated:
        raise SpecError(f"{spec.name}: a base view selects, projects and joins sources; it cannot aggregate")
    for b in spec.branches:
        if len(b.on) != len(b.inputs) - 1:
            raise SpecError(f"{spec.name}: {len(b.inputs)} inputs need {len(b.inputs) - 1} join conditions")
        if len({alias for _, alias in b.inputs}) < len(b.inputs):
            raise SpecError(f"{spec.name}: the aliases of a branch's inputs must differ")
        for text in (*b.select, *b.on, b.where or ""):
            if re.search(r"\(\s*select\b", unquoted(text), re.I):
                raise SpecError(f"{spec.name}: subqueries in a definition cannot be maintained: {text}")
    for a in spec.aggs:
        if a.fn not in (*ADDITIVE, *EXTREMA, "count_distinct"):
            raise SpecError(f"{spec.name}: {a.fn} is not an aggregate that can be maintained")
        if a.arg is None and a.fn != "count":
            raise SpecError(f"{spec.name}: {a.fn} needs an argument")
    if spec.aggs and not spec.aggregated:
        raise SpecError(f"{spec.name}: aggregates need group_keys, () for one group of all rows")
    return spec


def normalise(spec: ViewSpec) -> ViewSpec:
    """A spec whose key is known: the group keys of an aggregate are its key."""
    validate(spec)
    return replace(spec, key=spec.group_keys) if spec.aggregated and spec.group_keys else spec


def run_branch(branch: Branch, frames: Sequence[DataFrame], weight: str | None = None) -> DataFrame:
    """The branch over its inputs, given in order. weight names the counter column of inputs that have one: counters multiply."""
    out = frames[0].alias(branch.inputs[0][1])
    for (_, alias), df, on in zip(branch.inputs[1:], frames[1:], branch.on, strict=True):
        out = out.join(df.alias(alias), F.expr(on), "inner")
    if branch.where:
        out = out.where(branch.where)
    columns = []
    for s in branch.select:
        whole = s[:-2] if s.endswith(".*") else None
        df = next((f for (_, alias), f in zip(branch.inputs, frames, strict=True) if alias == whole), None)
        columns += [F.expr(s)] if df is None else [F.col(f"{whole}.`{c}`") for c in df.columns if c not in HIDDEN]
    if weight:
        own = [F.col(f"{alias}.{weight}") for (_, alias), df in zip(branch.inputs, frames, strict=True) if weight in df.columns]
        total = F.lit(1).cast("long")
        for w in own:
            total = total * w
        columns.append(total.alias(weight))
    return out.select(*columns)


def run_rows(spec: ViewSpec, inputs: Mapping[str, DataFrame], weight: str | None = None) -> DataFrame:
    """The branches' rows, before any grouping; a bag."""
    parts = [run_branch(b, [inputs[n] for n, _ in b.inputs], weight) for b in spec.branches]
    return union_all(parts, "dup")


def check_float(spec: ViewSpec, rows: DataFrame) -> None:
    """Sums of floating-point numbers do not cancel, so keeping them up to date drifts."""
    if spec.allow_float:
        return
    for a in spec.aggs:
        if a.fn in ("sum", "avg") and isinstance(rows.select(F.expr(a.arg).alias("x")).schema["x"].dataType, T.DoubleType | T.FloatType):
            raise SpecError(f"{spec.name}: {a.fn}({a.arg}) over floating point is not exact; cast to decimal, or set allow_float")


def stored_columns(spec: ViewSpec) -> list[str]:
    """Columns of a stored aggregate view: keys, additive and extreme values, hidden counters."""
    out = list(spec.group_keys or ())
    for a in spec.aggs:
        if a.fn == "avg":
            out += [SUM_OF + a.alias, NN + a.alias]
        elif a.fn == "sum":
            out += [a.alias, NN + a.alias]
        else:
            out.append(a.alias)
    return [*out, N]


def group(spec: ViewSpec, rows: DataFrame, weight: str | None = None, extrema: bool = True) -> DataFrame:
    """Stored form of the groups of rows; with a weight, each row stands for so many (below zero: taken away)."""
    check_float(spec, rows)
    w = F.col(weight) if weight else F.lit(1).cast("long")
    made = []
    for a in spec.aggs:
        x = F.expr(a.arg) if a.arg else None
        there = F.coalesce(F.sum(F.when(x.isNotNull(), w).otherwise(F.lit(0))), F.lit(0)).cast("long") if x is not None else None
        if a.fn in ("sum", "avg"):
            kind = a.kind or _sum_type(rows, a)
            total = F.coalesce(F.sum(x * w if weight else x), F.lit(0)).cast(kind)
            made += [total.alias(a.alias if a.fn == "sum" else SUM_OF + a.alias), there.alias(NN + a.alias)]
        elif a.fn == "count":
            made.append((there if x is not None else F.coalesce(F.sum(w), F.lit(0)).cast("long")).alias(a.alias))
        elif extrema:
            positive = F.when(w > 0, x) if weight else x
            made.append(getattr(F, a.fn)(positive).alias(a.alias))
        else:
            made.append(F.lit(None).cast(rows.select(x.alias("x")).schema["x"].dataType).alias(a.alias))
    return rows.groupBy(*spec.group_keys).agg(*made, F.coalesce(F.sum(w), F.lit(0)).cast("long").alias(N))


def _sum_type(rows: DataFrame, a: AggSpec) -> str:
    kind = rows.select(F.expr(a.arg).alias("x")).schema["x"].dataType
    if isinstance(kind, T.DecimalType):
        return f"decimal(38,{kind.scale})"
    return "double" if isinstance(kind, T.DoubleType | T.FloatType) else "bigint"


def public(spec: ViewSpec, stored: DataFrame) -> DataFrame:
    """What a reader of an aggregate view sees: averages as ratios, sums of nothing as null, no hidden column, HAVING applied."""
    out = [F.col(k) for k in spec.group_keys]
    for a in spec.aggs:
        if a.fn == "avg":
            out.append(F.try_divide(F.col(SUM_OF + a.alias).cast("double"), F.col(NN + a.alias).cast("double")).alias(a.alias))
        elif a.fn == "sum":
            out.append(F.when(F.col(NN + a.alias) > 0, F.col(a.alias)).alias(a.alias))
        else:
            out.append(F.col(a.alias))
    seen = stored.select(*out)
    return seen.where(spec.having) if spec.having else seen


def evaluate(spec: ViewSpec, inputs: Mapping[str, DataFrame]) -> DataFrame:
    """The stored form of the view, computed from its inputs."""
    weight = DUP if any(DUP in df.columns for df in inputs.values()) else None
    rows = run_rows(spec, inputs, weight)
    if spec.aggregated:
        return group(spec, rows, weight)
    if weight and spec.form == "cnt":
        return union_all([rows], "cnt")
    from ..operators.bag import in_form

    return in_form(rows, spec.form)


def with_sign(df: DataFrame) -> DataFrame:
    """A bag in either form as a signed bag of insertions."""
    if SGN in df.columns:
        return df
    return df.withColumnRenamed(DUP, SGN) if DUP in df.columns else df.withColumn(SGN, F.lit(1).cast("long"))
