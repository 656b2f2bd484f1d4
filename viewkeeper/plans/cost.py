"""Cost measures, the published cost constants, and an advisor that chooses methods from them."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

#: Published milliseconds per copy. Those of counted bags are per distinct row, so they are divided by the multiplicity.
DUP_DELETE, DUP_INSERT = 1.94, 0.57
CNT_DELETE, CNT_INSERT = 2.49, 4.48
#: Slopes on a log-log scale below which a method counts as insensitive, slightly or clearly sensitive.
BINS = (0.1, 0.4, 0.75)


def per_tuple_ms(form: str, side: str, m: float) -> float:
    """Cost of a copy of a delta's row by the published constants."""
    if form == "dup":
        return DUP_DELETE if side == "delete" else DUP_INSERT
    return (CNT_DELETE if side == "delete" else CNT_INSERT) / m


def per_tuple(seconds: float, tuples: int) -> float:
    """Measured milliseconds per tuple of a delta."""
    return 1000 * seconds / tuples if tuples else math.nan


def break_even(delete_share: float = 0.5) -> float:
    """Multiplicity above which counted bags are cheaper to install into, for a share of deletions in the delta."""
    d, i = delete_share, 1 - delete_share
    return (d * CNT_DELETE + i * CNT_INSERT) / (d * DUP_DELETE + i * DUP_INSERT)


def agg_ratio(groups: int, rows: int) -> float:
    return groups / rows if rows else math.nan


def slope(points: Sequence[tuple[float, float]]) -> float:
    """Least-squares exponent of cost against size."""
    xy = [(math.log(x), math.log(y)) for x, y in points if x > 0 and y > 0]
    if len(xy) < 2:
        return 0.0
    mx, my = sum(x for x, _ in xy) / len(xy), sum(y for _, y in xy) / len(xy)
    spread = sum((x - mx) ** 2 for x, _ in xy)
    return sum((x - mx) * (y - my) for x, y in xy) / spread if spread else 0.0


def sensitivity(points: Sequence[tuple[float, float]]) -> int:
    """0 (indifferent) to 3 (in proportion): how cost moves with a size."""
    e = slope(points)
    return sum(e >= b for b in BINS)


def touched_share(slices: int, keys: int) -> float:
    """Expected share of slices that so many evenly spread keys touch."""
    return 1 - (1 - 1 / slices) ** keys if slices else 0.0


@dataclass(frozen=True)
class Stats:
    """What the advisor knows of a view and its deltas."""

    view_rows: int
    delta_rows: int
    multiplicity: float = 1.0
    has_key: bool = False
    delete_share: float = 0.5
    fixed_size: bool = False
    feeds_views: bool = False
    must_not_lock: bool = False
    space_for_copy: bool = True
    minmax_with_deletes: bool = False
    slices: int = 16


@dataclass(frozen=True)
class Choice:
    form: str
    delete_how: str
    insert_how: str
    aggregate_how: str
    layout: str
    why: tuple[str, ...]


def advise(s: Stats) -> Choice:
    """Representation, install and aggregate method for a view."""
    why = []
    ratio = s.delta_rows / s.view_rows if s.view_rows else 1.0
    if s.has_key:
        form = "dup"
        why.append("a known key rules duplicates out, so copies need no counter")
    elif s.multiplicity < break_even(s.delete_share):
        form = "dup"
        why.append(f"multiplicity {s.multiplicity:.2f} is below the break-even of {break_even(s.delete_share):.2f}")
    else:
        form = "cnt"
        why.append(f"multiplicity {s.multiplicity:.2f} repays a counter")
    few = touched_share(s.slices, s.delta_rows) <= 0.3
    if form == "cnt":
        delete = "delta"
        insert = "delta" if ratio <= 0.01 else "setwise"
    else:
        delete = "keyed" if s.has_key and (few or ratio > 0.05) else "counted"
        insert = "append"
    why.append("the delta touches few slices" if few else "the delta touches most slices")
    if s.minmax_with_deletes:
        how = "recompute_groups"
        why.append("extrema cannot be kept under deletions without the base")
    elif s.feeds_views:
        how = "batch"
        why.append("views on top need the change of the stored rows")
    elif s.must_not_lock and s.space_for_copy:
        how = "overwrite"
        why.append("a second copy never makes readers wait")
    elif s.fixed_size:
        how = "batch"
        why.append("a view of fixed size is as cheap with any summary delta; batch has the shortest install")
    elif ratio < 0.02 and few:
        how = "tuplewise"
        why.append("large view, small local delta: work in proportion to the delta")
    elif ratio > 0.1:
        how = "overwrite"
        why.append("the delta is large against the view")
    else:
        how = "batch"
        why.append("between the extremes")
    layout = "bucketed" if how == "overwrite" else "sliced"
    return Choice(form, delete, insert, how, layout, tuple(why))
