"""Deltas of select-join views from the deltas of their inputs.

For a join of n inputs the new state less the old is a sum of n terms: in the i-th the i-th input is
its delta, the inputs before it are in their new state and those behind it in their old. Inputs
without a delta give no term. Two occurrences of one view are two inputs. Copies multiply and deletions count below zero.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.matching import SGN
from ..operators.bag import net, union_all
from .delta import DeltaPair
from .spec import Branch, ViewSpec, run_branch, validate, with_sign


def delta_of_branch(branch: Branch, old: Mapping[str, DataFrame], new: Mapping[str, DataFrame], deltas: Mapping[str, DataFrame], broadcast: bool = False) -> DataFrame | None:
    """The signed change of the branch's rows; None if none of its inputs changed. broadcast: only for deltas of a checked size."""
    terms = []
    for i, (name, _) in enumerate(branch.inputs):
        if name not in deltas:
            continue
        frames = []
        for j, (other, _) in enumerate(branch.inputs):
            if j == i:
                frames.append(F.broadcast(deltas[name]) if broadcast and len(branch.inputs) > 1 else deltas[name])
            else:
                state = new if j < i else old
                frames.append(with_sign(state[other]) if other in state else None)
        if any(f is None for f in frames):
            raise KeyError(f"the states of {[n for n, _ in branch.inputs]} are needed")
        terms.append(run_branch(branch, frames, SGN))
    return union_all(terms, "dup") if terms else None


def signed_delta(spec: ViewSpec, old: Mapping[str, DataFrame], new: Mapping[str, DataFrame], deltas: Mapping[str, DataFrame], broadcast: bool = False) -> DataFrame | None:
    """The signed change of the view's rows before grouping. deltas: signed bags by input name."""
    validate(spec)
    parts = [d for b in spec.branches if (d := delta_of_branch(b, old, new, deltas, broadcast)) is not None]
    return union_all(parts, "dup") if parts else None


def delta_of(spec: ViewSpec, old: Mapping[str, DataFrame], new: Mapping[str, DataFrame], deltas: Mapping[str, DeltaPair], broadcast: bool = False) -> DeltaPair | None:
    """The change of a view without grouping, as deletions and insertions that do not cancel."""
    if spec.aggregated:
        raise ValueError(f"{spec.name} is an aggregate; see summary.summary_delta")
    found = signed_delta(spec, old, new, {n: d.signed() for n, d in deltas.items()}, broadcast)
    return None if found is None else DeltaPair.from_signed(net(found), spec.form)
