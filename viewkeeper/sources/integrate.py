"""Integrator: source deltas into consistent deltas of base views.

Sources are read at pinned versions, the old state and the new, so a join's delta needs no compensation for
changes that arrive meanwhile."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame

from ..plans.algebra import delta_of
from ..plans.dag import ViewGraph
from ..plans.delta import DeltaPair


def base_deltas(graph: ViewGraph, old: Mapping[str, DataFrame], deltas: Mapping[str, DeltaPair], new: Mapping[str, DataFrame] | None = None) -> dict[str, DeltaPair]:
    """The change of every base view that reads a changed source."""
    after = dict(old) | {n: d.apply_to(old[n]) for n, d in deltas.items() if n in old}
    after |= dict(new or {})
    found = {}
    for name in graph.order():
        spec = graph.specs[name]
        if spec.kind == "base" and (pair := delta_of(spec, old, after, deltas)) is not None:
            found[name] = pair
    return found
