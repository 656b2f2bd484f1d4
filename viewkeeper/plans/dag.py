"""Graphs of views: definition, first computation, propagation of deltas, and full refreshes."""

from __future__ import annotations

from collections.abc import Callable, Mapping
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..operators.bag import net
from . import summary
from .algebra import delta_of, signed_delta
from .delta import DeltaPair
from .spec import EXTREMA, SpecError, ViewSpec, evaluate, normalise, public, run_rows, validate


@dataclass
class ViewGraph:
    """Views by name. Base views read sources only and derived views other views only."""

    specs: dict[str, ViewSpec] = field(default_factory=dict)

    def add(self, spec: ViewSpec) -> ViewGraph:
        validate(spec)
        if spec.name in self.specs:
            raise SpecError(f"{spec.name} is defined twice")
        inside = [s for s in spec.sources if s in self.specs]
        if spec.kind == "base" and inside:
            raise SpecError(f"{spec.name} is a base view and cannot read the views {inside}")
        if spec.kind == "derived" and len(inside) < len(spec.sources):
            raise SpecError(f"{spec.name} is derived and can read views only, not {[s for s in spec.sources if s not in self.specs]}")
        self.specs[spec.name] = normalise(spec)
        return self

    def order(self) -> list[str]:
        """Every view after those it reads."""
        left, out = dict(self.specs), []
        while left:
            ready = [n for n, s in left.items() if not any(i in left for i in s.sources)]
            if not ready:
                raise SpecError(f"the views {sorted(left)} read each other")
            out += ready
            for n in ready:
                del left[n]
        return out

    def levels(self) -> list[list[str]]:
        """Views that can be kept at the same time."""
        depth: dict[str, int] = {}
        for n in self.order():
            depth[n] = 1 + max((depth[i] for i in self.specs[n].sources if i in depth), default=-1)
        return [[n for n in depth if depth[n] == d] for d in range(max(depth.values(), default=-1) + 1)]

    def parents(self, name: str) -> list[str]:
        return [n for n, s in self.specs.items() if name in s.sources]


def seen(spec: ViewSpec, stored: DataFrame) -> DataFrame:
    """What views on top read."""
    return public(spec, stored) if spec.aggregated else stored


#: Writes a named intermediate table and reads it again, so that several readers share one computation.
Cut = Callable[[str, DataFrame], DataFrame]


def _uncut(name: str, df: DataFrame) -> DataFrame:
    return df


def initialise(graph: ViewGraph, sources: Mapping[str, DataFrame], cut: Cut = _uncut) -> dict[str, DataFrame]:
    """The stored form of every view, from the sources."""
    state: dict[str, DataFrame] = {}
    visible = dict(sources)
    for n in graph.order():
        state[n] = evaluate(graph.specs[n], visible)
        if graph.parents(n):
            state[n] = cut(n, state[n])
        visible[n] = seen(graph.specs[n], state[n])
    return state


#: The periodic full refresh of every view, as a baseline.
recompute_all = initialise


def refresh(
    graph: ViewGraph,
    sources: Mapping[str, DataFrame],
    state: Mapping[str, DataFrame],
    deltas: Mapping[str, DeltaPair],
    how: str = "batch",
    minmax: str = "recompute_groups",
    cut: Cut = _uncut,
    stored_changes: dict[str, DeltaPair] | None = None,
) -> tuple[dict[str, DataFrame], dict[str, DeltaPair]]:
    """New stored forms, and the change of what readers see, of every view. sources are in their old state.

    A view that others read is kept by "batch", which yields the change of its rows; `how` is for the others. cut is applied to
    every change that is read more than once. stored_changes is filled with the change of each view's stored rows, where there is one."""
    both = lambda n, d: DeltaPair(cut(n, d.deletes), cut(n, d.inserts), d.form)
    old, new, changes = dict(sources), dict(sources), {n: with_net(d) for n, d in deltas.items()}
    for n, d in deltas.items():
        if n in sources:
            new[n] = d.apply_to(sources[n])
    after: dict[str, DataFrame] = {}
    given: dict[str, DeltaPair] = {}
    for n in graph.order():
        spec = graph.specs[n]
        old[n] = seen(spec, state[n])
        if not any(i in changes for i in spec.sources):
            after[n], new[n] = state[n], old[n]
            continue
        if not spec.aggregated:
            pair = both(n, delta_of(spec, old, new, given | dict(deltas)))
            own = pair.to("cnt") if spec.form == "cnt" else pair
            after[n] = own.apply_to(state[n])
        else:
            rows = signed_delta(spec, old, new, changes)
            extreme = any(a.fn in EXTREMA for a in spec.aggs)
            if extreme:
                after[n] = summary.maintain(spec, state[n], rows, minmax=minmax, base_rows=run_rows(spec, new))
                after[n] = cut(n, after[n])
                own = both(n, summary.diff_versions(state[n], after[n]))
                pair = DeltaPair(seen(spec, own.deletes), seen(spec, own.inserts))
            elif graph.parents(n) or how == "batch":
                own = both(n, summary.batch_deltas(spec, state[n], cut(n, summary.summary_delta(spec, rows))))
                after[n] = summary.install_batch(spec, state[n], own)
                pair = DeltaPair(seen(spec, own.deletes), seen(spec, own.inserts))
            else:
                after[n], pair, own = summary.maintain(spec, state[n], rows, how), None, None
        if stored_changes is not None and own is not None:
            stored_changes[n] = own
        new[n] = seen(spec, after[n])
        if pair is not None:
            given[n] = pair
            changes[n] = with_net(pair)
    return after, given


def with_net(pair: DeltaPair) -> DataFrame:
    """The pair as one signed bag in which what is on both sides has cancelled."""
    return net(pair.signed())


def stored_refresh(graph: ViewGraph, store, sources: Mapping[str, DataFrame], deltas: Mapping[str, DeltaPair], how: str = "batch", epoch: int | None = None, plan: str = "auto") -> dict:
    """Refresh views kept in a store, level by level, and commit all of them to readers at once: reports by view.

    Views start from the versions that the last graph commit names, whatever was committed since: a refresh that failed on
    its way left versions that no graph names. Its retry computes every change again from the same states, takes the versions of views that
    it had finished in this epoch as they are, and does the others. An epoch that is committed changes nothing. Each view's change goes
    into the slices that it touches; only ways that yield no change of stored rows write a view whole."""
    pinned = store.graph()
    done = store.graph_epoch()
    if epoch is not None and done is not None and epoch <= done:
        return {}
    start = {n: pinned[n] if n in pinned else _last_before(store, n, epoch) for n in graph.specs}
    if not pinned:
        store.commit_graph(start, None if epoch is None else epoch - 1)
    state = {n: store.read(n, v) for n, v in start.items()}
    changes: dict[str, DeltaPair] = {}
    after, _ = refresh(graph, sources, state, deltas, how, cut=store.staged, stored_changes=changes)

    def install(n: str):
        spec = graph.specs[n]
        since = start[n]
        if n not in changes:
            return store.replace(n, after[n], epoch=epoch, since=since)
        if spec.aggregated:
            return store.install_rows(spec, changes[n], epoch, plan, since)
        if store.manifest(n, since).kind != "sliced":
            return store.replace(n, after[n], epoch=epoch, since=since)
        return store.install(n, changes[n], plan=plan, epoch=epoch, since=since)

    reports, ends = {}, dict(start)
    for level in graph.levels():
        due = [n for n in level if after[n] is not state[n]]
        finished = [n for n in due if epoch is not None and store.versions(n)[-1] > start[n] and store.manifest(n).epoch == epoch]
        left = [n for n in due if n not in finished]
        if left:
            with ThreadPoolExecutor(min(4, len(left))) as pool:  # views of a level do not read each other
                reports |= zip(left, pool.map(install, left), strict=True)
        ends |= {n: store.versions(n)[-1] for n in due}
    store.commit_graph(ends, epoch)
    return reports


def _last_before(store, name: str, epoch: int | None) -> int:
    """The last version that no try of this epoch has made."""
    versions = store.versions(name)
    return next((v for v in reversed(versions) if epoch is None or store.manifest(name, v).epoch < epoch), versions[0])
