"""Deltas and views of a whole graph: which edge each is computed along, in what order, and what is kept meanwhile."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from tallykeep.functions.augment import present, stored
from tallykeep.operators import baselines, changes
from tallykeep.operators.delta import MERGE, compose, derive_delta, merges
from tallykeep.operators.fold import Base, as_rows, choose_mode, determined, fold
from tallykeep.plans.lattice import Edge, ViewGraph, roll
from tallykeep.sources.store import ViewStore
from tallykeep.spec import AggView, ChangeBatch, StarSchema, Stored


def saved(path: str) -> Callable[[str, DataFrame], DataFrame]:
    """A function that writes a frame under path and reads it back."""

    def save(name: str, df: DataFrame) -> DataFrame:
        where = f"{path}/{name}-{uuid.uuid4().hex}"
        df.write.parquet(where)
        return df.sparkSession.read.schema(df.schema).parquet(where)

    return save


def counting(columns: list[str]) -> list[Column]:
    return [F.count(F.lit(1)).alias("n_rows"), *[F.approx_count_distinct(c).alias(c) for c in columns]]


def distinct_counts(rows: DataFrame, columns: list[str]) -> dict[str, int]:
    """Approximate numbers of values, in one pass."""
    return rows.agg(*counting(columns)).first().asDict()


def estimated(view: AggView, ndv: dict[str, int], schema: StarSchema | None = None) -> int:
    """Groups of a view, or of its delta: no more than rows or than combinations of keys, those left out that other keys determine."""
    keys: list[str] = []
    for k in view.keys:
        others = [x for x in view.keys if x != k and (x in keys or view.keys.index(x) > view.keys.index(k))]
        if schema is None or k not in schema.closure(others):
            keys.append(k)
    n = 1
    for k in keys:
        n = min(ndv["n_rows"], n * max(1, ndv.get(k, ndv["n_rows"])))
    return n


def sized(graph: ViewGraph, tops: dict[str, dict[str, int]]) -> tuple[dict[str, int], dict[str, int]]:
    """(estimated rows of every view of the graph, or of its delta; rows of the dimensions), from the numbers of rows and values of each top and of the dimensions, which are counted once for a graph."""
    ndv: dict[str, int] = {"n_rows": 0}
    dim_rows = {}
    for n, d in graph.schema.dims.items():
        if n not in graph.counted:
            graph.counted[n] = distinct_counts(d.df, list(d.attributes))
        got = dict(graph.counted[n])
        dim_rows[n] = got.pop("n_rows")
        ndv |= got
    for counts in tops.values():
        ndv["n_rows"] = max(ndv["n_rows"], counts["n_rows"])
        ndv |= {k: min(v, ndv.get(k, v)) for k, v in counts.items() if k != "n_rows"}
    sizes: dict[str, int] = {}
    for n in graph.order():
        sizes[n] = min([estimated(graph.views[n], ndv, graph.schema), *(sizes[e.parent] for e in graph.parents(n))])
    return sizes, dim_rows


def choose_parents(graph: ViewGraph, sizes: dict[str, int], n_source: int, dim_rows: dict[str, int] | None = None) -> dict[str, Edge | None]:
    """For each view the edge with the least rows to read, a join counting the rows that are joined again; None: from the source (fact or signed rows)."""
    dim_rows = dim_rows or {}

    def cost(e: Edge) -> float:
        joins = len(e.dims) + len(e.levels)
        return sizes[e.parent] * (1 + 0.5 * joins) + sum(dim_rows.get(n, 0) for n in e.dims)

    out: dict[str, Edge | None] = {}
    for name in graph.order():
        best = min(graph.parents(name), key=lambda e: (cost(e), e.parent), default=None)
        out[name] = best if best is not None and cost(best) <= n_source * (1 + 0.5 * len(graph.views[name].dims)) + sum(dim_rows.get(n, 0) for n in graph.views[name].dims) else None
    return out


def evaluated(graph: ViewGraph, top: Callable[[AggView], DataFrame], down: Callable[[DataFrame, Edge, AggView, AggView], DataFrame], parents: dict[str, Edge | None] | None, n_source: int | None, save: Callable[[str, DataFrame], DataFrame] | None, all_saved: bool) -> dict[str, DataFrame]:
    """Every view, or delta, of a graph along one edge each.

    Without given parents the tops come first; their sizes then decide the parents of the others. What several are
    computed from is saved before they are (with all_saved everything is), so nothing is computed twice; what can be
    saved at once is submitted together. Without save everything stays a plan.
    """
    out: dict[str, DataFrame] = {}
    if parents is None:
        tops, counts = graph.tops(), {}
        for name in tops:
            rows = top(graph.views[name])
            if save and (all_saved or graph.children(name)):
                seen = Observation(f"{name}-{uuid.uuid4().hex}")  # counted while it is written
                out[name] = save(name, rows.observe(seen, *counting(list(graph.views[name].keys))))
                counts[name] = seen.get
            else:
                out[name] = rows
        if counts and len(tops) < len(graph.views):
            sizes, dim_rows = sized(graph, counts)
            parents = choose_parents(graph, sizes, n_source or max(sizes.values()) * 4, dim_rows)
        else:  # nothing is there to be measured: the edge with the fewest joins, from the view that comes last
            order = graph.order()
            parents = {n: min(graph.parents(n), key=lambda e: (len(e.dims) + len(e.levels), -order.index(e.parent)), default=None) for n in order}
    users = {n: sum(1 for e in parents.values() if e is not None and e.parent == n) for n in graph.views}
    todo = [n for n in graph.order() if n not in out]
    while todo:
        ready = [n for n in todo if parents[n] is None or parents[n].parent in out]
        rows = {n: top(graph.views[n]) if parents[n] is None else down(out[parents[n].parent], parents[n], graph.views[parents[n].parent], graph.views[n]) for n in ready}
        store = [n for n in ready if save and (all_saved or users[n] > 1)]
        out |= rows | at_once({n: partial(save, n, rows[n]) for n in store})
        todo = [n for n in todo if n not in rows]
    return {n: out[n] for n in graph.order()}


def at_once(work: dict[str, Callable[[], object]]) -> dict:
    """What each of these gives; up to four run at a time, so that the jobs of one fill what those of another leave free."""
    with ThreadPoolExecutor(max(1, min(4, len(work)))) as pool:
        return dict(zip(work, pool.map(lambda do: do(), work.values())))


def each_saved(rows: dict[str, DataFrame], save: Callable[[str, DataFrame], DataFrame] | None) -> dict[str, DataFrame]:
    return at_once({n: partial(save, n, df) for n, df in rows.items()}) if save else rows


def propagate_all(graph: ViewGraph, batch: ChangeBatch, parents: dict[str, Edge | None] | None = None, reuse: bool = True, path: str | None = None, save: Callable[[str, DataFrame], DataFrame] | None = None) -> dict[str, DataFrame]:
    """The net delta of every view: along one edge each, or with reuse False all from the batch. Deltas with several children are written under path; with save all are saved by it."""
    if not reuse:
        return each_saved({n: derive_delta(v, batch, graph.schema) for n, v in graph.views.items()}, save)
    return evaluated(graph, lambda v: derive_delta(v, batch, graph.schema), lambda rows, e, p, c: roll(rows, e, p, c, graph.schema, delta=True), parents, None, save or (saved(f"{path}/deltas") if path else None), save is not None)


def refresh_all(graph: ViewGraph, old: dict[str, DataFrame], deltas: dict[str, DataFrame], batch: ChangeBatch, base: Base, save: Callable[[str, DataFrame], DataFrame] | None = None, scratch: str | None = None) -> dict[str, DataFrame]:
    """All views after the batch; groups are recomputed from a finer view that is refreshed already where there is one, else from the base. With save all are saved by it, several at once."""

    def one(n: str, done: dict[str, DataFrame], source: Edge | None) -> DataFrame:
        rows = fold(graph.views[n], old[n], deltas[n], batch, base_of(graph, done, source, base), scratch)
        return save(n, rows) if save else rows

    return in_waves(repair_edges(graph, batch), one)


def in_waves(sources: dict[str, Edge | None], one: Callable[[str, dict, Edge | None], object]) -> dict:
    """one(view, what is done so far, its edge) of every view; a view only waits for the parent that it is repaired from."""
    out: dict = {}
    while todo := [n for n in sources if n not in out]:
        ready = [n for n in todo if sources[n] is None or sources[n].parent in out]
        out |= at_once({n: partial(one, n, dict(out), sources[n]) for n in ready})
    return {n: out[n] for n in sources}


@dataclass(frozen=True)
class Refreshed:
    """A finer view after the batch, as what groups of a view are recomputed from."""

    rows: DataFrame
    edge: Edge
    parent: AggView
    schema: StarSchema

    def stored(self, view: AggView, groups: DataFrame) -> DataFrame:
        return roll(self.rows, self.edge, self.parent, view, self.schema, groups=groups)


def repair_edges(graph: ViewGraph, batch: ChangeBatch) -> dict[str, Edge | None]:
    """For each view whose groups may have to be recomputed the edge from the finer view with the fewest joins, which is smaller than the fact; None for others."""
    order = graph.order()
    lossy = lambda v: not batch.insert_only and any(c.kind in ("min", "max") and not determined(c, v) for c in stored(v))
    return {n: min(graph.parents(n), key=lambda e: (len(e.dims) + len(e.levels), -order.index(e.parent)), default=None) if lossy(graph.views[n]) else None for n in order}


def base_of(graph: ViewGraph, done: dict[str, DataFrame], source: Edge | None, base: Base) -> Base | Refreshed:
    return base if source is None else Refreshed(done[source.parent], source, graph.views[source.parent], graph.schema)


def rematerialize(graph: ViewGraph, fact: DataFrame, parents: dict[str, Edge | None] | None = None, reuse: bool = True, path: str | None = None, save: Callable[[str, DataFrame], DataFrame] | None = None) -> dict[str, DataFrame]:
    """All views anew: along the graph, or with reuse False each from the fact. Views with several children are written under path; with save all are saved by it."""
    if not reuse:
        return each_saved({n: baselines.materialize(v, fact, graph.schema) for n, v in graph.views.items()}, save)
    return evaluated(graph, lambda v: baselines.materialize(v, fact, graph.schema), lambda rows, e, p, c: roll(rows, e, p, c, graph.schema), parents, None, save or (saved(f"{path}/views") if path else None), save is not None)


def together(rows: DataFrame, views: list[AggView], delta: bool = False) -> dict[str, DataFrame]:
    """Views of one graph with the same measures and without joins, from one parent's rows in one scan, by grouping sets.

    rows are the parent's stored rows or its delta. Rows are multiplied by the number of views before they are
    aggregated, so this is for small deltas, where one job saves more than that costs.
    """
    prefix = "d_" if delta else ""
    columns = stored(views[0])
    keys = list(dict.fromkeys(k for v in views for k in v.keys))
    merged = merges(columns, "d_", "d_") if delta else [MERGE[c.kind](c.name).alias(c.name) for c in columns]
    sets = [[F.col(k) for k in v.keys] for v in views]
    every = rows.groupingSets(sets, *[F.col(k) for k in keys]).agg(F.grouping_id().alias("_set"), *merged)
    names = [c for c in every.columns if c.startswith("d_")] if prefix else [c.name for c in columns]
    mask = lambda v: sum(1 << (len(keys) - 1 - i) for i, k in enumerate(keys) if k not in v.keys)
    return {v.name: every.filter(F.col("_set") == mask(v)).select(*v.keys, *names) for v in views}


def chain(rows: DataFrame, keys: list[str], measures: list[Stored]) -> DataFrame:
    """All prefixes of the keys at once, as a rollup shares one sort order; level counts the keys left out."""
    merged = [MERGE[c.kind](c.name).alias(c.name) for c in measures]
    return rows.rollup(*keys).agg(F.grouping_id().alias("level"), *merged)


def edge_stats(graph: ViewGraph, sizes: dict[str, int]) -> list[tuple[str, str, int, int, int]]:
    """(parent, child, rows that go into the join, joins, columns of the parent's rows) for each edge."""
    return [(e.parent, e.child, sizes[e.parent], len(e.dims) + len(e.levels), len(graph.views[e.parent].keys) + len(stored(graph.views[e.parent]))) for e in graph.edges.values()]


def answer(view: AggView, graph: ViewGraph, stored_views: dict[str, DataFrame], sizes: dict[str, int] | None = None) -> DataFrame:
    """A query, presented, from the smallest stored view that it derives from."""
    from tallykeep.plans.lattice import derives

    found = [(e, p) for p in graph.views.values() if (e := derives(view, p, graph.schema))]
    if not found:
        raise ValueError(f"{view.name} derives from no view of the graph")
    edge, parent = min(found, key=lambda x: ((sizes or {}).get(x[1].name, 0), len(x[0].dims), -graph.order().index(x[1].name)))
    return present(view, roll(stored_views[parent.name], edge, parent, view, graph.schema))


def suggest_views(graph: ViewGraph, sizes: dict[str, int], budget: int, n_source: int) -> list[str]:
    """Views to store within a budget of rows, greedily by rows saved for each row stored; every view is asked for equally often."""
    chosen: list[str] = []
    reads = {n: n_source for n in graph.views}
    below = {n: {n} | {c for (p, c) in graph.edges if p == n} for n in graph.views}
    while True:
        free = budget - sum(sizes[n] for n in chosen)
        gain = {n: sum(max(0, reads[c] - sizes[n]) for c in below[n]) / max(1, sizes[n]) for n in graph.views if n not in chosen and sizes[n] <= free}
        best = max(gain, key=lambda n: (gain[n], n), default=None)
        if best is None or gain[best] <= 0:
            return chosen
        chosen.append(best)
        for c in below[best]:
            reads[c] = min(reads[c], sizes[best])


@dataclass
class DeltaSet:
    deltas: dict[str, DataFrame]
    batch: ChangeBatch
    batch_ids: list[str] = field(default_factory=list)


def collected(graph: ViewGraph, sets: list[DeltaSet]) -> DeltaSet:
    """One set of deltas of several batches, one after the other; each view is then folded once. Only what holds for all batches holds for it."""
    if len(sets) == 1:
        return sets[0]
    deltas = {n: reduce(lambda a, b, v=v: compose(a, b, v), (s.deltas[n] for s in sets)) for n, v in graph.views.items()}
    dele = next((s.batch.dele for s in sets if s.batch.dele is not None), None)
    new = set.intersection(*(set(s.batch.new_keys) for s in sets))
    ids = [i for s in sets for i in s.batch_ids]
    return DeltaSet(deltas, ChangeBatch(None, dele, "+".join(ids), False, tuple(sorted(new))), ids)


@dataclass
class Maintainer:
    """Views in a store, kept up in two phases: propagate outside the time in which the views are closed to readers, refresh inside.

    Batches may wait: collect propagates one and keeps its deltas, refresh_waiting folds all of them at once. reuse
    False derives every delta from the batch and every view from the fact, for comparison.
    """

    graph: ViewGraph
    store: ViewStore
    reuse: bool = True
    waiting: list[DeltaSet] = field(default_factory=list)

    def load(self, fact: DataFrame) -> None:
        """A view is stored before others are computed from it, so the fact is read once for each top."""
        made: dict[str, dict] = {}

        def save(name: str, rows: DataFrame) -> DataFrame:
            made[name] = self.store.whole(name, rows, self.graph.views[name].keys)
            return self.store.rows_of(made[name])

        rematerialize(self.graph, fact, reuse=self.reuse, save=save)
        self.store.publish(made, "load")

    def propagate(self, batch: ChangeBatch) -> DeltaSet:
        """A delta is stored before others are computed from it, so the batch is read once for each top."""
        deltas = propagate_all(self.graph, batch, reuse=self.reuse, save=lambda n, d: self.store.save_delta(n, batch.batch_id, d))
        return DeltaSet(deltas, batch, [batch.batch_id])

    def collect(self, batch: ChangeBatch) -> None:
        self.waiting.append(self.propagate(batch))

    def refresh_waiting(self, base: Base) -> int:
        """base: the fact after all batches that wait."""
        version = self.refresh(collected(self.graph, self.waiting), base) if self.waiting else self.store.manifest()["version"]
        self.waiting = []
        return version

    def refresh(self, found: DeltaSet, base: Base) -> int:
        """All views fold, several at once, and are published as one version. A view with extremes waits for the finer view that it is repaired from. Views whose batch has only new groups get files added."""
        old = self.store.manifest()
        if set(found.batch_ids) <= set(old["batches"]):
            return old["version"]

        def one(n: str, done: dict[str, dict], source: Edge | None) -> dict:
            view = self.graph.views[n]
            if choose_mode(view, found.batch)["mode"] == "append":
                return self.store.added(n, as_rows(view, found.deltas[n]), view.keys, old)
            after = {p: self.store.rows_of(made) for p, made in done.items() if source is not None and p == source.parent}
            return self.store.fold_touched(view, found.deltas[n], found.batch, base_of(self.graph, after, source, base), old)

        new = in_waves(repair_edges(self.graph, found.batch), one)
        version = self.store.publish(new, found.batch_ids)
        self.store.clear_scratch()
        return version

    def view(self, name: str) -> DataFrame:
        return present(self.graph.views[name], self.store.read(name))

    def recompute(self, fact: DataFrame) -> dict[str, DataFrame]:
        return rematerialize(self.graph, fact, reuse=self.reuse, path=f"{self.store.root}/scratch")


def apply_all(graph: ViewGraph, fact: DataFrame, batch: ChangeBatch, path: str | None = None) -> dict[str, DataFrame]:
    """Load, propagate and refresh in one go, without a store: stored rows of every view after the batch. What several are computed from is written under path."""
    old = rematerialize(graph, fact, path=path)
    new = changes.apply_bag(fact, batch.ins, batch.dele)
    return refresh_all(graph, old, propagate_all(graph, batch, path=path), batch, Base(new, graph.schema))
