"""The graph in which one view, and in the same way its net delta, is derived from another."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from itertools import combinations, product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.functions.augment import parts_of, stored
from tallykeep.operators.changes import needed
from tallykeep.operators.delta import MERGE, merges
from tallykeep.operators.fold import semi
from tallykeep.spec import AggView, Hierarchy, Measure, StarSchema, Stored, columns_in


@dataclass(frozen=True)
class Edge:
    """child can be computed from parent after joining dims on their keys, and levels: (level of the parent, attributes it determines) of a dimension."""

    parent: str
    child: str
    dims: tuple[str, ...] = ()
    levels: tuple[tuple[str, str, tuple[str, ...]], ...] = ()

    @property
    def label(self) -> str:
        return "+".join([*self.dims, *(f"{d}:{level}" for d, level, _ in self.levels)])


def reachable(parent: AggView, schema: StarSchema) -> tuple[dict[str, str], dict[str, tuple[str, str]]]:
    """Attributes from dimensions whose key the parent has, and attributes that a level among the parent's keys determines."""
    by_key = {a: n for n, d in schema.dims.items() if d.key in parent.keys for a in d.attributes if a != d.key}
    by_level = {}
    for n, d in schema.dims.items():
        for level in d.hierarchy.levels if d.hierarchy else ():
            if level in parent.keys and level != d.key:
                for a in d.hierarchy.above(level) - {level}:
                    by_level.setdefault(a, (n, level))
    return by_key, by_level


def functions_of(view: AggView) -> set[tuple[str, str | None]]:
    return {(c.kind, c.expr) for c in stored(view)}


def derives(child: AggView, parent: AggView, schema: StarSchema) -> Edge | None:
    """The edge from parent to child, or None.

    Every key of the child must be a key of the parent, an attribute of a dimension whose key the parent has, one that
    a level among the parent's keys determines, or derived from such columns; every measure must be stored in the parent, or have an argument
    over such columns. Selections must be the same.
    """
    if child.name == parent.name or child.where != parent.where:
        return None
    by_key, by_level = reachable(parent, schema)
    dims, levels = set(), {}
    at_hand = {*parent.keys, *by_key, *by_level}

    def use(column: str) -> bool:
        if column in parent.keys:
            return True
        if column in by_level:  # no join with a whole dimension where a level will do
            n, level = by_level[column]
            levels.setdefault((n, level), set()).add(column)
            return True
        if column in by_key:
            dims.add(by_key[column])
            return True
        return False

    def use_key(k: str) -> bool:
        if k in parent.keys or k not in child.derived:
            return use(k)
        return all(map(use, sorted(columns_in(child.derived[k]) & (at_hand | needed(parent)))))

    if not all(map(use_key, child.keys)):
        return None
    have = functions_of(parent)
    for c in stored(child):
        if c.kind == "count_star" or (c.kind, c.expr) in have:
            continue
        if c.kind == "bit_xor":
            return None
        read = columns_in(c.expr) & (at_hand | needed(child))
        if not read or not read <= at_hand or not all(map(use, sorted(read))):
            return None
    return Edge(parent.name, child.name, tuple(sorted(dims)), tuple(sorted((n, level, tuple(sorted(a))) for (n, level), a in levels.items())))


def over_group(c: Stored, parent: AggView, prefix: str) -> Column:
    """A child's column from a parent's rows, before they are aggregated: stored parts as they are, arguments over keys by the rows they stand for."""
    have = {(x.kind, x.expr): x.name for x in stored(parent)}
    if (c.kind, c.expr) in have:
        return F.col(prefix + have[(c.kind, c.expr)])
    rows, value = F.col(f"{prefix}n_rows"), F.expr(c.expr) if c.expr else None
    if c.kind == "count":
        return F.when(value.isNull(), 0).otherwise(rows)
    return value * rows if c.kind == "sum" else value


def joined(rows: DataFrame, edge: Edge, child: AggView, schema: StarSchema) -> DataFrame:
    wanted = needed(child)
    for n in edge.dims:
        dim = schema.dims[n]
        rows = rows.join(dim.df.select(dim.key, *[a for a in dim.attributes if a in wanted and a not in rows.columns]), dim.key)
    for n, level, attributes in edge.levels:
        rows = rows.join(schema.dims[n].df.select(level, *[a for a in attributes if a not in rows.columns]).distinct(), level)
    return rows.withColumns({k: F.expr(e) for k, e in child.derived.items() if k not in rows.columns})


def roll(rows: DataFrame, edge: Edge, parent: AggView, child: AggView, schema: StarSchema, delta: bool = False, groups: DataFrame | None = None) -> DataFrame:
    """The child's stored rows, or with delta its net delta, from the parent's; with groups only these of the child."""
    prefix = "d_" if delta else ""
    wide = joined(rows, edge, child, schema)
    if groups is not None:
        wide = semi(wide, groups, child.keys)
    columns = stored(child)
    made = [over_group(c, parent, prefix).alias(f"x_{c.name}") for c in columns]
    if not delta:
        return wide.select(*child.keys, *made).groupBy(*child.keys).agg(*[MERGE[c.kind](f"x_{c.name}").alias(c.name) for c in columns])
    have = {(x.kind, x.expr): x.name for x in stored(parent)}
    made.append(F.col("d_dels").alias("x_dels"))
    for c in columns:
        if c.kind in ("min", "max"):
            own = have.get((c.kind, c.expr))
            made.append((F.col(f"d_del_{own}") if own else F.when(F.col("d_dels") > 0, F.expr(c.expr))).alias(f"x_del_{c.name}"))
    return wide.select(*child.keys, *made).groupBy(*child.keys).agg(*merges(columns, "x_", "d_"))


@dataclass
class ViewGraph:
    """Views and all edges between them."""

    schema: StarSchema
    views: dict[str, AggView] = field(default_factory=dict)
    edges: dict[tuple[str, str], Edge] = field(default_factory=dict)
    #: Numbers of rows and values of dimensions that were counted.
    counted: dict[str, dict[str, int]] = field(default_factory=dict)

    @classmethod
    def build(cls, views: list[AggView], schema: StarSchema) -> "ViewGraph":
        graph = cls(schema, {v.name: v.validate() for v in views})
        for a in views:
            for b in views:
                edge = derives(b, a, schema)
                # of views that derive from each other the first is the parent
                if edge and (a.name, b.name) not in graph.edges and (b.name, a.name) not in graph.edges:
                    graph.edges[(a.name, b.name)] = edge
        return graph

    def parents(self, name: str) -> list[Edge]:
        return [e for (_, c), e in self.edges.items() if c == name]

    def children(self, name: str) -> list[Edge]:
        return [e for (p, _), e in self.edges.items() if p == name]

    def tops(self) -> list[str]:
        return [n for n in self.views if not self.parents(n)]

    def order(self) -> list[str]:
        """Parents before children."""
        out: list[str] = []
        while len(out) < len(self.views):
            out += [n for n in self.views if n not in out and all(e.parent in out for e in self.parents(n))]
        return out

    def direct(self) -> list[Edge]:
        """Edges that no longer path replaces."""
        return [e for (p, c), e in self.edges.items() if not any((p, m) in self.edges and (m, c) in self.edges for m in self.views)]

    def drop(self, name: str) -> "ViewGraph":
        """Without a view: its parents lead to its children where the child can still be derived."""
        views = {n: v for n, v in self.views.items() if n != name}
        edges = {k: e for k, e in self.edges.items() if name not in k}
        for up in self.parents(name):
            for down in self.children(name):
                if (up.parent, down.child) not in edges and (edge := derives(views[down.child], views[up.parent], self.schema)):
                    edges[(up.parent, down.child)] = edge
        return ViewGraph(self.schema, views, edges, self.counted)


def delta_graph(graph: ViewGraph) -> ViewGraph:
    """Net deltas derive from each other exactly as their views do."""
    return graph


def cube_views(keys: tuple[str, ...], measures: tuple[Measure, ...], prefix: str = "cube") -> list[AggView]:
    """All subsets of the keys with the same measures, the largest first."""
    return [AggView("_".join([prefix, *(ks or ("none",))]), ks, measures) for n in range(len(keys), -1, -1) for ks in combinations(keys, n)]


def product_views(axes: list[list[tuple[str | None, tuple[str, ...]]]], measures: tuple[Measure, ...]) -> list[AggView]:
    """One view for each choice of a level (or None) on each axis; an axis lists (level, dimensions it needs)."""
    out = []
    for choice in product(*axes):
        keys = tuple(k for k, _ in choice if k)
        out.append(AggView("/".join(k or "none" for k, _ in choice), keys, measures, tuple(dict.fromkeys(d for _, ds in choice for d in ds))))
    return out


@dataclass(frozen=True)
class Axis:
    """One side of a product of lattices: levels from a hierarchy, the dimension that has the coarser ones, and the edges between them."""

    levels: tuple[str, ...]
    edges: tuple[tuple[str, str], ...]
    dim: str | None = None
    finest: str | None = None

    @classmethod
    def of(cls, hierarchy: Hierarchy, dim: str | None = None, levels: tuple[str, ...] | None = None) -> "Axis":
        chosen = tuple(x for x in hierarchy.levels if levels is None or x in levels)
        return cls((*chosen, "none"), tuple(hierarchy.lattice(chosen)), dim, hierarchy.levels[0])

    def needs(self, level: str) -> tuple[str, ...]:
        return () if level in ("none", self.finest) or self.dim is None else (self.dim,)


def product_views(axes: list[Axis], measures: tuple[Measure, ...]) -> list[AggView]:
    """One view for each choice of a level, or none, on each axis."""
    out = []
    for choice in product(*(axis.levels for axis in axes)):
        dims = tuple(dict.fromkeys(d for axis, level in zip(axes, choice) for d in axis.needs(level)))
        out.append(AggView("/".join(choice), tuple(k for k in choice if k != "none"), measures, dims))
    return out


def product_edges(axes: list[Axis]) -> list[tuple[str, str]]:
    """Direct edges of the product of the axes' lattices, which may be partial orders: one axis goes down by one edge."""
    nodes = list(product(*(axis.levels for axis in axes)))
    return [("/".join(n), "/".join((*n[:i], down, *n[i + 1 :]))) for n in nodes for i, axis in enumerate(axes) for up, down in axis.edges if up == n[i]]


def make_friendly(views: list[AggView], schema: StarSchema) -> list[AggView]:
    """Views that derive from each other wherever their groups allow: keys are completed by all attributes that they determine, and all get the same measures.

    Groups stay the same, as only determined keys are added. Measures over columns that a view has as keys stay usable.
    """
    measures: dict[tuple, Measure] = {}
    for v in views:
        for m in v.measures:
            measures.setdefault((m.fn, m.expr, m.second), m)
    everything = tuple(measures.values())
    dims = tuple(dict.fromkeys(d for v in views for d in v.dims))
    out = []
    for v in views:
        closed = schema.closure(v.keys)
        known = set().union(*(needed(x) for x in views), *(schema.dims[d].attributes for d in dims))
        more = sorted((closed & known) - set(v.keys) - {m.alias for m in everything})
        out.append(replace(v, keys=(*v.keys, *more), measures=everything, dims=dims))
    return out


def push_down(views: list[AggView], schema: StarSchema, rows: dict[str, int] | None = None, rejoin_cost: float = 0.5) -> list[AggView]:
    """Friendly views made narrow: a view keeps its own keys and measures and what a child takes from it.

    Bottom-up, each child takes what it lacks from its cheapest possible parent: measures are carried; an attribute is
    carried if the parent's keys determine it and carrying it in all the parent's rows costs less than joining its
    dimension again (a column's share of a row, against rejoin_cost of a row). A child that could join a dimension
    again has its attributes carried by direct parents that join that dimension anyway. Dimensions are joined in the
    lowest view that needs them.
    """
    rows = rows or {}
    wide = {v.name: v for v in make_friendly(views, schema)}
    narrow = {v.name: v for v in views}
    graph = ViewGraph.build(list(wide.values()), schema)
    order, direct = graph.order(), {(e.parent, e.child) for e in graph.direct()}

    def cheaper(parent: AggView) -> bool:
        return 1 / (len(parent.keys) + len(parent.measures)) < rejoin_cost

    for name in reversed(order):
        child = narrow[name]
        candidates = [p for p in order if p != name and order.index(p) < order.index(name) and derives(wide[name], wide[p], schema)]
        for p in candidates:
            parent = narrow[p]
            joined_there = {a for n in parent.dims for a in schema.dims[n].attributes}
            more = [k for k in child.keys if k not in parent.keys and k in joined_there and k in schema.closure(parent.keys)]
            if more and (p, name) in direct and cheaper(parent):
                narrow[p] = replace(parent, keys=(*parent.keys, *more))
        if not candidates or any(derives(child, narrow[p], schema) for p in candidates):
            continue
        p = min(candidates, key=lambda x: (rows.get(x, 1 << 62), -order.index(x)))
        parent = narrow[p]
        by_key, by_level = reachable(parent, schema)
        closed = schema.closure(parent.keys)
        carry = [k for k in child.keys if k not in parent.keys and k in closed and (k not in by_key and k not in by_level or cheaper(parent))]
        have = functions_of(parent)
        at_hand = {*parent.keys, *carry, *by_key, *by_level}
        take = [m for m in child.measures if not all(f in have or (columns_in(f[1]) and columns_in(f[1]) <= at_hand) for f in parts_of(m))]
        own = {m.alias for m in parent.measures}
        dims = tuple(dict.fromkeys([*parent.dims, *(n for k in carry for n, d in schema.dims.items() if k in d.attributes)]))
        narrow[p] = replace(parent, keys=(*parent.keys, *carry), measures=(*parent.measures, *[m if m.alias not in own else replace(m, alias=f"{m.alias}_of_{name}") for m in take]), dims=dims)
    return [narrow[v.name] for v in views]
