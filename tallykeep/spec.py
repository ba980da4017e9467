"""What users declare: measures, views, batches of changes, dimensions and the star they form."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class NotMaintainable(ValueError):
    """A view that cannot be kept up from its changes."""


#: How an aggregate function can be computed from parts: from the parts' values (distributive), from a fixed number of them (algebraic), or not (holistic).
CLASSES = {"count_star": "distributive", "count": "distributive", "sum": "distributive", "min": "distributive", "max": "distributive", "bit_xor": "distributive", "count_if": "distributive", "avg": "algebraic", "var_pop": "algebraic", "covar_pop": "algebraic", "any": "algebraic", "every": "algebraic", "median": "holistic", "mode": "holistic", "percentile": "holistic"}


@dataclass(frozen=True)
class Measure:
    """fn(expr) AS alias; expr is a SQL expression over fact and dimension columns. nullable: expr may be null. second: the other argument of covar_pop."""

    fn: str
    expr: str | None
    alias: str
    nullable: bool = True
    distinct: bool = False
    second: str | None = None

    @property
    def kind(self) -> str:
        return "holistic" if self.distinct else CLASSES.get(self.fn, "holistic")


@dataclass(frozen=True)
class Stored:
    """A column that a maintained view stores: kind is count_star, count, sum, min, max or bit_xor; counts_in names the stored count of its non-null arguments."""

    name: str
    kind: str
    expr: str | None = None
    counts_in: str = "n_rows"


@dataclass(frozen=True)
class AggView:
    """SELECT keys, measures FROM fact JOIN dims WHERE where GROUP BY keys. derived: SQL expressions of keys that are no columns."""

    name: str
    keys: tuple[str, ...]
    measures: tuple[Measure, ...]
    dims: tuple[str, ...] = ()
    where: str | None = None
    derived: dict[str, str] = field(default_factory=dict, hash=False)

    def validate(self) -> "AggView":
        for m in self.measures:
            if m.kind == "holistic":
                raise NotMaintainable(f"{self.name}: {'distinct ' if m.distinct else ''}{m.fn} is holistic")
        names = [*self.keys, *(m.alias for m in self.measures)]
        if len(set(names)) < len(names):
            raise NotMaintainable(f"{self.name}: a name is used twice")
        return self

    def with_measures(self, *measures: Measure) -> "AggView":
        return replace(self, measures=measures)


@dataclass(frozen=True)
class ChangeBatch:
    """Bags of inserted and deleted fact rows. weakly_minimal: no row is both inserted and deleted. new_keys: key columns that hold only values new to the view."""

    ins: DataFrame | None = None
    dele: DataFrame | None = None
    batch_id: str = "0"
    weakly_minimal: bool = False
    new_keys: tuple[str, ...] = ()

    @property
    def insert_only(self) -> bool:
        return self.dele is None


@dataclass(frozen=True)
class DimChange:
    """Rows that come to and go from a dimension; an update is both."""

    dim: str
    ins: DataFrame | None = None
    dele: DataFrame | None = None


@dataclass(frozen=True)
class Hierarchy:
    """Levels of a dimension, from the finest; edges (finer, coarser) are functional dependencies. The level none is below all."""

    name: str
    levels: tuple[str, ...]
    edges: tuple[tuple[str, str], ...]

    def above(self, level: str) -> set[str]:
        """The levels that level determines, itself included."""
        found, todo = {level}, [level]
        while todo:
            at = todo.pop()
            for a, b in self.edges:
                if a == at and b not in found:
                    found.add(b)
                    todo.append(b)
        return found

    def lattice(self, levels: tuple[str, ...] | None = None) -> list[tuple[str, str]]:
        """Direct edges between the levels, or some of them, finer to coarser, with none at the bottom. Levels that don't determine each other stay apart."""
        chosen = [x for x in self.levels if levels is None or x in levels]
        below = {x: [y for y in chosen if y != x and y in self.above(x)] for x in chosen}
        edges = [(x, y) for x in chosen for y in below[x] if not any(y in below[z] for z in below[x])]
        return [*edges, *((x, "none") for x in chosen if not below[x])]


@dataclass(frozen=True)
class Dimension:
    """A table whose key joins the fact's column of the same name."""

    name: str
    df: DataFrame
    key: str
    hierarchy: Hierarchy | None = None

    @property
    def attributes(self) -> tuple[str, ...]:
        return tuple(self.df.columns)

    def validate(self) -> None:
        """The key is unique and the hierarchy's dependencies hold."""
        if not self.df.groupBy(self.key).count().filter("count > 1").isEmpty():
            raise ValueError(f"{self.name}: {self.key} is no key")
        for a, b in self.hierarchy.edges if self.hierarchy else ():
            if a in self.df.columns and b in self.df.columns and not self.df.groupBy(a).agg(F.count_distinct(b).alias("n")).filter("n > 1").isEmpty():
                raise ValueError(f"{self.name}: {a} doesn't determine {b}")


@dataclass(frozen=True)
class StarSchema:
    dims: dict[str, Dimension] = field(default_factory=dict)
    #: dependencies besides those of the dimensions: (finer, coarser)
    facts: tuple[tuple[str, str], ...] = ()

    def with_dim(self, name: str, df: DataFrame) -> "StarSchema":
        return StarSchema({**self.dims, name: replace(self.dims[name], df=df)}, self.facts)

    def validate_fk(self, fact: DataFrame) -> None:
        for d in self.dims.values():
            if d.key in fact.columns and not fact.join(d.df, d.key, "left_anti").isEmpty():
                raise ValueError(f"{d.name}: rows without a match")

    def edges(self) -> list[tuple[str, str]]:
        own = [e for d in self.dims.values() for e in [*((d.key, a) for a in d.attributes if a != d.key), *(d.hierarchy.edges if d.hierarchy else ())]]
        return [*own, *self.facts]

    def closure(self, columns) -> set[str]:
        """All columns that these determine."""
        found, todo = set(columns), list(columns)
        edges = self.edges()
        while todo:
            at = todo.pop()
            for a, b in edges:
                if a == at and b not in found:
                    found.add(b)
                    todo.append(b)
        return found


def columns_in(expr: str | None) -> set[str]:
    """Identifiers in a SQL expression, string literals left out; function names may be among them."""
    return set(re.findall(r"[A-Za-z_][A-Za-z_0-9]*", re.sub(r"'[^']*'", "", expr or "")))
