"""Costs: tuple accesses as a model and as observed, compaction, and checks of plans."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

STRATEGIES = ("recompute", "individual", "reuse", "regroup")


@dataclass(frozen=True)
class Sizes:
    """Rows of the fact, the batch, and for each view its groups, its delta and the view (None: the fact) that it and its delta are computed from."""

    fact: int
    changes: int
    views: dict[str, int]
    deltas: dict[str, int]
    view_parent: dict[str, str | None]
    delta_parent: dict[str, str | None]
    #: Base rows in the touched groups; by default the average group's times the touched groups.
    touched_rows: dict[str, int] = field(default_factory=dict)


#: Sizes for which the model gives the published numbers of accesses.
EXAMPLE = Sizes(
    1_000_000, 10_000,
    {"V1": 100_000, "V2": 10_000, "V3": 2_000, "V4": 10},
    {"V1": 1_000, "V2": 100, "V3": 1_000, "V4": 10},
    {"V1": None, "V2": "V1", "V3": "V1", "V4": "V3"},
    {"V1": None, "V2": "V1", "V3": "V1", "V4": "V2"},
)


def tuple_cost(strategy: str, s: Sizes) -> dict[str, int]:
    """Reads and writes of rows for each view.

    recompute reads its source and writes the view; individual and reuse read the batch or the parent's delta and access
    each delta row once; regroup reads the batch, deletes and writes each touched group and reads its base rows.
    """
    out = {}
    for v, groups in s.views.items():
        delta = s.deltas[v]
        if strategy == "recompute":
            p = s.view_parent[v]
            out[v] = (s.fact if p is None else s.views[p]) + groups
        elif strategy == "individual":
            out[v] = s.changes + delta
        elif strategy == "reuse":
            p = s.delta_parent[v]
            out[v] = (s.changes if p is None else s.deltas[p]) + delta
        elif strategy == "regroup":
            out[v] = s.changes + 2 * delta + s.touched_rows.get(v, delta * s.fact // groups)
        else:
            raise ValueError(strategy)
    return out


def cost_rows(s: Sizes) -> list[tuple[str, str, int]]:
    """(strategy, view, accesses), with totals."""
    out = []
    for strategy in STRATEGIES:
        each = tuple_cost(strategy, s)
        out += [(strategy, v, n) for v, n in each.items()] + [(strategy, "total", sum(each.values()))]
    return out


def scans(df: DataFrame, table: str) -> int:
    """How often the physical plan reads files of a table."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return sum(f"{table}.parquet" in line for line in text.splitlines() if "FileScan" in line)


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


@dataclass
class Timing:
    """Seconds of the two phases; the window in which views are closed is the second."""

    propagate_s: float = 0.0
    refresh_s: float = 0.0

    @property
    def window_s(self) -> float:
        return self.refresh_s

    @property
    def total_s(self) -> float:
        return self.propagate_s + self.refresh_s

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        yield
        setattr(self, f"{name}_s", getattr(self, f"{name}_s") + time.perf_counter() - began)


def views_in_window(window_s: float, refresh_s: list[float]) -> int:
    """How many views can be refreshed one after the other in a window, the quickest first."""
    n = 0
    for s in sorted(refresh_s):
        window_s -= s
        if window_s < 0:
            break
        n += 1
    return n


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Equality as bags."""
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
