"""What a view must store to be kept up from changes alone, and what is shown of it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.spec import CLASSES, AggView, Measure, Stored


def stored(view: AggView, nullable: bool = True) -> list[Stored]:
    """n_rows, a count of each nullable argument, and the parts of each measure; equal parts once.

    nullable False: all arguments are taken as never null, so n_rows is the only count needed.
    """
    view.validate()
    out: dict[tuple, Stored] = {("count_star", None): Stored("n_rows", "count_star")}

    def part(kind: str, expr: str | None, may_be_null: bool) -> str:
        if kind == "count" and not (may_be_null and nullable):
            return "n_rows"
        counts = "n_rows" if kind in ("count", "count_star", "bit_xor") else part("count", expr, may_be_null)
        if (kind, expr) not in out:
            name = f"{kind}_{sum(k[0] == kind for k in out)}"
            out[(kind, expr)] = Stored(name, kind, expr, counts)
        return out[(kind, expr)].name

    for m in view.measures:
        for kind, expr in parts_of(m):
            part(kind, expr, m.nullable)
    return list(out.values())


@dataclass(frozen=True)
class Maintainable:
    """A function computed from stored parts: parts gives (kind, SQL expression) of each, shown the value from their columns."""

    parts: Callable[[Measure], list[tuple[str, str | None]]]
    shown: Callable[..., Column]


def plug(name: str, function: Maintainable) -> None:
    """Makes a function known; its parts must be counts, sums, extremes or exclusive ors, which deltas can merge."""
    FUNCTIONS[name] = function
    CLASSES[name] = "algebraic"


def flag(condition: str) -> str:
    return f"CAST(CASE WHEN {condition} THEN 1 ELSE 0 END AS BIGINT)"


def paired(m: Measure) -> list[tuple[str, str | None]]:
    """Sums of both arguments and of their product, over rows in which neither is null."""
    e, f = m.expr, m.second
    if not m.nullable:
        return [("sum", e), ("sum", f), ("sum", f"({e}) * ({f})"), ("count", f"({e}) * ({f})")]
    return [("sum", f"CASE WHEN ({f}) IS NOT NULL THEN ({e}) END"), ("sum", f"CASE WHEN ({e}) IS NOT NULL THEN ({f}) END"), ("sum", f"({e}) * ({f})"), ("count", f"({e}) * ({f})")]


def parts_of(m: Measure) -> list[tuple[str, str | None]]:
    return FUNCTIONS[m.fn].parts(m) if m.fn in FUNCTIONS else [(m.fn, m.expr)]


def present(view: AggView, rows: DataFrame, columns: list[Stored] | None = None) -> DataFrame:
    """The view as declared: keys and measures; hidden counts are left out, averages and variances are computed.

    Averages and variances are shown in ten-thousandths, rounded down, so that they are exact integers.
    """
    columns = columns or stored(view)
    known = {(c.kind, c.expr): F.col(c.name) for c in columns}

    def shown(m: Measure) -> Column:
        p = [known.get(part, F.col("n_rows")) for part in parts_of(m)]
        return FUNCTIONS[m.fn].shown(*p) if m.fn in FUNCTIONS else p[0]

    return rows.select(*view.keys, *[shown(m).alias(m.alias) for m in view.measures])


def scaled(a: Column, b: Column) -> Column:
    """a / b in ten-thousandths, rounded down; b is not negative."""
    n, d = (a.cast("decimal(38,0)") * 10000).cast("decimal(38,0)"), b.cast("decimal(38,0)")
    return F.when(b != 0, ((n - F.pmod(n, d)) / d).cast("long"))


FUNCTIONS: dict[str, Maintainable] = {
    "count_star": Maintainable(lambda m: [("count_star", None)], lambda n: n),
    "avg": Maintainable(lambda m: [("sum", m.expr), ("count", m.expr)], lambda s, n: scaled(s, n)),
    # (n * squares - sum * sum) / n / n
    "var_pop": Maintainable(lambda m: [("sum", m.expr), ("sum", f"({m.expr}) * ({m.expr})"), ("count", m.expr)], lambda s, q, n: scaled(n * q - s * s, n * n)),
    "covar_pop": Maintainable(paired, lambda s, t, q, n: scaled(n * q - s * t, n * n)),
    "count_if": Maintainable(lambda m: [("sum", flag(m.expr))], lambda n: n),
    "any": Maintainable(lambda m: [("sum", flag(m.expr)), ("count", m.expr)], lambda yes, n: F.when(n > 0, yes > 0)),
    "every": Maintainable(lambda m: [("sum", flag(f"NOT ({m.expr})")), ("count", m.expr)], lambda no, n: F.when(n > 0, no == 0)),
}


def aggregate(rows: DataFrame, keys: tuple[str, ...], columns: list[Stored]) -> DataFrame:
    """Stored columns from rows at the level of the fact."""
    made = {
        "count_star": lambda e: F.count(F.lit(1)),
        "count": lambda e: F.count(F.expr(e)),
        "sum": lambda e: F.sum(F.expr(e)),
        "min": lambda e: F.min(F.expr(e)),
        "max": lambda e: F.max(F.expr(e)),
        "bit_xor": lambda e: F.bit_xor(F.expr(e)),
    }
    return rows.groupBy(*keys).agg(*[made[c.kind](c.expr).alias(c.name) for c in columns])


def maintainability(view: AggView, kind: str = "both", nullable: bool = True) -> dict[str, tuple[bool, list[str]]]:
    """For each measure: whether it can be kept from itself and the changes of this kind (insertions, deletions, both) alone, and the companions it needs.

    MIN and MAX never are for deletions: they may need base rows.
    """
    out = {}
    for m in view.measures:
        if m.kind == "holistic":
            out[m.alias] = (False, [])
            continue
        needs = ["COUNT(*)"] if kind != "insertions" and m.fn != "count_star" else []
        if m.fn in ("sum", "min", "max", "avg", "var_pop", "covar_pop") and m.nullable and nullable and kind != "insertions":
            needs.append(f"COUNT({m.expr})")
        if m.fn in ("avg", "var_pop", "covar_pop"):
            needs.insert(0, f"SUM({m.expr})")
        out[m.alias] = (m.fn not in ("min", "max") or kind == "insertions", needs)
    return out
