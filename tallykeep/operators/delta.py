"""Net deltas: one row of signed changes for each group that a batch touches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.functions.augment import stored
from tallykeep.operators import changes
from tallykeep.spec import AggView, ChangeBatch, StarSchema, Stored, columns_in

MERGE = {"count_star": F.sum, "count": F.sum, "sum": F.sum, "min": F.min, "max": F.max, "bit_xor": F.bit_xor}


def merges(columns: list[Stored], source: str, target: str) -> list[Column]:
    """Aggregates of carriers or of deltas (prefix source) into deltas (prefix target)."""
    out = [MERGE[c.kind](F.col(f"{source}{c.name}")).alias(f"{target}{c.name}") for c in columns]
    out.append(F.sum(f"{source}dels").alias(f"{target}dels"))
    return out + [MERGE[c.kind](F.col(f"{source}del_{c.name}")).alias(f"{target}del_{c.name}") for c in columns if c.kind in ("min", "max")]


def aggregate_signed(rows: DataFrame, view: AggView) -> DataFrame:
    return rows.groupBy(*view.keys).agg(*merges(stored(view), "c_", "d_"))


def derive_delta(view: AggView, batch: ChangeBatch, schema: StarSchema, preagg: bool | str = False) -> DataFrame:
    """The net delta of the view, from the batch alone.

    Columns: the keys, d_<stored> for each stored column, d_dels (deleted rows) and, for extremes, d_del_<stored>
    (the extreme of the deleted values). preagg: aggregate by fact columns before joining dimensions that no measure
    reads; 'auto' decides by the number of rows and groups of the batch.
    """
    if preagg == "auto":
        preagg = should_preaggregate(view, batch, schema)
    if preagg and (late := delayed_dims(view, schema)):
        return preaggregated(view, batch, schema, late)
    return aggregate_signed(changes.sign_changes(batch, view, schema), view)


def dim_of(column: str, view: AggView, schema: StarSchema) -> str | None:
    return next((n for n in view.dims if column in schema.dims[n].attributes and column != schema.dims[n].key), None)


def delayed_dims(view: AggView, schema: StarSchema) -> tuple[str, ...]:
    """Dimensions that neither a measure nor the selection nor a derived key reads."""
    used = set().union(*(columns_in(m.expr) | columns_in(m.second) for m in view.measures), columns_in(view.where), *map(columns_in, view.derived.values()))
    return tuple(n for n in view.dims if not any(dim_of(c, view, schema) == n for c in used))


def early_keys(view: AggView, schema: StarSchema, late: tuple[str, ...]) -> list[str]:
    """Keys at hand before the late dimensions are joined, and those dimensions' foreign keys."""
    own = [k for k in view.keys if dim_of(k, view, schema) not in late]
    return [*own, *[schema.dims[n].key for n in late if schema.dims[n].key not in own]]


def preaggregated(view: AggView, batch: ChangeBatch, schema: StarSchema, late: tuple[str, ...]) -> DataFrame:
    columns = stored(view)
    group = early_keys(view, schema, late)
    wide = changes.widen(changes.tagged(batch), view, schema, skip=late)
    early = AggView(view.name, tuple(group), view.measures)
    small = changes.sign_wide(wide, early, F.col("sign"), columns).groupBy(*group).agg(*merges(columns, "c_", "d_"))
    for n in late:
        dim = schema.dims[n]
        small = small.join(dim.df.select(dim.key, *[k for k in view.keys if dim_of(k, view, schema) == n]), dim.key)
    return small.groupBy(*view.keys).agg(*merges(columns, "d_", "d_"))


def should_preaggregate(view: AggView, batch: ChangeBatch, schema: StarSchema, least_gain: float = 2.0) -> bool:
    """Whether the rows to be joined would shrink by least_gain at least; groups are counted approximately, in one pass over the batch."""
    late = delayed_dims(view, schema)
    if not late:
        return False
    group = [F.coalesce(F.expr(k).cast("string"), F.lit("")) for k in early_keys(view, schema, late) if k not in view.derived]
    counts = changes.tagged(batch).agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(F.xxhash64(*group)).alias("groups")).first()
    return counts["n"] >= least_gain * max(1, counts["groups"])


def compose(first: DataFrame, second: DataFrame, view: AggView) -> DataFrame:
    """The delta of two batches one after the other; it is not known to be weakly minimal."""
    return first.unionByName(second).groupBy(*view.keys).agg(*merges(stored(view), "d_", "d_"))


def single_touch(delta: DataFrame, view: AggView) -> bool:
    """Whether each group has one row."""
    return delta.groupBy(*view.keys).count().filter("count > 1").isEmpty()


def pruned(delta: DataFrame, view: AggView) -> DataFrame:
    """Without rows that change nothing. Only for views without extremes, and only where no other delta is derived from this one."""
    columns = stored(view)
    if any(c.kind in ("min", "max") for c in columns):
        return delta
    nothing = F.lit(True)
    for c in columns:
        nothing = nothing & (F.coalesce(F.col(f"d_{c.name}"), F.lit(0)) == 0)
    return delta.filter(~nothing)
