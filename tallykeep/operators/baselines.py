"""What net deltas compete with."""

from __future__ import annotations

from pyspark.sql import DataFrame

from tallykeep.functions.augment import aggregate, stored
from tallykeep.operators import changes
from tallykeep.operators.delta import derive_delta
from tallykeep.operators.fold import Base, apply_delta, folded, repair, semi
from tallykeep.spec import AggView, ChangeBatch, StarSchema


def materialize(view: AggView, fact: DataFrame, schema: StarSchema) -> DataFrame:
    """The view's stored rows from the fact. A view without keys has one row, over no rows too."""
    return aggregate(changes.widen(fact, view, schema), view.keys, stored(view))


def regroup_touched(view: AggView, old: DataFrame, batch: ChangeBatch, fact_new: DataFrame, schema: StarSchema) -> DataFrame:
    """Every group that a change hits is taken out and computed anew from the fact."""
    touched = changes.widen(changes.tagged(batch), view, schema).select(*view.keys).distinct()
    anew = repair(view, touched, Base(fact_new, schema))
    return semi(old, touched, view.keys, "left_anti").unionByName(anew)


def replace_tuples(view: AggView, old: DataFrame, delta: DataFrame, base: Base | None = None, **how) -> tuple[DataFrame, DataFrame]:
    """(rows to delete from the view, rows to insert), for stores without updates."""
    rows = folded(view, old, delta, **how)
    columns = [*view.keys, *[c.name for c in stored(view)]]
    gone = semi(old, rows.filter("status IN ('delete', 'update', 'repair')"), view.keys)
    come = rows.filter("status IN ('insert', 'update')").select(*columns)
    if base is not None:
        come = come.unionByName(repair(view, rows.filter("status = 'repair'"), base).select(*columns))
    return gone, come


def scalar_update(view: AggView, old: DataFrame, batch: ChangeBatch, schema: StarSchema, base: Base | None = None) -> DataFrame:
    """A view without keys from its one row and those of the inserted and of the deleted rows."""
    return apply_delta(view, old, derive_delta(view, batch, schema), base)


def maintain_immediately(view: AggView, old: DataFrame, batches: list[ChangeBatch], fact_old: DataFrame, schema: StarSchema) -> DataFrame:
    """Fold after every batch."""
    fact = fact_old
    for batch in batches:
        fact = changes.apply_bag(fact, batch.ins, batch.dele)
        old = apply_delta(view, old, derive_delta(view, batch, schema), Base(fact, schema))
    return old

