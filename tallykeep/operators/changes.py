"""Signed rows: the changes of a batch as rows with the keys of a view and a carrier for each stored column."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.functions.augment import stored
from tallykeep.spec import AggView, ChangeBatch, DimChange, StarSchema, Stored, columns_in


def needed(view: AggView) -> set[str]:
    """Columns of fact and dimensions that the view reads."""
    exprs = [*view.keys, *view.derived.values(), view.where, *(m.expr for m in view.measures), *(m.second for m in view.measures)]
    return set().union(*map(columns_in, exprs))


def widen(rows: DataFrame, view: AggView, schema: StarSchema, skip: tuple[str, ...] = ()) -> DataFrame:
    """rows joined with the view's dimensions along foreign keys, filtered and with derived keys."""
    wanted = needed(view)
    for name in view.dims:
        if name not in skip:
            dim = schema.dims[name]
            rows = rows.join(dim.df.select(dim.key, *[c for c in dim.attributes if c in wanted and c != dim.key and c not in rows.columns]), dim.key)
    if view.where:
        rows = rows.filter(view.where)
    return rows.withColumns({k: F.expr(e) for k, e in view.derived.items()})


def carrier(c: Stored, sign: Column) -> Column:
    """What one changed row adds to a stored column; extremes carry the value itself."""
    if c.kind == "count_star":
        return sign
    value = F.expr(c.expr)
    if c.kind == "count":
        return F.when(value.isNull(), F.lit(0).cast("long")).otherwise(sign)
    return sign * value if c.kind == "sum" else value


def sign_wide(rows: DataFrame, view: AggView, sign: int | Column, columns: list[Stored] | None = None) -> DataFrame:
    """Signed rows of rows that have all the view's columns."""
    s = (F.lit(sign) if isinstance(sign, int) else sign).cast("long")
    columns = columns or stored(view)
    gone = lambda c: F.when(s < 0, F.expr(c.expr)).alias(f"c_del_{c.name}")
    return rows.select(*view.keys, *[carrier(c, s).alias(f"c_{c.name}") for c in columns], F.when(s < 0, F.lit(1)).otherwise(0).cast("long").alias("c_dels"), *[gone(c) for c in columns if c.kind in ("min", "max")])


def tagged(batch: ChangeBatch) -> DataFrame:
    """Both bags as one, with the column sign."""
    parts = [df.withColumn("sign", F.lit(s).cast("long")) for df, s in ((batch.ins, 1), (batch.dele, -1)) if df is not None]
    return reduce(DataFrame.unionByName, parts)


def sign_changes(batch: ChangeBatch, view: AggView, schema: StarSchema) -> DataFrame:
    return sign_wide(widen(tagged(batch), view, schema), view, F.col("sign"))


def dim_rows(change: DimChange) -> DataFrame:
    return tagged(ChangeBatch(change.ins, change.dele))


def apply_bag(old: DataFrame, ins: DataFrame | None, dele: DataFrame | None) -> DataFrame:
    """old with ins, less dele: as many copies as it lists. A row that the batch inserts and deletes is gone."""
    new = old if ins is None else old.unionByName(ins.select(*old.columns))
    return new if dele is None else new.exceptAll(dele.select(*old.columns))


def sign_all(view: AggView, batch: ChangeBatch | None, changes: list[DimChange], fact_old: DataFrame, fact_new: DataFrame, schema: StarSchema) -> DataFrame:
    """Signed rows of changes in the fact and in dimensions at once.

    One term for each changed source: what comes before it in the order fact, dimensions is taken as it is after all
    changes, what comes behind as it was before. So each changed combination of rows counts once. schema has the old
    dimensions. The batch that results is not known to be weakly minimal.
    """
    terms = [] if batch is None else [sign_changes(batch, view, schema)]
    new = schema
    for change in (c for name in view.dims for c in changes if c.dim == name):
        dim = schema.dims[change.dim]
        delta = dim_rows(change)
        wide = fact_new.join(delta, dim.key)
        # the other dimensions: new ones for those done, old ones for those to come
        terms.append(sign_wide(widen(wide, view, new, skip=(change.dim,)), view, F.col("sign")))
        new = new.with_dim(change.dim, apply_bag(dim.df, change.ins, change.dele))
    return reduce(DataFrame.unionByName, terms)


def minimized(batch: ChangeBatch) -> ChangeBatch:
    """The batch without the rows that it both inserts and deletes; weakly minimal."""
    if batch.ins is None or batch.dele is None:
        return ChangeBatch(batch.ins, batch.dele, batch.batch_id, True, batch.new_keys)
    dele = batch.dele.select(*batch.ins.columns)
    return ChangeBatch(batch.ins.exceptAll(dele), dele.exceptAll(batch.ins), batch.batch_id, True, batch.new_keys)


def diff_snapshots(old: DataFrame, new: DataFrame, batch_id: str = "0") -> ChangeBatch:
    """The weakly minimal batch that leads from old to new."""
    return ChangeBatch(new.exceptAll(old), old.exceptAll(new), batch_id, True)


def split_feed(feed: DataFrame, op: str = "_op", batch_id: str = "0") -> ChangeBatch:
    """A feed with an operation column, I or D, as a batch."""
    return ChangeBatch(feed.filter(F.col(op) == "I").drop(op), feed.filter(F.col(op) == "D").drop(op), batch_id)
