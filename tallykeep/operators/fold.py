"""Folding a net delta into the stored view: each group is written at most once."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.functions.augment import aggregate, stored
from tallykeep.operators import changes
from tallykeep.spec import AggView, ChangeBatch, StarSchema, Stored

#: When an extreme may have been deleted: any changed value reaches it (general), one equals it (weakly minimal batches only), or a deleted one reaches it (tight).
TESTS = ("general", "equal", "tight")


@dataclass(frozen=True)
class Base:
    """Where groups are recomputed from: the fact after the batch, or before it with the batch."""

    fact: DataFrame
    schema: StarSchema
    batch: ChangeBatch | None = None

    def rows(self, view: AggView, groups: DataFrame) -> DataFrame:
        """Wide rows of the groups, after the batch."""
        own = semi(changes.widen(self.fact, view, self.schema), groups, view.keys)
        if self.batch is None:
            return own
        part = lambda df: semi(changes.widen(df, view, self.schema), groups, view.keys).select(*own.columns)
        if self.batch.ins is not None:
            own = own.unionByName(part(self.batch.ins))
        return own if self.batch.dele is None else own.exceptAll(part(self.batch.dele))

    def stored(self, view: AggView, groups: DataFrame) -> DataFrame:
        return aggregate(self.rows(view, groups), view.keys, stored(view))


def semi(rows: DataFrame, groups: DataFrame, keys: tuple[str, ...], how: str = "left_semi") -> DataFrame:
    return rows.alias("rows").join(groups.select(*[F.col(k).alias(f"g_{k}") for k in keys]).alias("groups"), [F.col(k).eqNullSafe(F.col(f"g_{k}")) for k in keys] or F.lit(True), how)


def determined(c: Stored, view: AggView) -> bool:
    """The argument of this extreme is a key of the view, so it is the same in a whole group."""
    return c.expr in view.keys


def matched(view: AggView, old: DataFrame, delta: DataFrame, how: str = "full_outer") -> DataFrame:
    """Old columns as o_*, deltas as d_*, keys from either side."""
    a = old.select(*[F.col(k).alias(f"ok_{k}") for k in view.keys], *[F.col(c.name).alias(f"o_{c.name}") for c in stored(view)])
    b = delta.select(*[F.col(k).alias(f"dk_{k}") for k in view.keys], *[c for c in delta.columns if c.startswith("d_")])
    on = [F.col(f"ok_{k}").eqNullSafe(F.col(f"dk_{k}")) for k in view.keys] or F.lit(True)
    both = a.join(b, on, how)
    keys = [F.when(F.col("o_n_rows").isNotNull(), F.col(f"ok_{k}")).otherwise(F.col(f"dk_{k}")).alias(k) for k in view.keys]
    return both.select(*keys, *[c for c in both.columns if c.startswith(("o_", "d_"))])


def added(name: str) -> Column:
    return F.coalesce(F.col(f"o_{name}"), F.lit(0)) + F.coalesce(F.col(f"d_{name}"), F.lit(0))


def status_of(view: AggView, test: str = "general", insert_only: bool = False, weakly_minimal: bool = False, on_negative: str = "raise") -> Column:
    """keep, skip, insert, delete, repair, update or negative for each matched row.

    A group of which more rows are deleted than it had fails the query; with on_negative "quarantine" it is negative.
    """
    if test not in TESTS or on_negative not in ("raise", "quarantine"):
        raise ValueError((test, on_negative))
    if test == "equal" and not weakly_minimal:
        raise ValueError("the test for equality is only sound for weakly minimal batches")
    extremes = [c for c in stored(view) if c.kind in ("min", "max") and not determined(c, view)]
    lost = F.lit(False)
    for c in extremes if not insert_only else []:
        old, gone = F.col(f"o_{c.name}"), F.col(f"d_del_{c.name}")
        seen = gone if test == "tight" else F.col(f"d_{c.name}")
        hit = seen == old if test == "equal" else seen <= old if c.kind == "min" else seen >= old
        # an old extreme that is null, and a deleted value: the batch deletes what it inserted
        hit = F.coalesce(hit, F.lit(False)) | (old.isNull() & gone.isNotNull())
        lost = lost | ((added(c.counts_in) > 0) & hit)
    new_group = F.lit(False) if insert_only or weakly_minimal or not extremes else F.col("d_dels") > 0
    emptied = F.lit("update") if not view.keys else F.lit("delete")
    absent = F.col("o_n_rows").isNull()
    return (
        F.when(F.col("d_n_rows").isNull(), "keep")
        .when(added("n_rows") < 0, F.lit("negative") if on_negative == "quarantine" else F.raise_error(F.lit(f"{view.name}: more rows deleted than a group has")).cast("string"))
        .when(absent & (F.col("d_n_rows") == 0), "skip")
        .when(absent, F.when(new_group, "repair").otherwise("insert"))
        .when(added("n_rows") == 0, emptied)
        .otherwise(F.when(lost, "repair").otherwise("update"))
    )


def new_value(c: Stored, view: AggView) -> Column:
    """The stored column of a group that is inserted or updated."""
    if c.kind in ("count_star", "count"):
        return added(c.name)
    old, delta = F.col(f"o_{c.name}"), F.col(f"d_{c.name}")
    if c.kind == "bit_xor":
        return F.coalesce(old, F.lit(0)).bitwiseXOR(F.coalesce(delta, F.lit(0)))
    value = {"sum": added(c.name), "min": F.least(old, delta), "max": F.greatest(old, delta)}[c.kind]
    return F.when(added(c.counts_in) > 0, value)


def folded(view: AggView, old: DataFrame, delta: DataFrame, join: str = "full_outer", **how) -> DataFrame:
    """Keys, new stored columns and status of every group of either side; values of repair, delete and skip rows don't count."""
    value = lambda c: F.when(F.col("status") == "keep", F.col(f"o_{c.name}")).otherwise(new_value(c, view))
    rows = matched(view, old, delta, join).withColumn("status", status_of(view, **how))
    return rows.select(*view.keys, *[value(c).alias(c.name) for c in stored(view)], "status")


def repair(view: AggView, groups: DataFrame, base) -> DataFrame:
    """Stored rows of these groups, recomputed in one pass from a base (Base, or a finer view after the batch)."""
    out = base.stored(view, groups)
    return out if view.keys else semi(out, groups, ())  # without keys there is a row over no rows too


def negative_groups(view: AggView, old: DataFrame, delta: DataFrame) -> DataFrame:
    """(keys, n_rows) of the groups that would have fewer rows than none, which on_negative "quarantine" leaves out."""
    return matched(view, old, delta, "right_outer").filter(added("n_rows") < 0).select(*view.keys, added("n_rows").alias("n_rows"))


def lost_groups(view: AggView, old: DataFrame, delta: DataFrame, **how) -> DataFrame:
    """Keys of the groups to recompute. Only groups of the delta can be, so the view is joined to the delta and not the other way round."""
    return matched(view, old, delta, "right_outer").filter(status_of(view, **how) == "repair").select(*view.keys)


def apply_delta(view: AggView, old: DataFrame, delta: DataFrame, base=None, test: str = "general", insert_only: bool = False, weakly_minimal: bool = False, on_negative: str = "raise", split: bool = False, scratch: str | None = None, join: str = "full_outer") -> DataFrame:
    """The view after the batch, as stored rows.

    base is read only where an extreme may have been deleted. A group with more deletions than rows fails the query,
    unless on_negative is "quarantine": then it is left out, and negative_groups names it. split: what the delta
    doesn't touch is passed on by a join that needs no shuffle of the view if the delta is small. scratch: a folder to
    which the keys of the groups to recompute are written first, so that Spark knows their number before it joins the
    base with them: if they are few the base isn't shuffled.
    """
    how = {"test": test, "insert_only": insert_only, "weakly_minimal": weakly_minimal, "on_negative": on_negative}
    columns = [*view.keys, *[c.name for c in stored(view)]]
    if split:
        untouched = semi(old, delta, view.keys, "left_anti").select(*columns)
        return untouched.unionByName(apply_delta(view, semi(old, delta, view.keys), delta, base, **how, scratch=scratch, join="right_outer"))
    out = folded(view, old, delta, join, **how).filter("status IN ('keep', 'insert', 'update')").select(*columns)
    if insert_only or not any(c.kind in ("min", "max") and not determined(c, view) for c in stored(view)):
        return out
    if base is None:
        raise ValueError(f"{view.name} has extremes that may have to be recomputed; a base is needed")
    groups = lost_groups(view, old, delta, **how)
    if scratch:
        path = f"{scratch}/repair-{view.name}-{uuid.uuid4().hex}"
        groups.write.parquet(path)
        groups = groups.sparkSession.read.schema(groups.schema).parquet(path)
    return out.unionByName(repair(view, groups, base).select(*columns))


def outcome_mix(view: AggView, old: DataFrame, delta: DataFrame, by: tuple[str, ...] = (), **how) -> DataFrame:
    """(by, status, groups); by: keys of the view."""
    return folded(view, old, delta, **how).groupBy(*by, "status").agg(F.count(F.lit(1)).alias("groups"))


def as_rows(view: AggView, delta: DataFrame) -> DataFrame:
    """Stored rows of groups that only the delta has; groups without rows are left out."""
    value = lambda c: F.col(f"d_{c.name}") if c.kind in ("count_star", "count") else F.when(F.col(f"d_{c.counts_in}") > 0, F.col(f"d_{c.name}"))
    return delta.filter("d_n_rows > 0").select(*view.keys, *[value(c).alias(c.name) for c in stored(view)])


def disjoint(old: DataFrame, delta: DataFrame, key: str) -> bool:
    """Whether all the delta's values of a key are above the old view's: then no group is in both. One pass over that column of each."""
    a, b = old.agg(F.max(key)).first()[0], delta.agg(F.min(key), F.count(F.when(F.col(key).isNull(), 1))).first()
    return b[1] == 0 and (a is None or b[0] is None or b[0] > a)


def append_delta(view: AggView, old: DataFrame, delta: DataFrame) -> DataFrame:
    """The fold where no group of the delta is in the view and nothing is deleted: the view isn't looked at."""
    return old.unionByName(as_rows(view, delta))


def optimistic(view: AggView, old: DataFrame, delta: DataFrame) -> DataFrame:
    """For insertions of mostly new groups: groups without a conflict are appended, the others updated."""
    conflicts = semi(delta, old, view.keys)
    fresh = semi(delta, old, view.keys, "left_anti")
    untouched = semi(old, conflicts, view.keys, "left_anti")
    updated = apply_delta(view, semi(old, conflicts, view.keys), conflicts, insert_only=True)
    return untouched.unionByName(updated).unionByName(as_rows(view, fresh))


def choose_mode(view: AggView, batch: ChangeBatch) -> dict:
    """The cheapest fold that the batch's declared properties allow."""
    if batch.insert_only and set(batch.new_keys) & set(view.keys):
        return {"mode": "append"}
    if batch.insert_only:
        return {"mode": "fold", "insert_only": True}
    return {"mode": "fold", "test": "tight", "weakly_minimal": batch.weakly_minimal}


def fold(view: AggView, old: DataFrame, delta: DataFrame, batch: ChangeBatch, base=None, scratch: str | None = None) -> DataFrame:
    how = choose_mode(view, batch)
    if how.pop("mode") == "append":
        return append_delta(view, old, delta)
    return apply_delta(view, old, delta, base, split=True, scratch=scratch, **how)
