"""Batches of changes, chosen by the fingerprint h so that SQL can choose the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.spec import AggView, ChangeBatch, DimChange, Measure, StarSchema

COUNT = Measure("count_star", None, "cnt")
SUM_QTY = Measure("sum", "qty", "sum_qty", nullable=False)
MIN_DAY = Measure("min", "ship_day", "min_day", nullable=False)

V1 = AggView("supp_part_day", ("l_suppkey", "l_partkey", "ship_day"), (COUNT, SUM_QTY))
V2 = AggView("nation_day", ("n_name", "ship_day"), (COUNT, SUM_QTY), ("store",))
V3 = AggView("supp_brand", ("l_suppkey", "p_brand"), (COUNT, MIN_DAY, SUM_QTY), ("item",))
V4 = AggView("region", ("r_name",), (COUNT, SUM_QTY), ("store",))
V5 = AggView("total", (), (COUNT, SUM_QTY, MIN_DAY, Measure("max", "ship_day", "max_day", nullable=False)))
V6 = AggView("supp_tax", ("l_suppkey",), (COUNT, Measure("count", "tax_bp", "n_tax"), Measure("sum", "tax_bp", "sum_tax"), Measure("min", "tax_bp", "min_tax"), Measure("max", "tax_bp", "max_tax")))
V7 = AggView("brand_value", ("p_brand",), (COUNT, Measure("sum", "qty * cents", "value_cents", nullable=False), Measure("max", "cents", "max_cents", nullable=False), Measure("avg", "qty", "avg_qty", nullable=False)), ("item",))
#: The second view with the attribute that the fourth needs.
V2R = AggView("nation_day", ("n_name", "ship_day", "r_name"), (COUNT, SUM_QTY), ("store",))
FOUR = (V1, V2, V3, V4)
NEW_DAYS = 2600


def updating(fact: DataFrame, k: int | Column = 10) -> ChangeBatch:
    """As many insertions as deletions over known keys: rows with h below k go; others come again with another quantity. k may be of the row."""
    ins = fact.filter((F.col("h") >= 500) & (F.col("h") < 500 + k)).withColumn("qty", F.lit(51).cast("long") - F.col("qty"))
    return ChangeBatch(ins.drop("h"), fact.filter(F.col("h") < k).drop("h"), f"upd{k}")


def inserting(fact: DataFrame, k: int | Column = 10) -> ChangeBatch:
    """Insertions only, all with new days. k may be of the row."""
    ins = fact.filter((F.col("h") >= 500) & (F.col("h") < 500 + 2 * k)).withColumn("ship_day", F.date_add("ship_day", NEW_DAYS))
    return ChangeBatch(ins.drop("h"), None, f"new{k}", True, ("ship_day",))


def plain(fact: DataFrame) -> DataFrame:
    return fact.drop("h")


def after(fact: DataFrame, batch: ChangeBatch, k: int = 10) -> DataFrame:
    """The fact after the batch of k, by a filter instead of a difference of bags: the deleted rows are those with h below k."""
    left = fact if batch.insert_only else fact.filter(F.col("h") >= k)
    return plain(left).unionByName(batch.ins)


def improper(fact: DataFrame, k: int = 10) -> ChangeBatch:
    """The updating batch, with 50 values of h that are inserted three years early and deleted again in the same batch."""
    usual = updating(fact, k)
    both = fact.filter((F.col("h") >= 700) & (F.col("h") < 750)).withColumn("ship_day", F.date_sub("ship_day", 1000)).drop("h")
    return ChangeBatch(usual.ins.unionByName(both), usual.dele.unionByName(both), f"improper{k}")


def slices(fact: DataFrame, n: int = 5, k: int = 10) -> list[ChangeBatch]:
    """n updating batches of other rows each."""
    step = k // n
    out = []
    for i in range(n):
        at = lambda low: fact.filter((F.col("h") >= low + i * step) & (F.col("h") < low + (i + 1) * step))  # noqa: B023, E731
        out.append(ChangeBatch(at(500).withColumn("qty", F.lit(51).cast("long") - F.col("qty")).drop("h"), at(0).drop("h"), f"slice{i}"))
    return out


def changed(dim: DataFrame, which: Column, **columns: Column) -> tuple[DataFrame, DataFrame]:
    """(new rows, old rows) of those that change."""
    old = dim.filter(which)
    return old.withColumns(columns).select(*dim.columns), old


def rebrand(schema: StarSchema) -> DimChange:
    ins, dele = changed(schema.dims["item"].df, F.col("l_partkey") % 97 == 0, p_brand=F.lit("Brand#X"))
    return DimChange("item", ins, dele)


def relocate(schema: StarSchema) -> DimChange:
    """Some suppliers go to another nation of another region."""
    ins, dele = changed(schema.dims["store"].df, F.col("l_suppkey") % 11 == 0, n_name=F.lit("NOWHERE"), r_name=F.lit("NO REGION"))
    return DimChange("store", ins, dele)
