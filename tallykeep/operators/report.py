"""What users of views ask of them, and what feeds need before they are batches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def top_groups(view: DataFrame, measure: str, n: int, ties: list[str]) -> DataFrame:
    """The n groups with the largest measure; ties go by the columns named. This limit is the feature."""
    return view.orderBy(F.desc(measure), *ties).limit(n)


def running_total(view: DataFrame, measure: str, order: str, by: list[str]) -> DataFrame:
    """Totals up to each row, for each series."""
    series = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return view.withColumn(f"total_{measure}", F.sum(measure).over(series))


def trend(view: DataFrame, measure: str, order: str, by: list[str]) -> DataFrame:
    """The change against the row before, for each series."""
    return view.withColumn(f"change_{measure}", F.col(measure) - F.lag(measure).over(Window.partitionBy(*by).orderBy(order)))


def ranked(view: DataFrame, measure: str, by: list[str]) -> DataFrame:
    series = Window.partitionBy(*by).orderBy(F.desc(measure))
    return view.withColumn("place", F.rank().over(series)).withColumn("dense_place", F.dense_rank().over(series))


def latest(feed: DataFrame, keys: list[str], order: list[Column]) -> DataFrame:
    """Of several versions of a key the last, for feeds that send rows again."""
    return feed.withColumn("_n", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).filter("_n = 1").drop("_n")


def as_of(fact: DataFrame, versions: DataFrame, key: str, day: str, start: str = "valid_from", end: str = "valid_to") -> DataFrame:
    """fact with the version of a dimension row that was valid on its day: from start on, before end; a null end is open."""
    v = versions.withColumnRenamed(key, "_key")
    on = (fact[key] == v["_key"]) & (fact[day] >= v[start]) & (v[end].isNull() | (fact[day] < v[end]))
    return fact.join(v, on).drop("_key", start, end)
