"""Connected components on DataFrames, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallykeep.llm import common


def lowest(edges: DataFrame) -> DataFrame:
    """(u, v, low) for edges in both directions; low is the least of u and all its neighbours."""
    low = edges.groupBy("u").agg(F.min("v").alias("low")).select(F.col("u").alias("k"), F.least("u", "low").alias("low"))
    return edges.join(low, edges["u"] == low["k"]).select("u", "v", "low")


def finished(edges: DataFrame) -> bool:
    """Whether every node with a lower neighbour has one, which has none: then all components are stars around their least nodes."""
    below = edges.filter("u <> v")
    counts = below.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("u").alias("nodes")).first()
    return counts["n"] == counts["nodes"] and below.select(F.col("v").alias("w")).join(below.select(F.col("u").alias("w")), "w", "left_semi").isEmpty()


def components(edges: DataFrame, tag: str = "components", files: int | None = None) -> DataFrame:
    """(node, label) for all nodes of edges(u, v: long); label is the least node of the component. Loops count as nodes.

    Every round is written to the shared folder, in so many files at most; the rounds are about the logarithm of the longest path.
    """
    now = common.cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), tag, files)
    while not finished(now):
        both = now.filter("u <> v").unionByName(now.filter("u <> v").select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = lowest(both).filter("v > u").select(F.col("v").alias("u"), F.col("low").alias("v")).distinct()
        # small star: only neighbours below
        kept = lowest(large)
        small = kept.select(F.col("v").alias("u"), F.col("low").alias("v")).unionByName(kept.select("u", F.col("low").alias("v"))).distinct()
        now = common.cut(small.unionByName(now.filter("u = v")).distinct(), tag, files)
    pairs = now.filter("u <> v")
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(pairs.select(F.col("v").alias("node"), F.col("v").alias("label"))).groupBy("node").agg(F.min("label").alias("label"))
