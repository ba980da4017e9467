"""Mixing sources to target weights by systematic sampling.

The expected copies of a document are target / size of its source. Their prefix sum over the documents of a source,
plus one random offset of the source, crosses as many integers as the document gets copies. Documents are summed in
the order of (class of size, hash bucket, hash), so that the copies spread evenly over all sizes and the words taken
come near the target. The prefix sum is a rank times the rate; ranks come from counts by class and bucket, so that no
task holds a whole source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tallykeep.llm import common

#: The weights of the sources in order, repeating.
WEIGHTS = (3, 1, 2)
WORDS = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    """Runs of bytes other than \\x20 and \\x09-\\x0D: starts are counted. Null: 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)).cast("long"), F.lit(0).cast("long"))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, total: float = 1.5, most: float = 2.0) -> DataFrame:
    """sizes(source, source_size), one row for each source, to which target is added.

    Sources by code point, null last, weigh weights, repeating. All targets sum to total times the sizes; a target
    stops at most times its size and the excess goes to the others by weight, until none is above.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    by_need = Window.orderBy(most * F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    before = by_need.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    # all but those capped before share what is left; the level is the highest such share for a unit of weight
    rows = sizes.withColumn("weight", weight).withColumn("capped", F.coalesce(F.sum("source_size").over(before), F.lit(0))).withColumn("weighed", F.coalesce(F.sum("weight").over(before), F.lit(0)))
    level = (total * F.sum("source_size").over(everything) - most * F.col("capped")) / (F.sum("weight").over(everything) - F.col("weighed"))
    rows = rows.withColumn("level", level).withColumn("level", F.max("level").over(everything))
    return rows.select("source", "source_size", F.least(most * F.col("source_size"), F.col("level") * F.col("weight")).cast("double").alias("target"))


def copies(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, total: float = 1.5, most: float = 2.0, seed: int = 0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(doc_id, source, size, source_size, target, copies) for each row; copies is the times the mix takes it.

    Null sources are one source, the last. Null texts have size 0. Equal ids with equal texts may swap copies; else
    reruns agree. No row gets over ceil(most) copies. Only ids, sources and sizes are shuffled.
    """
    rows = docs.select(docs[id_col].alias("doc_id"), docs[source_col].alias("source"), word_count(docs[text_col]).alias("size"))
    goal = targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), weights, total, most)
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    bits = F.length(F.bin("size"))
    # 16 classes to each doubling
    rows = rows.withColumn("class", bits * 64 + F.call_function("shiftright", F.col("size"), F.greatest(bits - 5, F.lit(0)))).withColumn("key", key).withColumn("bucket", F.substring("key", 1, 3))
    group = ["source", "class", "bucket"]
    counts = rows.groupBy(*group).agg(F.count(F.lit(1)).alias("n"))
    in_class = counts.withColumn("before", F.sum("n").over(Window.partitionBy("source", "class").orderBy("bucket")) - F.col("n"))
    classes = counts.groupBy("source", "class").agg(F.sum("n").alias("n"))
    of_class = classes.select("source", "class", (F.sum("n").over(Window.partitionBy("source").orderBy("class")) - F.col("n")).alias("below"))
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy("key", "doc_id", "size")))
    joined = ranked.alias("r").join(in_class.alias("c"), on_keys("r", "c", group)).join(of_class.alias("o"), on_keys("r", "o", group[:2])).join(goal.alias("g"), on_keys("r", "g", group[:1]))
    offset = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce("r.source", F.lit("")))), 1, 8), 16, 10).cast("double") / 4294967296.0
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    upto = F.col("rank") + F.col("before") + F.col("below")
    drawn = F.floor(upto * rate + offset) - F.floor((upto - 1) * rate + offset)
    return joined.select("r.doc_id", "r.source", "size", "source_size", "target", drawn.cast("long").alias("copies"))


def on_keys(a: str, b: str, keys: list[str]) -> Column:
    on = F.lit(True)
    for k in keys:
        on = on & F.col(f"{a}.{k}").eqNullSafe(F.col(f"{b}.{k}"))
    return on


def mixed(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The mix itself: each row of docs as often as it is taken. Rows that share an id are taken equally often, by one draw for the id."""
    taken = copies(docs, id_col=id_col, **options).groupBy("doc_id").agg(F.max("copies").alias("copies")).filter("copies > 0")
    both = common.packed(docs).join(taken, F.col(f"doc.`{id_col}`").eqNullSafe(F.col("doc_id")))
    return both.select("doc", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("doc.*")


COPIES_SQL = f"""
WITH r AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '{WORDS}')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM r GROUP BY source),
w AS (SELECT *, [3, 1, 2][((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3) + 1] AS weight FROM s),
c AS (SELECT *, coalesce(sum(source_size) OVER b, 0) AS capped, coalesce(sum(weight) OVER b, 0) AS weighed FROM w
      WINDOW b AS (ORDER BY 2.0 * source_size / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT *, (CAST(1.5 AS DOUBLE) * CAST(sum(source_size) OVER () AS DOUBLE) - CAST(2.0 AS DOUBLE) * CAST(capped AS DOUBLE)) / CAST(sum(weight) OVER () - weighed AS DOUBLE) AS level FROM c),
g AS (SELECT source, source_size, least(CAST(2.0 AS DOUBLE) * source_size, max(level) OVER () * weight) AS target FROM l),
k AS (SELECT *, md5(CAST(doc_id AS VARCHAR)) AS key, length(bin(size)) * 64 + (size >> greatest(length(bin(size)) - 5, 0)) AS class FROM r),
n AS (SELECT k.*, row_number() OVER (PARTITION BY source ORDER BY class, substr(key, 1, 3), key, doc_id, size) AS upto FROM k),
d AS (SELECT n.*, g.source_size, g.target, CASE WHEN g.source_size > 0 THEN g.target / g.source_size ELSE 0.0 END AS rate,
      CAST(('0x' || substr(md5('0|' || coalesce(n.source, '')), 1, 8)) AS BIGINT) / CAST(4294967296.0 AS DOUBLE) AS u
      FROM n JOIN g ON n.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target, CAST((floor(upto * rate + u) - floor((upto - 1) * rate + u)) * size AS BIGINT) AS taken FROM d
"""
