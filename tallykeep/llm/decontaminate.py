"""Benchmark decontamination by a prefix-filtered set join.

Every item gives windows of WIDTH consecutive words (an item with fewer words is one window). A document holds a
window only if it holds the window's rarest word; as all words of a window must be there, this one token is the
whole necessary prefix. Rarity is the count in all documents. Positions of such words are joined with the windows,
kept if the window fits in the document from there (length and position), and verified word for word.
DataFrame and SQL functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.llm import common

WIDTH = 10
#: What words are split by, and the letters that are folded.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Distinct windows up to which the benchmark side is broadcast (each of about 200 bytes) and its rare words are listed in the plan.
SMALL = 100_000


def words_of(text: Column) -> Column:
    """The words of a text; null has none."""
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), BETWEEN), "")


def windows_of(items: DataFrame, width: int, item_col: str, text_col: str) -> DataFrame:
    """(window: array of words, width, items: ids of the items that have it), each distinct window once."""
    words = items.select(items[item_col].cast("string").alias("item_id"), words_of(items[text_col]).alias("words")).filter("size(words) > 0")
    at = F.explode(F.sequence(F.lit(0), F.greatest(F.size("words") - width, F.lit(0))))
    one = words.select("item_id", "words", at.alias("i")).select("item_id", F.slice("words", F.col("i") + 1, width).alias("window"))
    return one.groupBy("window").agg(F.collect_set("item_id").alias("items")).withColumn("width", F.size("window"))


def with_rarest(windows: DataFrame, docs: DataFrame, small: bool) -> DataFrame:
    """windows with their rarest word in docs(words) as token and its place as offset; windows with a word that no document has are left out."""
    hint = F.broadcast if small else (lambda df: df)
    vocabulary = common.cut(windows.select(F.explode("window").alias("word")).distinct(), "decontaminate-words")
    counts = docs.select(F.explode("words").alias("word")).join(hint(vocabulary), "word").groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    known = windows.withColumn("id", F.xxhash64("window")).select("*", F.posexplode("window").alias("place", "word")).join(counts, "word", "left")
    best = F.min_by(F.struct("word", "place"), F.struct(F.coalesce("n", F.lit(0)), "place"))
    rows = known.groupBy("window").agg(F.first("items").alias("items"), F.first("width").alias("width"), best.alias("best"), F.min(F.coalesce("n", F.lit(0))).alias("least"))
    return rows.filter("least > 0").select("window", "items", "width", F.col("best.word").alias("token"), F.col("best.place").alias("offset"))


def covered(spans: Column) -> Column:
    """Positions in the union of (start, width) spans, sorted by start."""
    zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    step = lambda s, x: F.struct((s["n"] + F.greatest(x["start"] + x["width"] - F.greatest(s["end"], x["start"]), F.lit(0))).alias("n"), F.greatest(s["end"], x["start"] + x["width"]).alias("end"))
    return F.aggregate(spans, zero, step)["n"]


def contaminated(docs: DataFrame, items: DataFrame, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", small: int = SMALL) -> DataFrame:
    """(doc_id, n_words, n_hit, item_ids) for each row of docs; item_ids are the sorted ids, as strings, of items with a window in it.

    Null and empty texts have no words; empty items have no windows; items without an id count for hits but aren't
    listed. Repeated rows give repeated rows, and of equal items each is listed. Up to `small` distinct windows are
    broadcast; beyond, the words of documents are shuffled to the windows by token.
    """
    rows = docs.select(F.monotonically_increasing_id().alias("row"), docs[id_col].alias("doc_id"), words_of(docs[text_col]).alias("words"))
    windows = common.cut(windows_of(items, width, item_col, item_text_col), "decontaminate-windows")
    few = windows.count() <= small
    if not few:
        rows = common.cut(rows, "decontaminate-rows")
    windows = common.cut(with_rarest(windows, rows, few), "decontaminate-tokens")
    size = F.size("words")
    if few:
        tokens = [str(r[0]) for r in windows.select(F.xxhash64("token")).distinct().collect()] or ["0"]
        places = F.expr(f"CASE WHEN size(words) > 0 THEN filter(sequence(0, size(words) - 1), i -> xxhash64(words[i]) IN ({', '.join(tokens)})) END")
        at = rows.select("row", "doc_id", "words", places.alias("places")).select("row", "doc_id", "words", F.explode_outer("places").alias("place"))
        pairs = at.withColumn("token", F.when(F.col("place").isNotNull(), F.col("words")[F.col("place")])).join(F.broadcast(windows), "token", "left")
    else:
        found = rows.select("row", F.posexplode("words").alias("place", "token")).join(windows, "token").drop("token")
        pairs = rows.join(found, "row", "left")
    start = F.col("place") - F.col("offset")
    fits = (start >= 0) & (start + F.col("width") <= size)
    same = F.when(fits, F.slice("words", F.when(fits, start).otherwise(0) + 1, F.col("width")) == F.col("window"))
    hit = F.when(same, F.struct(start.alias("start"), F.col("width").alias("width"), F.col("items").alias("items")))
    checked = pairs.select("row", "doc_id", size.cast("long").alias("n_words"), hit.alias("hit"))
    grouped = checked.groupBy("row", "doc_id", "n_words").agg(F.array_sort(F.collect_list("hit")).alias("hits"))
    ids = F.array_sort(F.array_distinct(F.flatten(F.transform("hits", lambda x: x["items"]))))
    return grouped.select("doc_id", "n_words", covered(F.col("hits")).cast("long").alias("n_hit"), ids.alias("item_ids"))


def clean(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The rows of docs whose id has no hit."""
    bad = contaminated(docs, items, id_col=id_col, **options).filter("n_hit > 0").select(F.col("doc_id").alias("gone")).distinct()
    return common.without_ids(docs, common.cut(bad, "decontaminate-bad"), id_col)


WORDS_SQL = f"regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{BETWEEN.replace('[', '[^')}')"
HITS_SQL = f"""
WITH d AS (SELECT doc_id, {WORDS_SQL} AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item_id, {WORDS_SQL} AS w FROM benchmark),
i AS (SELECT DISTINCT item_id, w[s + 1:s + {WIDTH}] AS win FROM (SELECT item_id, w, UNNEST(range(greatest(len(w) - {WIDTH}, 0) + 1)) AS s FROM b WHERE len(w) > 0)),
k AS (SELECT DISTINCT len(win) AS n FROM i),
p AS (SELECT doc_id, n, UNNEST(range(len(w) - n + 1)) AS s, w FROM d, k WHERE len(w) >= n),
h AS (SELECT doc_id, s, n, item_id FROM (SELECT doc_id, s, n, w[s + 1:s + n] AS win FROM p) JOIN i USING (win)),
c AS (SELECT doc_id, count(DISTINCT place) AS n_hit FROM (SELECT DISTINCT doc_id, UNNEST(range(s, s + n)) AS place FROM h) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN t USING (doc_id)
"""
