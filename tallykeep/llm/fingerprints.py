"""Document fingerprints: invertible Bloom lookup tables over paragraph digests.

A paragraph is a line; within a line also a run of sentences, which ends where the next sentence starts with one of the
letters B to D, so that an edit of a text of one long line doesn't change all of it. The 64-bit digests of a text's
different paragraphs are its keys. A table has three parts of as many cells each, a power of two; a key lies in one cell
of each part. A cell has the number of its keys and the exclusive ors of the keys and of their checks.

A fingerprint is the table of one text, in the least size from its first one on in which all its keys can be peeled out
again: a cell with one key names it, the key is taken out of its other cells, and so on. So it depends on the text alone,
and every key can be had from it. Two fingerprints subtract cell by cell, the larger folded to the size of the smaller;
what both have cancels, and peeling gives the other keys. Where that fails, as too many differ, both are peeled and made
anew in twice the larger size, and so on. Likeness is 1 - (keys that differ) / (all keys): a function of two fingerprints.

Cells are rows, all of a document in one partition, so peeling is a chain of aggregations without a shuffle. A round
handles one part, in which no key is in two cells. DataFrame and SQL functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tallykeep.llm import common

PARAGRAPH_ENDS = r"\n+|(?<=[.!?])\s+(?=[B-D])"
PARTS = 3
#: Cells of a part at least; of a part for each key at first, before it is made a power of two; rounds before a table counts as failed; doublings.
LEAST_CELLS, CELLS_PER_KEY, ROUNDS, RETRIES = 4, 1.0, 7, 16
#: Rows in a bucket of neighbouring ids, about, and buckets at most.
BUCKET_ROWS, MOST_BUCKETS = 128, 20_000
#: Documents for a file between steps.
FILE_ROWS = 8_000


def keys_of(text: Column) -> Column:
    """Digests of the different paragraphs of a text; none of an empty one."""
    return F.transform(F.array_distinct(F.array_remove(F.split(text, PARAGRAPH_ENDS), "")), lambda x: F.xxhash64(x))


def check_of(key: Column) -> Column:
    return F.hash(key, F.lit(77)).bitwiseAND(0x7FFFFFFF).cast("long")


def cell_of(key: Column, part: int, cells: Column) -> Column:
    return F.pmod(F.xxhash64(key, F.lit(part)), cells).cast("int") + part * cells.cast("int")


def buckets_of(key: Column, tie: Column, bounds: list[int], nulls: int) -> Column:
    """The place of a row's bucket in descending order of keys: how many bounds are above the key; rows without a key come behind all others, in nulls buckets by their tie.

    The bounds, at most MOST_BUCKETS, lie in groups, so that a row is compared with the first of each and then with one group.
    """
    width = max(1, int(len(bounds) ** 0.5))
    groups = [bounds[i : i + width] for i in range(0, len(bounds), width)]
    array = lambda xs: F.array(*[F.lit(x).cast("long") for x in xs])
    last = F.size(F.filter(array([g[-1] for g in groups]), lambda x: x > key)) if groups else F.lit(0)
    inner = F.get(F.array(*map(array, groups)), last) if groups else F.lit(None)
    own = last * width + F.coalesce(F.size(F.filter(inner, lambda x: x > key)), F.lit(0)) if groups else F.lit(0)
    return F.when(key.isNull(), len(groups) * width + 1 + F.floor((tie.cast("double") / 2.0**64 + 0.5) * nulls).cast("int")).otherwise(own).cast("int")


def with_next(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) with bucket, row (its place in the bucket) and extra: rows in descending order of ids, and behind those of each bucket the first of the next one (extra 1; behind the last the very first).

    Bounds of buckets are quantiles of the ids, so outlying ids don't matter; rows of one id are in one bucket.
    """
    about = docs.agg(F.count("doc_id").alias("n"), F.count_if(F.col("doc_id").isNull()).alias("nulls")).first()
    n = min(MOST_BUCKETS, about["n"] // BUCKET_ROWS)
    bounds = docs.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 10 * n)).first()[0] if n > 1 else []
    nulls = max(1, min(MOST_BUCKETS, about["nulls"] // BUCKET_ROWS))
    tie = F.xxhash64("text")
    own = buckets_of(F.col("doc_id"), F.col("tie"), sorted(set(bounds or []), reverse=True), nulls)
    keyed = docs.withColumn("tie", tie).withColumn("own", own)
    first = F.min(F.struct(F.col("doc_id").isNull(), F.bitwise_not("doc_id").alias("down"), F.col("tie").alias("tie")))
    # a row for each bucket
    tops = docs.select("doc_id", tie.alias("tie")).withColumn("own", own).groupBy("own").agg(first.alias("first"))
    tops = tops.select(F.col("first.down").alias("top"), F.col("first.tie").alias("top_tie"), F.col("own").alias("top_own"), F.coalesce(F.lag("own").over(Window.orderBy("own")), F.max("own").over(Window.partitionBy())).alias("sent_to"))
    on = F.bitwise_not("doc_id").eqNullSafe(F.col("top")) & (F.col("tie") == F.col("top_tie")) & (F.col("own") == F.col("top_own"))
    sent = keyed.join(F.broadcast(tops), on, "left")
    place = lambda bucket, extra: F.struct(F.col(bucket).alias("bucket"), F.lit(extra).alias("extra"))
    places = F.when(F.col("sent_to").isNotNull(), F.array(place("own", 0), place("sent_to", 1))).otherwise(F.array(place("own", 0)))
    rows = sent.select("doc_id", "text", "tie", F.explode(places).alias("p")).select("doc_id", "text", "tie", "p.bucket", "p.extra")
    order = Window.partitionBy("bucket").orderBy("extra", F.col("doc_id").desc_nulls_last(), "tie")
    return rows.withColumn("row", F.row_number().over(order)).withColumn("next_text", F.lead("text").over(order))


def edited(text: Column, following: Column) -> Column:
    """The last third replaced by as much from the start of the following text, or all of it."""
    third = F.floor(F.length(text) / 3).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - third), F.substring(following, F.lit(1), third))


def printed(cells: Column, table: Column) -> Column:
    """Cells of a part, then each cell that isn't empty as place, number of keys, keys and checks, in hexadecimal digits."""
    digits = lambda x: F.lower(F.hex(x))
    return F.concat_ws(";", cells.cast("string"), F.array_join(F.transform(table, lambda x: F.concat_ws(".", digits(x["cell"].cast("long")), digits(x["n"]), digits(x["k"]), digits(x["c"]))), ";"))


def size_for(keys: Column, per_key: float) -> Column:
    """The least power of two with so many cells for each key."""
    return F.greatest(F.lit(LEAST_CELLS), F.pow(2, F.ceil(F.log2(F.greatest(F.lit(1.0), F.size(keys) * per_key))))).cast("long")


BY = ["bucket", "row", "about"]
LIVE = "n <> 0 OR k <> 0 OR c <> 0"
TOTALS = (F.sum, F.bit_xor, F.bit_xor)


def item(pair: int, cells: Column, cell: Column, n: Column, k: Column, c: Column) -> Column:
    return F.struct(F.lit(pair).alias("pair"), cells.cast("long").alias("cells"), cell.cast("int").alias("cell"), n.cast("long").alias("n"), k.cast("long").alias("k"), c.cast("long").alias("c"))


def exploded(rows: DataFrame, items: Column) -> DataFrame:
    """rows(bucket, row, about) as the items of each, which are summed by cell, and one row (pair -1) that carries about; empty cells are left out."""
    zero = F.lit(0)
    own = F.array(item(-1, zero, F.lit(-3), F.lit(1), zero, zero))
    each = rows.select("bucket", "row", "about", F.explode(F.concat(own, items)).alias("x"))
    each = each.select("bucket", "row", F.when(F.col("x.pair") < 0, F.col("about")).alias("about"), "x.*")
    return each.groupBy(*BY, "pair", "cells", "cell").agg(*[f(c).alias(c) for f, c in zip(TOTALS, ("n", "k", "c"))]).filter(LIVE)


def placed(keys: Column, pair: int, cells: Column, sign: int = 1) -> Column:
    """The items of a table of keys."""
    one = lambda k: F.array(*[item(pair, cells, cell_of(k, p, cells), F.lit(sign), k, check_of(k)) for p in range(PARTS)])
    return F.flatten(F.transform(keys, one))


def folded(table: Column, size: Column, pair: int, cells: Column, sign: int = 1) -> Column:
    """The items of a table with size cells to a part, folded to fewer."""
    at = lambda x: F.floor(x["cell"] / size) * cells + F.pmod(F.pmod(x["cell"], size), cells)
    return F.transform(table, lambda x: item(pair, cells, at(x), x["n"] * sign, x["k"], x["c"]))


def peeled(table: DataFrame, rounds: int, digests: bool = False) -> DataFrame:
    """Cells -1 and -2 of a pair count the keys that only the first or only the second text has, and with digests are a row for each, which is own; the row with pair -1 comes out unchanged; any other cell was not peeled."""
    cells, key = F.col("cells"), F.col("k")
    made = lambda at, n, k, c, own=None: F.struct(at.cast("int").alias("cell"), n.cast("long").alias("n"), k.cast("long").alias("k"), c.cast("long").alias("c"), *([(F.lit(None) if own is None else own).cast("long").alias("own")] * digests))
    kept = ["own"] * digests
    zero = F.lit(0)
    if digests:
        table = table.withColumn("own", F.lit(None).cast("long"))
    for r in range(rounds):
        part = r % PARTS
        pure = (F.col("pair") >= 0) & (F.col("cell") >= part * cells) & (F.col("cell") < (part + 1) * cells) & (F.abs("n") == 1) & (F.col("c") == check_of(key)) & (F.col("cell") == cell_of(key, part, cells))
        out = [made(cell_of(key, p, cells), -F.col("n"), key, F.col("c")) for p in range(PARTS) if p != part]
        found = made(F.when(F.col("n") == 1, -1).otherwise(-2), F.lit(1), zero, zero, key)
        each = F.when(pure, F.array(*out, found)).otherwise(F.array(made(F.col("cell"), F.col("n"), key, F.col("c"), F.col("own") if digests else None)))
        rows = table.select(*BY, "pair", "cells", F.explode(each).alias("x")).select(*BY, "pair", "cells", "x.*")
        table = rows.groupBy(*BY, "pair", "cells", "cell", *kept).agg(*[f(c).alias(c) for f, c in zip(TOTALS, ("n", "k", "c"))]).filter(LIVE)
    return table


def of_pair(pair: int, cells: tuple[int, ...]) -> Column:
    return (F.col("pair") == pair) & F.col("cell").isin(*cells)


def left_of(pair: int) -> Column:
    return F.sum(((F.col("pair") == pair) & (F.col("cell") >= 0)).cast("long"))


def made(rows: DataFrame, rounds: int) -> DataFrame:
    """rows(bucket, row, about: with the keys a and e, and size_a and size_e) with table_a, table_e, and whether all keys of each can be peeled out."""
    a, e, size_a, size_e = (F.col(f"about.{c}") for c in ("a", "e", "size_a", "size_e"))
    table = exploded(rows, F.concat(placed(a, 0, size_a), placed(e, 1, size_e)))
    cells = lambda pair: F.array_sort(F.collect_list(F.when((F.col("pair") == pair) & (F.col("cell") >= 0), F.struct("cell", "n", "k", "c")))).alias(f"table_{'ae'[pair]}")
    own = F.first("about", ignorenulls=True).alias("about")
    whole = table.groupBy("bucket", "row").agg(own, cells(0), cells(1))
    carried = whole.select("bucket", "row", F.struct("about.*", "table_a", "table_e").alias("about"))
    alone = exploded(carried, F.concat(folded(F.col("about.table_a"), size_a, 0, size_a), folded(F.col("about.table_e"), size_e, 1, size_e)))
    return peeled(alone, rounds).groupBy("bucket", "row").agg(own, (left_of(0) == 0).alias("whole_a"), (left_of(1) == 0).alias("whole_e"))


#: Keys that peeling recovers: column, pair, cell.
DIGESTS = [("only_text_edited", 0, -1), ("only_edited", 0, -2), ("only_text_next", 1, -1), ("only_next", 1, -2)]


def differences(table: DataFrame, rounds: int, digests: bool) -> DataFrame:
    """(bucket, row, about, d_edited, d_next, left) of the pairs 0 and 1 in a table; with digests also DIGESTS."""
    count = lambda pair: F.sum(F.when(of_pair(pair, (-1, -2)), F.col("n")).otherwise(0))
    keys = [F.array_sort(F.collect_list(F.when(of_pair(pair, (cell,)), F.col("own")))).alias(name) for name, pair, cell in DIGESTS if digests]
    return peeled(table, rounds, digests).groupBy("bucket", "row").agg(F.first("about", ignorenulls=True).alias("about"), count(0).alias("d_edited"), count(1).alias("d_next"), (left_of(0) + left_of(1)).alias("left"), *keys)


def subtracted(rows: DataFrame) -> DataFrame:
    """The tables of each text less that of its edited text, and less that of the next text, in the smaller size of both."""
    a, e, b, size_a, size_e, size_b = (F.col(f"about.{c}") for c in ("table_a", "table_e", "table_b", "size_a", "size_e", "size_b"))
    one = lambda pair, x, size: F.concat(folded(a, size_a, pair, F.least(size_a, size)), folded(x, size, pair, F.least(size_a, size), -1))
    return exploded(rows, F.concat(one(0, e, size_e), one(1, b, size_b)))


def recovered(rows: DataFrame, rounds: int) -> DataFrame:
    """rows with the keys of all three tables, a, e and b, in about, each peeled out of its own table."""
    tables = [(F.col(f"about.table_{x}"), F.col(f"about.size_{x}")) for x in "aeb"]
    alone = exploded(rows, F.concat(*[folded(t, s, i, s) for i, (t, s) in enumerate(tables)]))
    keys = [F.collect_list(F.when(of_pair(i, (-1,)), F.col("own"))).alias(x) for i, x in enumerate("aeb")]
    found = peeled(alone, rounds, True).groupBy("bucket", "row").agg(F.first("about", ignorenulls=True).alias("about"), *keys)
    return found.select("bucket", "row", F.struct("about.*", "a", "e", "b").alias("about"))


def larger(rows: DataFrame, times: int) -> DataFrame:
    """The tables of rows with keys, made anew in so many times the larger size of both, and subtracted."""
    a, e, b, size_a, size_e, size_b = (F.col(f"about.{c}") for c in ("a", "e", "b", "size_a", "size_e", "size_b"))
    one = lambda pair, x, size: F.concat(placed(a, pair, F.greatest(size_a, size) * times), placed(x, pair, F.greatest(size_a, size) * times, -1))
    return exploded(rows, F.concat(one(0, e, size_e), one(1, b, size_b)))


def joined(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", cells_per_key: float = CELLS_PER_KEY, rounds: int = ROUNDS, digests: bool = False) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, tries) for each row.

    The edited text is the text with its last third replaced by the start of the next lower id's text. Null texts are
    empty; texts without keys are alike (1). Rows with equal ids follow each other by their texts' hashes; null ids
    come last. Ids must be whole numbers. tries: subtractions until both differences were peeled. With digests come the
    recovered ones, sorted: only_text_edited and only_edited are of the text and the edited text, only_text_next and
    only_next of the text and the next one.
    """
    rows = docs.select(docs[id_col].cast("long").alias("doc_id"), F.coalesce(docs[text_col], F.lit("")).alias("text"))
    files = 12 + docs.count() // FILE_ROWS
    new = F.when(F.col("extra") == 0, edited(F.col("text"), F.col("next_text")))
    base = with_next(rows).select("bucket", "row", "extra", "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2(new.cast("binary"), 256).alias("edited_sha256"), keys_of(F.col("text")).alias("a"), F.coalesce(keys_of(new), F.array().cast("array<bigint>")).alias("e"))
    sizes = [size_for(F.col(x), cells_per_key).alias(f"size_{x}") for x in "ae"]
    todo, parts, written = base.select("bucket", "row", F.struct("extra", "doc_id", "n_chars", "edited_sha256", "a", "e", *sizes).alias("about")), [], []
    facts = ["extra", "doc_id", "n_chars", "edited_sha256"]
    for _ in range(RETRIES):
        both = F.col("whole_a") & F.col("whole_e")
        tables = ["size_a", "size_e", "table_a", "table_e"]
        again = F.struct(*[f"about.{c}" for c in facts], "about.a", "about.e", *[F.when(F.col(f"whole_{x}"), F.col(f"about.size_{x}")).otherwise(F.col(f"about.size_{x}") * 2).alias(f"size_{x}") for x in "ae"])
        # keys are only written for texts that need a larger table
        one = common.cut(made(todo, rounds).select("bucket", "row", *[F.when(both, F.col(f"about.{c}")).alias(c) for c in (*facts, *tables)], F.when(~both, again).alias("again")), "fingerprints-made", files)
        parts.append(one.filter("again IS NULL").drop("again"))
        written.append(one)
        todo = one.filter("again IS NOT NULL").select("bucket", "row", F.col("again").alias("about")).repartition("bucket", "row")
        if todo.isEmpty():
            break
    else:
        raise RuntimeError("a table could not be peeled")
    common.freed(docs.sparkSession)
    order = Window.partitionBy("bucket").orderBy("row")
    following = [F.lead(c).over(order).alias(d) for c, d in (("size_a", "size_b"), ("table_a", "table_b"))]
    placed_rows = joined(parts).select("*", *following).filter("extra = 0")
    todo = placed_rows.select("bucket", "row", F.struct(*facts, "size_a", "size_e", "size_b", "table_a", "table_e", "table_b").alias("about"))
    # each key counts once in each of the parts
    keys = lambda x: F.aggregate(F.col(f"about.table_{x}"), F.lit(0).cast("long"), lambda s, c: s + c["n"]) / PARTS
    like = lambda d, x: F.when(keys("a") + keys(x) > 0, 1 - F.col(d) / (keys("a") + keys(x))).otherwise(1.0).cast("double")
    shown = {c: F.col(f"about.{c}") for c in facts[1:]} | {"fingerprint": printed(F.col("about.size_a"), F.col("about.table_a")), "edited_fingerprint": printed(F.col("about.size_e"), F.col("about.table_e"))}
    shown |= {"near_edited": like("d_edited", "e"), "near_next": like("d_next", "b")}
    names, parts = [name for name, *_ in DIGESTS if digests], []
    for tries in range(1, RETRIES + 1):
        table = subtracted(todo) if tries == 1 else larger(todo, 2 ** (tries - 1))
        done = common.cut(differences(table, rounds, digests).select(*[F.when(F.col("left") == 0, c).alias(n) for n, c in shown.items()], F.lit(tries).alias("tries"), *names, F.when(F.col("left") > 0, F.struct("bucket", "row", "about")).alias("again")), "fingerprints", files)
        parts.append(done.filter("again IS NULL").drop("again"))
        # whole rows move to where their cells will be summed
        todo = done.filter("again IS NOT NULL").select("again.bucket", "again.row", "again.about").repartition("bucket", "row")
        if todo.isEmpty():
            if tries == 1:
                common.dropped(*written)
            return joined(parts)
        common.freed(docs.sparkSession)
        if tries == 1:
            common.dropped(*written)
            todo = recovered(todo, rounds)
    raise RuntimeError("a difference could not be peeled")
