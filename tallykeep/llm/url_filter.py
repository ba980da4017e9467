"""URL filter: host and path rules, and gradient-boosted trees on lexical features where no rule fits.

Only DataFrame and SQL functions and Spark's own tree learner run here. The labelled URLs are those that a rule
decides; the trees learn from at most about TRAIN_ROWS distinct ones of them, chosen by a hash. Besides lengths, depth,
digits, entropies and parameters a URL has statistics: how often, and with what share of blocked ones, the host's last
label, the path's first directory, and both together are among the labelled URLs. A training row's statistics leave out
the rows of its own fold, itself among them, and each fold but one is trained as if other statistics of it were unseen, so
that the trees also learn to judge hosts and directories, and pairs of them, that no labelled URL has.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml.classification import GBTClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.llm import common

#: Fixed values: (host, path, verdict).
RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))
TRAIN_ROWS = 20_000
LOWER = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: Column) -> Column:
    """After the first :// up to / ? # or the end, A-Z lower-cased; empty without ://."""
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(after_scheme(url), "/", 1)).otherwise("")
    return F.coalesce(F.translate(F.substring_index(F.substring_index(rest, "?", 1), "#", 1), *LOWER), F.lit(""))


def after_scheme(url: Column) -> Column:
    return F.substring(url, F.instr(url, "://") + 3, F.length(url))


def path_of(url: Column) -> Column:
    """Behind the host up to ? # or the end; empty without ://."""
    clean = F.substring_index(F.substring_index(after_scheme(url), "?", 1), "#", 1)
    return F.coalesce(F.when((F.instr(url, "://") > 0) & (F.instr(clean, "/") > 0), F.substring(clean, F.instr(clean, "/"), F.length(clean))).otherwise(""), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """The longest (host and path) of the rules that fit: the host or a subdomain of it, and a path that starts with the rule's. Null if none."""
    fits = None
    for h, p, _ in sorted(rules, key=lambda r: -len(r[0] + r[1])):
        one = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        fits = F.when(one, h + p) if fits is None else fits.when(one, h + p)
    return fits if fits is not None else F.lit(None).cast("string")


def verdict_of(rule: Column, rules=RULES) -> Column:
    verdict = None
    for h, p, v in rules:
        verdict = F.when(rule == h + p, v) if verdict is None else verdict.when(rule == h + p, v)
    return verdict if verdict is not None else F.lit(None).cast("string")


def entropy(text: Column) -> Column:
    """Bits for each character."""
    n = F.length(text)
    share = lambda c: (n - F.length(F.replace(text, c))) / n
    return F.coalesce(F.aggregate(F.array_distinct(F.split(text, "")), F.lit(0.0), lambda s, c: s - F.when(F.length(c) > 0, share(c) * F.log2(share(c))).otherwise(0.0)), F.lit(0.0))


def counted(text: Column, pattern: str) -> Column:
    return F.regexp_count(text, F.lit(pattern)).cast("double")


def features(url: Column) -> dict[str, Column]:
    text = F.coalesce(url, F.lit(""))
    host, path = F.col("host"), F.col("path")
    n = F.greatest(F.length(text), F.lit(1))
    return {
        "f_length": F.length(text).cast("double"),
        "f_host_length": F.length(host).cast("double"),
        "f_labels": counted(host, r"\."),
        "f_depth": counted(path, "/"),
        "f_path_length": F.length(path).cast("double"),
        "f_digits": counted(text, "[0-9]") / n,
        "f_host_hyphens": counted(host, "-"),
        "f_entropy": entropy(text),
        "f_host_entropy": entropy(host),
        "f_parameters": F.when(F.instr(text, "?") > 0, counted(text, "[&]") + 1).otherwise(0.0),
        "f_fragment": (F.instr(text, "#") > 0).cast("double"),
        "f_ending": counted(path, r"\.[A-Za-z0-9]+$"),
        "f_secure": F.lower(text).startswith("https:").cast("double"),
    }


#: Folds of training rows; statistics are smoothed by so many rows of the mean; the folds in which a statistic is hidden.
FOLDS, SMOOTHED = 5, 4
HIDDEN = {"suffix": (0, 1), "directory": (0, 2), "both": (0, 1, 2, 3)}


def statistics_keys() -> dict[str, Column]:
    suffix = F.substring_index(F.col("host"), ".", -1)
    directory = F.substring_index(F.substring(F.col("path"), F.lit(2), F.length("path")), "/", 1)
    return {"suffix": suffix, "directory": directory, "both": F.concat(suffix, F.lit("/"), directory)}


@dataclass
class Learned:
    """Trees, the numbers of labelled and of blocked URLs for each value of a statistic, and the share of blocked ones. Without labels of both kinds there are no trees."""

    model: object | None
    totals: dict[str, DataFrame]
    mean: float


def drawn(column: Column, share: float) -> Column:
    """Whether a row is in a share of all, by 63 bits of a hash, so that a share of billions of rows still is one."""
    return F.shiftrightunsigned(F.xxhash64(column), 1) <= F.lit(min(2**63 - 1, int(share * 2**63)))


def parsed(pages: DataFrame, id_col: str, url_col: str, rules) -> DataFrame:
    """(page_id, url, host, path, rule, by_rule)."""
    url = pages[url_col]
    rows = pages.select(pages[id_col].alias("page_id"), url.alias("url"), host_of(url).alias("host"), path_of(url).alias("path"))
    return rows.withColumn("rule", rule_of(F.col("host"), F.col("path"), rules)).withColumn("by_rule", verdict_of(F.col("rule"), rules))


def labelled(rows: DataFrame) -> DataFrame:
    """(url, host, path, label) of the distinct URLs that a rule decides; label 1 is block."""
    decided = rows.filter("by_rule IS NOT NULL").groupBy("url").agg(*[F.first(c).alias(c) for c in ("host", "path", "by_rule")])
    return decided.select("url", "host", "path", (F.col("by_rule") == "block").cast("double").alias("label"))


def described(rows: DataFrame, counts: dict[str, tuple[Column, Column]], mean: float) -> DataFrame:
    """rows with all features; counts: for each statistic the numbers of labelled and of blocked URLs."""
    made = features(F.col("url"))
    for name, (seen, block) in counts.items():
        made |= {f"f_{name}_seen": F.log1p(seen), f"f_{name}_rate": (block + SMOOTHED * mean) / (seen + SMOOTHED)}
    return rows.withColumns(made)


def assembler() -> VectorAssembler:
    return VectorAssembler(inputCols=[*features(F.lit("")), *[f"f_{n}_{x}" for n in statistics_keys() for x in ("seen", "rate")]], outputCol="features")


def learned(train: DataFrame, trees: int, depth: int, seed: int) -> Learned:
    """Trees from labelled URLs (url, host, path, label), a bounded number of them."""
    about = train.agg(F.avg("label").alias("mean"), F.count_distinct("label").alias("kinds")).first()
    if about["kinds"] < 2:
        return Learned(None, {}, about["mean"] or 0.0)
    folds = train.withColumn("fold", F.pmod(F.xxhash64("url", F.lit(seed)), F.lit(FOLDS)))
    counts, totals = {}, {}
    for name, key in statistics_keys().items():
        # as many rows at most as there are training rows
        by_fold = common.cut(folds.groupBy(key.alias(name), "fold").agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum("label").alias("blocked")), f"url-{name}", 1)
        totals[name] = by_fold.groupBy(name).agg(F.sum("n").alias(f"{name}_n"), F.sum("blocked").alias(f"{name}_blocked"))
        own = by_fold.select(F.col(name).alias(f"{name}_own"), F.col("fold").alias(f"{name}_fold"), F.col("n").alias(f"{name}_own_n"), F.col("blocked").alias(f"{name}_own_blocked"))
        folds = folds.join(totals[name], key == F.col(name), "left").join(own, (key == F.col(f"{name}_own")) & (F.col("fold") == F.col(f"{name}_fold")), "left").drop(name)
        others = lambda c, name=name: F.when(F.col("fold").isin(*HIDDEN[name]), 0.0).otherwise(F.col(c.format("")) - F.col(c.format("own_")))
        counts[name] = (others(name + "_{}n"), others(name + "_{}blocked"))
    rows = assembler().transform(described(folds, counts, about["mean"])).select("features", "label").repartition(4)
    return Learned(GBTClassifier(maxIter=trees, maxDepth=depth, seed=seed).fit(rows), totals, about["mean"])


def scored(rows: DataFrame, known: Learned) -> DataFrame:
    """rows(url, host, path) with p_block."""
    if known.model is None:
        return rows.withColumn("p_block", F.lit(1.0 if known.mean == 1 else 0.0))
    counts = {}
    for name, key in statistics_keys().items():
        rows = rows.join(known.totals[name], key == F.col(name), "left").drop(name)
        counts[name] = (F.coalesce(f"{name}_n", F.lit(0.0)), F.coalesce(f"{name}_blocked", F.lit(0.0)))
    return known.model.transform(assembler().transform(described(rows, counts, known.mean))).withColumn("p_block", vector_to_array("probability")[1])


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES, train_rows: int = TRAIN_ROWS, trees: int = 20, depth: int = 4, seed: int = 7) -> DataFrame:
    """(page_id, host, path, rule, verdict, p_block) for each row.

    verdict is the rule's, else the trees' (p_block of at least 0.5: block). Null URLs and those without :// have
    empty hosts and paths, fit no rule and are judged by their features. Without labels of both kinds the trees can't
    be trained: the verdict is then the only label seen, or allow. Rows are kept as they are, repeated ones too. URLs
    of any length are read whole.
    """
    rows = parsed(pages, id_col, url_col, rules)
    known = labelled(rows)
    chosen = common.cut(known.filter(drawn(F.col("url"), train_rows / max(1, known.count()))), "url-train", 4)
    judged = scored(rows, learned(chosen, trees, depth, seed))
    return judged.select("page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("p_block") >= 0.5, "block").otherwise("allow")).alias("verdict"), "p_block")


def held_out(pages: DataFrame, url_col: str = "url", rules=RULES, every: int = 4, trees: int = 20, depth: int = 4, seed: int = 7) -> DataFrame:
    """(url, label, p_block) of every so many distinct labelled URLs, by trees that learned from the others."""
    known = labelled(parsed(pages, url_col, url_col, rules)).withColumn("part", F.pmod(F.xxhash64("url", F.lit("held out")), F.lit(every)))
    return scored(known.filter("part = 0").drop("part"), learned(known.filter("part <> 0").drop("part"), trees, depth, seed)).select("url", "label", "p_block")
