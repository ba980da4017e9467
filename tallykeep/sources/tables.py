"""The given tables, prepared: facts with exact integer measures, dimensions with their hierarchies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallykeep.spec import Dimension, Hierarchy, StarSchema

#: The weights of the fingerprint that chooses rows of a batch.
FINGERPRINT = "(l_orderkey * 31 + l_partkey * 17 + l_suppkey * 13 + CAST(l_linenumber AS BIGINT) * 7 + rep * 101) % 1000"
REPLICAS = 10
STORE_LEVELS = Hierarchy("store", ("l_suppkey", "n_name", "r_name"), (("l_suppkey", "n_name"), ("n_name", "r_name")))
#: A partial order: brand, type and size of a part don't determine each other.
ITEM_LEVELS = Hierarchy("item", ("l_partkey", "p_brand", "p_type", "p_size"), (("l_partkey", "p_brand"), ("l_partkey", "p_type"), ("l_partkey", "p_size")))
DAY_LEVELS = Hierarchy("day", ("ship_day",), ())


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with whole quantities, prices in cents, taxes in basis points (0 is null), days, and the fingerprint h."""
    rows = read(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber",
        F.lit(0).cast("long").alias("rep"),
        F.col("l_quantity").cast("long").alias("qty"),
        F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        F.nullif(F.round(F.col("l_tax") * 10000).cast("long"), F.lit(0).cast("long")).alias("tax_bp"),
        F.col("l_shipdate").cast("date").alias("ship_day"),
    )
    return rows.withColumn("h", F.expr(FINGERPRINT))


def sale_dense(spark: SparkSession, sf_dir: str, replicas: int = REPLICAS) -> DataFrame:
    """Each row of sale several times with other quantities: about ten rows to a group of the finest view."""
    rows = sale(spark, sf_dir).withColumn("rep", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(replicas - 1).cast("long"))))
    return rows.withColumn("qty", F.expr("1 + (qty + 5 * rep) % 50")).withColumn("h", F.expr(FINGERPRINT))


def star(spark: SparkSession, sf_dir: str) -> StarSchema:
    supplier, nation, region = (read(spark, sf_dir, n) for n in ("supplier", "nation", "region"))
    store = supplier.join(nation, supplier["s_nationkey"] == nation["n_nationkey"]).join(region, nation["n_regionkey"] == region["r_regionkey"]).select(F.col("s_suppkey").alias("l_suppkey"), "n_name", "r_name")
    item = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand", "p_type", "p_size")
    return StarSchema(
        {
            "store": Dimension("store", store, "l_suppkey", STORE_LEVELS),
            "item": Dimension("item", item, "l_partkey", ITEM_LEVELS),
        }
    )


def orders_star(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, StarSchema]:
    """orders as a fact, customers as its dimension."""
    fact = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"), F.col("o_orderdate").cast("date").alias("order_day"), (F.col("o_orderkey") * 31 % 1000).alias("h"))
    customer = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment")
    return fact, StarSchema({"customer": Dimension("customer", customer, "o_custkey")})


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "events")
    return rows.select("event_id", "event_type", F.col("ts").cast("date").alias("day"), "ts", F.round(F.col("value") * 100).cast("long").alias("cents"), (F.get_json_object("props", "$.k").cast("long") % 10).alias("bucket"), (F.col("event_id") * 7 % 1000).alias("h"))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents with the quality of those that have a label."""
    labels = read(spark, sf_dir, "labels").select("doc_id", F.col("quality").cast("long").alias("quality"))
    return read(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars", (F.col("doc_id") * 13 % 1000).alias("h")).join(labels, "doc_id", "left")


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "conversations").select("conv_id", "role", "turn", F.length("text").cast("long").alias("chars"), ((F.col("conv_id") * 17 + F.col("turn") * 3) % 1000).alias("h"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    host = F.lower(F.regexp_extract("url", "^[a-z]+://([^/?#]*)", 1))
    return read(spark, sf_dir, "pages").select("page_id", host.alias("host"), F.length("html").cast("long").alias("chars"), (F.col("page_id") * 37 % 1000).alias("h"))


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each component, in millionths."""
    rows = read(spark, sf_dir, "embeddings").select("vec_id", "label", F.posexplode("embedding").alias("position", "x"), (F.col("vec_id") * 41 % 1000).alias("h"))
    return rows.select("vec_id", "label", "position", F.round(F.col("x").cast("double") * 1000000).cast("long").alias("micros"), "h")


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", F.round(F.col("c_acctbal") * 100).cast("long").alias("cents"), (F.col("c_custkey") * 19 % 1000).alias("h"))


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "benchmark").select("item_id", F.floor(F.length("text") / 50).cast("long").alias("bucket"), (F.col("item_id") * 29 % 1000).alias("h"))
