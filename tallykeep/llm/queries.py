"""One query for each text operator, over whole tables; SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_file(name: str = "byte_bpe_50k.json") -> str:
    from tallykeep import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op3_secret_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.secrets import find_secrets

    found = F.col("found")
    base = F.filter(found, lambda x: x["base"])
    n = lambda kind: F.size(F.filter(found, lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    joined = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    return find_secrets(table(spark, sf_dir, "documents")).select("doc_id", n("assign"), n("access"), n("hex"), F.sha2(joined(base), 256).alias("base_sha256"), joined(found).alias("spans"))


def op4_systematic_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.mixing import copies

    return copies(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


def op5_url_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.url_filter import judge

    return judge(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op7_warc_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.warc import archived

    return archived(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op8_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.token_records import token_records

    return token_records(table(spark, sf_dir, "documents"), tokenizer_file()).select("doc_id", "start", "n_tokens", "ids_crc32")


def op1_toxic_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm import toxicity

    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def op10_prefix_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.decontaminate import contaminated

    rows = contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    ids = F.col("item_ids")
    return rows.select("doc_id", "n_words", "n_hit", F.size(ids).cast("long").alias("n_items"), F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op2_minhash_inverted_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.near_duplicates import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op9_passage_automata(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.passages import without_passages

    return without_passages(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op6_invertible_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tallykeep.llm.fingerprints import fingerprints

    return fingerprints(table(spark, sf_dir, "documents")).drop("tries")


def queries() -> dict:
    own = {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}
    own = dict(sorted(own.items(), key=lambda x: int(x[0][2:].split("_")[0])))
    import corpus_pipeline

    return own | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    import corpus_pipeline
    from tallykeep.llm import decontaminate, mixing, near_duplicates, passages, secrets, warc

    sql = {"op2_minhash_inverted_join": near_duplicates.LINKS_SQL, "op3_secret_automaton": secrets.SPANS_SQL, "op4_systematic_mix": mixing.COPIES_SQL, "op7_warc_segments": warc.PAGES_SQL, "op9_passage_automata": passages.KEPT_SQL, "op10_prefix_decontamination": decontaminate.HITS_SQL}
    return sql | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
