"""One query for each training-data operator, over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pyspark.sql import functions as F

from . import chat, decontaminate, langid, near_dedup, packing, permutation_index, pii, tokens, toxicity, url_rules
from .common import crc_fold


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# The rules that come before the mined ones.
URL_RULES = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]
CONTROL_TURN = "</s>[INST] ok [/INST]"


def op1_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages, labels = table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels")
    bad = labels.groupBy(F.col("doc_id").alias("page_id")).agg((F.min("quality") < 1).alias("bad"))
    return url_rules.judge(pages, pages.select("page_id", "url").join(bad, "page_id"), URL_RULES)


def op2_token_matrices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.pack_binary(table(spark, sf_dir, "documents"))


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    both = spark.createDataFrame([(-1, 0, "user", CONTROL_TURN), (-1, 1, "assistant", CONTROL_TURN)], "conv_id long, turn long, role string, text string")
    return chat.read_back(chat.format_turns(rows.unionByName(both)))


def op4_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return permutation_index.search(spark, table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.train(docs.where(crc_fold("doc_id", 4) != 2))
    held = docs.select("doc_id", "text", F.coalesce(crc_fold("doc_id", 4) == 2, F.lit(False)).alias("held_out"))
    return langid.identify(held, model).drop("text")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    lexicon, trees = toxicity.train(docs, labels.where(crc_fold("doc_id", 5) != 0))
    scored = toxicity.score(docs, lexicon, trees)
    return scored.select("doc_id", F.coalesce(crc_fold("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op7_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pii.digest(pii.find(docs, pii.learn_patterns(spark, docs)))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(spark, table(spark, sf_dir, "documents"))


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(spark, table(spark, sf_dir, "documents"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {f.__name__: f for f in (op1_url_rules, op2_token_matrices, op3_chat, op4_nearest_vectors, op5_language, op6_toxicity, op7_personal_data, op8_packing, op9_near_duplicates, op10_decontamination)}
