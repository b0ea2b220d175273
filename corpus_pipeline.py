"""A training corpus in five stages: language, near duplicates, benchmark leaks, personal data, packing.

Each stage takes (spark, docs, sf_dir), ``docs`` being what the stage before it kept, written as Parquet and read again.  All but the
last return the columns of ``docs``.  Rows are told apart by a hash of their id and text, never by the id alone, so rows that repeat an id or have
none are judged each by its own text; no stage reads columns but doc_id and text, and those that it does not change stay as they are.
The stage that changes texts in Python writes what it returns, in small Arrow batches, which bounds the memory of executors; the others
store the keys of the rows to drop, not copies of the rest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangeskip.llm import decontaminate, langid, near_dedup, packing, pii
from rangeskip.llm.common import Scratch, without

WIDTH = 5  # words of a shingle
KEY = "__row_key"


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is identified with enough confidence."""
    keyed = docs.withColumn(KEY, near_dedup.row_key())
    found = langid.with_prediction(keyed, langid.train(docs), "__found")
    rest = Scratch(spark, "language").put(found.where("not __found.accepted").select(KEY), "rejected")
    return without(keyed, rest, KEY).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the smallest id, once; documents without words stay.

    Of rows that repeat both id and text the one whose columns, written as JSON, come first stays.
    """
    scratch = Scratch(spark, "kept")
    found = scratch.put(near_dedup.judged(spark, docs, WIDTH).select(F.col("doc").alias(KEY), "head", (F.col("n_shingles") == 0).alias("empty")), "found")
    keyed = docs.withColumn(KEY, near_dedup.row_key())
    rest = without(keyed, found.where("not head"), KEY)
    again = scratch.put(found.where("head and not empty").groupBy(KEY).count().where("count > 1").select(KEY), "again")
    if again.isEmpty():
        return rest.select(*docs.columns)
    whole = F.struct(*docs.columns)
    first = rest.join(again, KEY, "left_semi").groupBy(KEY).agg(F.min_by(whole, F.to_json(whole)).alias("first")).select("first.*")
    return without(rest, again, KEY).select(*docs.columns).unionByName(first)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark passages."""
    found = decontaminate.contaminated_rows(spark, docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    keyed = docs.withColumn(KEY, decontaminate.row_key())
    return without(keyed, Scratch(spark, "leaked").put(found.select(F.col("row").alias(KEY)), "found"), KEY).select(*docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by its kind."""
    clean = pii.redacted(docs, pii.learn_patterns(spark, docs))
    if "n_chars" in docs.columns:
        clean = clean.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return Scratch(spark, "private").put(clean.select(*docs.columns), "clean")


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, packed into sequences."""
    return packing.pack(spark, docs, remembered=300_000)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("leaks", leaks), ("personal_data", personal_data), ("packed", packed)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each but the last is written to the shared folder and read again."""
    scratch = Scratch(spark, "corpus")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = scratch.put(docs, name)
            scratch.drop(*(x for x in list(scratch.paths) if x != name))
    return docs
