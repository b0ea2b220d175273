"""Semi-join reduction and uniqueness checks with signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import scan, signatures
from .index import Index
from .plans.lookup import within


def semi_join_parts(keys: DataFrame, index: Index) -> DataFrame:
    """part_id of the partitions that share a range with some key (column v)."""
    words = signatures._word_rows(within(keys.select("v").distinct(), index.directory).select(F.lit(0).alias("q"), "range_id").distinct(), "q")
    asked = {r["word_idx"]: r["word"] for r in words.collect()}
    return signatures.survivors_of_one(index.signatures, [asked.get(i, 0) for i in range(signatures.n_words(index.m))])


def semi_join_reduce(fact: DataFrame, key: str, keys: DataFrame, index: Index) -> DataFrame:
    """``fact`` rows whose ``key`` is among ``keys`` (column v), from the partitions that can hold one.

    The signature of the build side is as long as the directory; the exact semi-join follows.
    """
    small = keys.select(F.col("v").alias(key)).distinct()
    return scan.keep_only(fact, semi_join_parts(keys, index)).join(small, key, "left_semi")


def unique_violations(table: DataFrame, key: str, batch: DataFrame, index: Index) -> DataFrame:
    """(v, in_table, in_batch) of the keys of an insert batch (column v) that are not unique.

    Only partitions whose bit for one of the keys is set are read, each key against its own ones.
    """
    counted = batch.where("v is not null").groupBy("v").agg(F.count(F.lit(1)).alias("in_batch"))
    asked = within(counted.select("v"), index.directory).select(F.col("v").alias("pred_id"), "range_id")
    words = asked.select("pred_id", F.expr(f"(range_id - 1) div {signatures.WORD}").cast("int").alias("i"), F.expr(f"shiftleft(1L, (range_id - 1) % {signatures.WORD})").alias("bit"))
    held = index.signatures.select("part_id", F.posexplode("words").alias("i", "w")).where("w <> 0")
    places = held.join(words, "i").where(F.col("w").bitwiseAND(F.col("bit")) != 0).select("part_id", F.col("pred_id").alias(key)).distinct()
    narrowed = scan.keep_only(table, places.select("part_id").distinct())
    found = narrowed.join(places, ["part_id", key]).groupBy(F.col(key).alias("v")).agg(F.count(F.lit(1)).alias("in_table"))
    joined = counted.join(found, "v", "left").withColumn("in_table", F.coalesce("in_table", F.lit(0)).cast("bigint"))
    return joined.where("in_table > 0 or in_batch > 1").select("v", "in_table", "in_batch")
