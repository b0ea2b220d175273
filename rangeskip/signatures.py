"""Bit signatures of partitions and predicates over a shared directory, and pruning by their AND."""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .plans.lookup import overlapping, small, within

WORD = 32


def n_words(m: int) -> int:
    return -(-max(1, m) // WORD)


def _word_rows(pairs: DataFrame, key: str) -> DataFrame:
    """(key, word_idx, word) from (key, range_id) pairs; partial sums of bits before the shuffle."""
    bit = F.expr(f"shiftleft(1L, (range_id - 1) % {WORD})")
    return pairs.groupBy(key, F.expr(f"(range_id - 1) div {WORD}").cast("int").alias("word_idx")).agg(F.bit_or(bit).alias("word"))


def _as_array(words: DataFrame, key: str, m: int) -> DataFrame:
    held = words.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("word_idx", "word"))).alias("by_idx"))
    return held.select(key, F.transform(F.sequence(F.lit(0), F.lit(n_words(m) - 1)), lambda i: F.coalesce(F.col("by_idx")[i], F.lit(0).cast("bigint"))).alias("words"))


def pairs(values: DataFrame, directory: DataFrame) -> DataFrame:
    """(part_id, range_id): which partition has a value in which range."""
    return within(values, directory).select("part_id", "range_id").distinct()


def partitions(values: DataFrame, directory: DataFrame, m: int, nulls: DataFrame | None = None) -> DataFrame:
    """(part_id, has_null, words, n_set).  ``nulls`` adds partitions that hold nothing but nulls."""
    return from_pairs(pairs(values, directory), m, nulls)


def from_pairs(active: DataFrame, m: int, nulls: DataFrame | None = None) -> DataFrame:
    sig = _as_array(_word_rows(active, "part_id"), "part_id", m)
    empty = F.transform(F.sequence(F.lit(1), F.lit(n_words(m))), lambda _: F.lit(0).cast("bigint"))
    if nulls is not None:
        sig = sig.join(nulls, "part_id", "full").withColumn("words", F.coalesce("words", empty))
    flag: Column = F.coalesce("has_null", F.lit(False)) if nulls is not None else F.lit(False)
    return sig.select("part_id", flag.alias("has_null"), "words", F.aggregate(F.transform("words", lambda w: F.bit_count(w)), F.lit(0), lambda a, b: a + b).alias("n_set"))


def remap(active: DataFrame, mapping: DataFrame, m: int) -> DataFrame:
    """Signatures under a merged directory from the unmerged pairs and (range_id, new_id), without base data."""
    merged = active.join(small(mapping.select("range_id", "new_id")), "range_id").select("part_id", F.col("new_id").alias("range_id")).distinct()
    return from_pairs(merged, m)


def text(words: Column, m: int) -> Column:
    """The bits as text, bit 1 rightmost."""
    each = F.transform(F.reverse(words), lambda w: F.lpad(F.conv(w.cast("string"), 10, 2), WORD, "0"))
    return F.substring(F.array_join(each, ""), n_words(m) * WORD - m + 1, m)


def predicates(log: DataFrame, directory: DataFrame, m: int) -> DataFrame:
    """(pred_id, words) of every predicate of a log, those that meet no range included."""
    asked = log.select("pred_id", F.col("lo").alias("p_lo"), F.col("hi").alias("p_hi"))
    met = overlapping(asked, directory, "p_lo", "p_hi").select("pred_id", "range_id").distinct()
    words = _as_array(_word_rows(met, "pred_id"), "pred_id", m)
    none = F.transform(F.sequence(F.lit(1), F.lit(n_words(m))), lambda _: F.lit(0).cast("bigint"))
    return asked.select("pred_id").distinct().join(words, "pred_id", "left").select("pred_id", F.coalesce("words", none).alias("words"))


def encode_one(intervals: list[tuple[int, int]], ranges: list[tuple[int, int]]) -> list[int]:
    """Words of one predicate on the driver: a binary search over the disjoint ranges for each interval.

    Bits go by a range's place in ``ranges``, which need not ascend: a refresh puts new ranges behind the old ones.
    """
    words, order = [0] * n_words(len(ranges)), sorted(range(len(ranges)), key=lambda i: ranges[i])
    ends = [ranges[i][1] for i in order]
    for lo, hi in intervals:
        at = bisect_left(ends, lo)
        while at < len(order) and ranges[order[at]][0] <= hi:
            i = order[at]
            words[i // WORD] |= 1 << (i % WORD)
            at += 1
    return words


def meets(a: Column, b: Column) -> Column:
    return F.exists(F.zip_with(a, b, lambda x, y: x.bitwiseAND(y)), lambda w: w != 0)


def prune(sigs: DataFrame, asked: DataFrame) -> DataFrame:
    """(pred_id, part_id, keep) for every predicate and partition; the answer is the whole truth table, for measures."""
    both = sigs.select("part_id", "words").crossJoin(small(asked.select("pred_id", F.col("words").alias("asked"))))
    return both.select("pred_id", "part_id", meets(F.col("words"), F.col("asked")).alias("keep"))


def kept_sets(sigs: DataFrame, asked: DataFrame) -> DataFrame:
    """(pred_id, kept): the part_ids that each predicate keeps; predicates with equal words are compared once.

    The hint keeps the log off the driver: a stored table of words is so small in its files that Spark would broadcast it.
    """
    sets = asked.select("words").distinct().crossJoin(sigs.select("part_id", F.col("words").alias("own"))).where(meets(F.col("own"), F.col("words")))
    return asked.hint("merge").join(sets.groupBy("words").agg(F.collect_list("part_id").alias("kept")), "words").select("pred_id", "kept")


def survivors(sigs: DataFrame, asked: DataFrame) -> DataFrame:
    """(pred_id, part_id) of the kept pairs only: an equi-join on word positions, so pairs without a common word never meet."""
    a = sigs.select("part_id", F.posexplode("words").alias("i", "w")).where("w <> 0")
    b = asked.select("pred_id", F.posexplode("words").alias("i", "q")).where("q <> 0")
    return a.join(b, "i").where(F.col("w").bitwiseAND(F.col("q")) != 0).select("pred_id", "part_id").distinct()


def survivors_of_one(sigs: DataFrame, words: list[int], wants_null: bool = False) -> DataFrame:
    """part_id of the partitions that one predicate keeps."""
    hit = meets(F.col("words"), F.array(*(F.lit(w).cast("bigint") for w in words)))
    return sigs.where(hit | F.col("has_null") if wants_null else hit).select("part_id")


def prune_multi(kept: list[DataFrame], how: str = "and") -> DataFrame:
    """Survivors under several columns' predicates: all of them must keep a partition, or any."""
    out = kept[0]
    for k in kept[1:]:
        out = out.intersect(k) if how == "and" else out.union(k).distinct()
    return out


def refresh(sigs: DataFrame, directory: DataFrame, new_values: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(directory, signatures) after an append.

    Values in no range get new ranges behind the list (one from the least to the largest uncovered value between two ranges), so old
    bits keep their places; then bits are OR-ed in.  Both results must be published before the new rows.  Deletes leave bits set, which is safe.
    """
    held = directory.select("range_id", "lo", "hi")
    new = new_values.select("v").where("v is not null").distinct()
    low, high = new.agg(F.min("v"), F.max("v")).collect()[0]
    if low is None:
        return held, sigs
    # The spaces between the ranges, which is as long a list as the directory; a value looks up the one that it lies in.
    w = Window.partitionBy(F.lit(0)).orderBy("lo")
    between = held.select((F.lag("hi").over(w) + 1).alias("a"), (F.col("lo") - 1).alias("b")).select(F.coalesce("a", F.least(F.lit(low), "b")).alias("lo"), F.col("b").alias("hi"))
    behind = held.agg((F.max("hi") + 1).alias("lo")).select(F.coalesce("lo", F.lit(low)).alias("lo"), F.lit(high).alias("hi"))
    spaces = between.union(behind).where("lo <= hi")
    fresh = within(new, spaces).groupBy(F.col("lo").alias("space")).agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
    last = held.agg(F.coalesce(F.max("range_id"), F.lit(0)).alias("last"))
    numbered = fresh.crossJoin(F.broadcast(last)).select((F.col("last") + F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("lo"))).cast("int").alias("range_id"), "lo", "hi")
    grown = held.union(numbered)
    m = grown.count()
    added = _as_array(_word_rows(pairs(new_values, grown), "part_id"), "part_id", m).withColumnRenamed("words", "more")
    zero = F.lit(0).cast("bigint")
    joined = sigs.join(added, "part_id", "full").withColumn("words", F.zip_with(F.coalesce("words", F.array().cast("array<bigint>")), F.coalesce("more", F.transform(F.sequence(F.lit(1), F.lit(n_words(m))), lambda _: zero)), lambda a, b: F.coalesce(a, zero).bitwiseOR(F.coalesce(b, zero))))
    return grown, joined.select("part_id", F.coalesce("has_null", F.lit(False)).alias("has_null"), "words", F.aggregate(F.transform("words", lambda x: F.bit_count(x)), F.lit(0), lambda a, b: a + b).alias("n_set"))
