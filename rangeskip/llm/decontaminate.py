"""Benchmark decontamination by seeds that lose nothing, with DataFrame functions only.

Words are runs of letters and digits, lower-cased.  A document is contaminated if, on some diagonal, that is, with each word of
it against one of an item, a stretch of ``window`` words (or all of a shorter item) agrees at ``agree`` hundredths of its
positions or more.

A stretch of w words that may differ at k holds at most k + 1 runs of equal words, so its longest run has at least
(w - k) / (k + 1) of them, rounded up.  Runs of so many words, three at most, are the seeds of an item; by default it is three,
but two for items of 2, 4, 5 or 8 words and one for a single word.  Each of the k words takes a seed of q words from at most q places, so
w + 1 - q - k * q places still hit, and only diagonals with as many hits are compared.  Both bounds are exact: every stretch
that the rule accepts is found, for items of any length.

Nulls and texts without letters and digits have no seeds and are never contaminated.  Repeated documents are judged each by its own
row's text; rows that repeat a doc_id give one row if any of them is contaminated.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch

# Positions that each mask takes of a window of words, runs of one to three; items of SPAN words or more have seeds.
MASKS = ((0,), (0, 1), (0, 1, 2))
SPAN = 1
WINDOW = 24
AGREE = 75
BROADCAST_ROWS = 1_000_000  # of three or four numbers; larger sides are joined by a shuffle


def words(text: Column) -> Column:
    """Words as an array; empty for null or a text without letters and digits."""
    plain = F.trim(F.regexp_replace(F.lower(F.coalesce(text.cast("string"), F.lit(""))), r"[^\p{L}\p{N}]+", " "))
    return F.when(plain == "", F.array().cast("array<string>")).otherwise(F.split(plain, " "))


def seeds(hashed: Column, mask: int) -> Column:
    """(seed, at) for each window of an array of hashed words; the mask's number is hashed with them."""
    last = F.size(hashed) - F.lit(len(MASKS[mask]))
    made = F.transform(F.sequence(F.lit(0), last), lambda i: F.struct(F.xxhash64(F.lit(mask), *(F.get(hashed, i + p) for p in MASKS[mask])).alias("seed"), i.alias("at")))
    return F.when(last >= 0, made).otherwise(F.array().cast("array<struct<seed:bigint,at:int>>"))


def bounds(wide: int, agree: int) -> tuple[int, int]:
    """Mask of a stretch of ``wide`` words, and the hits that any accepted stretch has at least."""
    same = -(-agree * wide // 100)
    differ = wide - same
    q = max(1, min(len(MASKS), -(-same // (differ + 1))))
    return q - 1, max(1, wide + 1 - q - differ * q)


def row_key() -> Column:
    """Key of a row of documents: a hash of its id and text."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.col("text").cast("string"))


def contaminated(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, agree: int = AGREE) -> DataFrame:
    """doc_id, n_items, items (sorted item ids) and best_agreement of each contaminated document."""
    found = contaminated_rows(spark, docs, benchmark, window, agree)
    every = F.array_sort(F.array_distinct(F.flatten(F.collect_set("items"))))
    return found.groupBy("doc_id").agg(every.alias("items"), F.max("best").alias("best")).select("doc_id", F.size("items").cast("long").alias("n_items"), "items", F.round("best", 6).alias("best_agreement"))


def contaminated_rows(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, agree: int = AGREE) -> DataFrame:
    """row (the ``row_key``), doc_id, items and best: one row for each different contaminated row of ``docs``."""
    scratch = Scratch(spark, "leaks")
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), words(F.col("text")).alias("w"))
    items = scratch.put(items.where(F.size("w") >= SPAN).withColumn("h", F.transform("w", lambda x: F.xxhash64(x))), "items")
    wide = F.least(F.lit(window), F.size("h"))
    lengths = {r["n"]: bounds(r["n"], agree) for r in items.select(wide.alias("n")).distinct().collect()}
    masks = sorted({m for m, _ in lengths.values()})
    none = F.array().cast("array<struct<seed:bigint,at:int>>")
    own = [F.when(wide.isin([n for n, (k, _) in lengths.items() if k == m]), seeds(F.col("h"), m)).otherwise(none) for m in masks]
    least = F.coalesce(*(F.when(wide == n, F.lit(t)) for n, (_, t) in lengths.items()), F.lit(1))
    known = scratch.put(items.select("item_id", least.alias("least"), F.explode(F.concat(none, *own)).alias("s")).select("s.seed", "item_id", "least", F.col("s.at").alias("item_at")).distinct(), "seeds")
    size = known.count()

    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    base = base.withColumn("row", row_key())
    hashed = F.transform(words(F.col("text")), lambda x: F.xxhash64(x)).alias("h")
    found = base.select("doc_id", "row", hashed).select("doc_id", "row", F.explode(F.concat(none, *(seeds(F.col("h"), m) for m in masks))).alias("s")).select("doc_id", "row", "s.seed", F.col("s.at").alias("doc_at"))
    hits = found.join(F.broadcast(known) if size <= BROADCAST_ROWS else known, "seed")
    counted = hits.groupBy("doc_id", "row", "item_id", (F.col("doc_at") - F.col("item_at")).alias("shift"), "least").agg(F.count(F.lit(1)).alias("hits"))
    diagonals = scratch.put(counted.where("hits >= least").select("doc_id", "row", "item_id", "shift").distinct(), "diagonals")

    rows = scratch.put(diagonals.select("row").distinct(), "rows")
    some = base.join(F.broadcast(rows) if rows.count() <= BROADCAST_ROWS else rows, "row", "left_semi")
    texts = some.select("row", hashed).dropDuplicates(["row"])
    beside = items.groupBy("item_id").agg(F.first("h").alias("item"))
    small = F.broadcast(beside) if size <= BROADCAST_ROWS else beside
    pairs = diagonals.join(texts, "row").join(small, "item_id")
    same = F.transform("item", lambda x, i: F.coalesce((F.get("h", i + F.col("shift")) == x) & (i + F.col("shift") >= 0), F.lit(False)).cast("int"))
    stretch = F.least(F.lit(window), F.size("same"))
    sums = F.transform(F.sequence(F.lit(1), F.size("same") - F.col("wide") + 1), lambda i: F.aggregate(F.slice("same", i, F.col("wide")), F.lit(0), lambda a, b: a + b))
    judged = pairs.select("row", "doc_id", "item_id", same.alias("same")).withColumn("wide", stretch).withColumn("best", F.array_max(sums))
    judged = judged.where(F.col("best") * 100 >= F.lit(agree) * F.col("wide"))
    return judged.groupBy("row", "doc_id").agg(F.collect_set("item_id").alias("items"), F.max(F.col("best") / F.col("wide")).alias("best"))
