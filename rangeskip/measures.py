"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import compaction
from .plans.lookup import small, within
from .signatures import WORD, n_words


def ratio(a: Column, b: Column) -> Column:
    """a / b rounded to six places; 0 where b is 0."""
    return F.when(b == 0, F.lit(0.0)).otherwise(F.round(a.cast("double") / b.cast("double"), 6))


def subrange_cost(sub: DataFrame, predicates: int, universe: int) -> DataFrame:
    """(part_id, n_sub, cost, normalised): popularity of the holes left inside sub-ranges, in predicate counts, and as a share."""
    return sub.groupBy("part_id").agg(F.count(F.lit(1)).alias("n_sub"), F.sum("cost").cast("bigint").alias("cost")).withColumn("normalised", ratio(F.col("cost"), F.lit(float(predicates) * universe)))


def directory_cost(st: DataFrame, partitions: int, predicates: int, universe: int, normalize: str = "mean") -> DataFrame:
    """One row (n_ranges, cost, normalised): popularity of missing values over all ranges and active partitions.

    ``mean`` divides by partitions and universe, ``universe`` by the universe alone.
    """
    by = float(predicates) * universe * (partitions if normalize == "mean" else 1)
    cost = F.coalesce(F.sum(compaction.range_cost()), F.lit(0)).cast("bigint")
    return st.agg(F.count(F.lit(1)).alias("n_ranges"), cost.alias("cost")).withColumn("normalised", ratio(F.col("cost"), F.lit(by)))


def raw_cost(raw: DataFrame, massed: DataFrame, steps: DataFrame) -> DataFrame:
    """(n_ranges, cost) of a list that may overlap: each range is charged by itself."""
    ranges = raw.select(F.row_number().over(_all("lo", "hi")).alias("range_id"), "lo", "hi")
    st = compaction.stats(ranges, massed, steps)
    return st.agg(F.count(F.lit(1)).alias("n_ranges"), F.sum(compaction.range_cost()).cast("bigint").alias("cost"))


def _all(*keys: str):
    from pyspark.sql import Window

    return Window.partitionBy(F.lit(0)).orderBy(*keys)


def hull_cost(directory: DataFrame, massed: DataFrame, steps: DataFrame) -> DataFrame:
    """One row (cost): as the directory cost, but only values inside a partition's own hull count as missing."""
    found = within(massed, directory)
    per = found.groupBy("range_id", "part_id", F.col("lo"), F.col("hi")).agg(F.sum("c").alias("held"))
    hull = massed.groupBy("part_id").agg(F.min("v").alias("a"), F.max("v").alias("b"))
    clipped = per.join(small(hull), "part_id").withColumn("x", F.greatest("lo", "a")).withColumn("y", F.least("hi", "b"))
    keyed = clipped.withColumn("id", F.struct("range_id", "part_id"))

    def mass(bound: str, out: str) -> DataFrame:
        return within(keyed.select("id", F.expr(bound).alias("at")), steps, "at").select("id", (F.col("cum_before") + F.col("cnt") * (F.col("at") - F.col("lo") + 1)).alias(out))

    below = within(keyed.select("id", F.col("x").alias("at")), steps, "at").select("id", (F.col("cum_before") + F.col("cnt") * (F.col("at") - F.col("lo"))).alias("fx"))
    both = keyed.select("id", "held").join(mass("y", "fy"), "id").join(below, "id")
    return both.agg(F.coalesce(F.sum(F.col("fy") - F.col("fx") - F.col("held")), F.lit(0)).cast("bigint").alias("cost"))


def gaps_preserved(values: DataFrame, directory: DataFrame) -> DataFrame:
    """(part_id, holes, preserved, share_of_holes, share_of_hull): absent values of the hull that the signature excludes.

    Excluded are those in ranges whose bit is off and those in no range; by widths, nothing is enumerated.
    """
    hull = values.groupBy("part_id").agg(F.min("v").alias("a"), F.max("v").alias("b"), F.count(F.lit(1)).alias("n"))
    active = within(values, directory).select("part_id", "lo", "hi").distinct().join(small(hull), "part_id")
    covered = active.groupBy("part_id").agg(F.sum(F.least("hi", "b") - F.greatest("lo", "a") + 1).alias("covered"))
    wide = F.col("b") - F.col("a") + 1
    out = hull.join(covered, "part_id").select("part_id", (wide - F.col("n")).alias("holes"), (wide - F.col("covered")).alias("preserved"), wide.alias("hull"))
    return out.select("part_id", "holes", "preserved", ratio(F.col("preserved"), F.col("holes")).alias("share_of_holes"), ratio(F.col("preserved"), F.col("hull")).alias("share_of_hull"))


def judged(prune: DataFrame, exact: DataFrame) -> DataFrame:
    """(pred_id, part_id, keep, hit)."""
    return prune.join(exact.withColumn("hit", F.lit(True)), ["pred_id", "part_id"], "left").withColumn("hit", F.coalesce("hit", F.lit(False)))


def false_positive_rate(prune: DataFrame, exact: DataFrame) -> DataFrame:
    """One row: pairs, kept, empty, false_hits, and false hits over empty pairs and over kept pairs."""
    counts = judged(prune, exact).agg(F.count(F.lit(1)).alias("pairs"), F.count_if("keep").alias("kept"), F.count_if(~F.col("hit")).alias("empty"), F.count_if(F.col("keep") & ~F.col("hit")).alias("false_hits"))
    return counts.withColumn("rate", ratio(F.col("false_hits"), F.col("empty"))).withColumn("rate_of_kept", ratio(F.col("false_hits"), F.col("kept")))


def false_negatives_of_classes(kept: DataFrame, exact: DataFrame, weights: DataFrame) -> DataFrame:
    """The same from kept and exact pairs of classes of equal predicates, each counted by its (pred_id, weight)."""
    lost = exact.join(kept, ["pred_id", "part_id"], "left_anti").join(weights, "pred_id")
    return lost.agg(F.coalesce(F.sum("weight"), F.lit(0)).cast("bigint").alias("false_negatives"))


def rates_of_classes(kept: DataFrame, exact: DataFrame, weights: DataFrame, partitions: int) -> DataFrame:
    """One row as ``false_positive_rate`` has it, from (pred_id, kept) and (pred_id, hit) of classes of equal predicates: arrays of part_id.

    No row is made for a pair: empty pairs are all but the hits, false hits the kept ones that are no hits.  The hints keep the arrays off
    the driver: in files they are so small that Spark would broadcast them.
    """
    none = F.array().cast("array<string>")
    sets = weights.join(kept.hint("merge"), "pred_id", "left").join(exact.hint("merge"), "pred_id", "left").withColumn("kept", F.coalesce("kept", none)).withColumn("hit", F.coalesce("hit", none))

    def total(x: Column) -> Column:
        return F.coalesce(F.sum(F.col("weight") * x), F.lit(0)).cast("bigint")

    counts = sets.agg(total(F.lit(partitions)).alias("pairs"), total(F.size("kept")).alias("kept"), total(F.lit(partitions) - F.size("hit")).alias("empty"), total(F.size("kept") - F.size(F.array_intersect("kept", "hit"))).alias("false_hits"))
    return counts.withColumn("rate", ratio(F.col("false_hits"), F.col("empty"))).withColumn("rate_of_kept", ratio(F.col("false_hits"), F.col("kept")))


def false_negatives(prune: DataFrame, exact: DataFrame) -> DataFrame:
    """One row (false_negatives), which must be 0."""
    return exact.join(prune.where("keep"), ["pred_id", "part_id"], "left_anti").agg(F.count(F.lit(1)).alias("false_negatives"))


def prune_counts(prune: DataFrame) -> DataFrame:
    """(pred_id, kept, pruned)."""
    return prune.groupBy("pred_id").agg(F.count_if("keep").alias("kept"), F.count_if(~F.col("keep")).alias("pruned"))


def false_hit_bound(st: DataFrame, partitions: int, predicates: int) -> DataFrame:
    """One row (bound): no more false hits per (predicate, partition) of the log that built the directory, on average."""
    return st.agg(ratio(F.coalesce(F.sum(compaction.range_cost()), F.lit(0)), F.lit(float(predicates * partitions))).alias("bound"))


def runs(words: Column) -> Column:
    """Runs of equal bits in a signature, the whole length of its words: what run-length coding stores."""
    bits = F.array_join(F.transform(words, lambda w: F.reverse(F.lpad(F.conv(w.cast("string"), 10, 2), WORD, "0"))), "")
    return F.length(F.regexp_replace(F.regexp_replace(bits, "0+", "0"), "1+", "1")).cast("bigint")


def memory(sigs: DataFrame, sub: DataFrame, m: int) -> DataFrame:
    """One row of bits: minmax, local ranges, signatures with their directory, and signatures by runs (16 bits a run)."""
    s = sigs.agg(F.count(F.lit(1)).alias("n"), F.sum(runs(F.col("words"))).alias("runs"))
    local = sub.agg(F.count(F.lit(1)).alias("k"))
    return s.crossJoin(local).select((F.col("n") * 128).alias("minmax_bits"), (F.col("k") * 128).alias("local_bits"), (F.col("n") * m + 128 * m).alias("signature_bits"), (F.col("runs") * 16 + 128 * m).alias("run_length_bits"))


def range_counts(raw: DataFrame, disjoint: DataFrame, compact: DataFrame) -> DataFrame:
    """(list, n_ranges) of the three successive lists."""
    return raw.agg(F.count(F.lit(1)).alias("n")).select(F.lit("raw").alias("list"), "n").union(disjoint.agg(F.count(F.lit(1))).select(F.lit("disjoint"), "count(1)")).union(compact.agg(F.count(F.lit(1))).select(F.lit("compact"), "count(1)")).select("list", F.col("n").alias("n_ranges"))


def words_per_signature(m: int) -> int:
    return n_words(m)
