"""What the shared directory is compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import workload
from .plans.lookup import BROADCAST_RANGES, overlapping, small, within


def minmax(values: DataFrame) -> DataFrame:
    """(part_id, lo, hi): the zone map."""
    return values.groupBy("part_id").agg(F.min("v").alias("lo"), F.max("v").alias("hi"))


def hits(log: DataFrame, ranges: DataFrame) -> DataFrame:
    """(pred_id, part_id) where some range of the partition meets the predicate: an equi-join on bins."""
    asked = log.select("pred_id", F.col("lo").alias("p_lo"), F.col("hi").alias("p_hi"))
    return overlapping(asked, ranges.select("part_id", "lo", "hi"), "p_lo", "p_hi").select("pred_id", "part_id").distinct()


def all_pairs(log: DataFrame, parts: DataFrame, hits: DataFrame) -> DataFrame:
    """(pred_id, part_id, keep) from the kept pairs."""
    every = parts.select("part_id").distinct().crossJoin(small(log.select("pred_id").distinct()))
    return every.join(hits.withColumn("hit", F.lit(True)), ["pred_id", "part_id"], "left").select("pred_id", "part_id", F.coalesce("hit", F.lit(False)).alias("keep"))


def minmax_prune(zone_map: DataFrame, log: DataFrame) -> DataFrame:
    return all_pairs(log, zone_map, hits(log, zone_map))


def local_prune(sub: DataFrame, log: DataFrame) -> DataFrame:
    """Each partition's own sub-ranges, compared range by range."""
    return all_pairs(log, sub, hits(log, sub))


def exact_hits(values: DataFrame, log: DataFrame, most_rows: int = BROADCAST_RANGES) -> DataFrame:
    """(pred_id, part_id) where some value really matches: the ground truth.

    Each predicate is a range that values look themselves up in, so no value meets a predicate of another bin.  More than ``most_rows``
    predicates in bins are shuffled, not broadcast.
    """
    asked = log.where("lo <= hi")
    bounds = values.agg(F.min("v").alias("a"), F.max("v").alias("b")).collect()[0]
    if bounds["a"] is None:
        return values.select(F.lit(0).cast("bigint").alias("pred_id"), "part_id").limit(0)
    clipped = asked.select("pred_id", F.greatest("lo", F.lit(bounds["a"])).alias("lo"), F.least("hi", F.lit(bounds["b"])).alias("hi")).where("lo <= hi")
    return within(values, clipped, most_rows=most_rows).select("pred_id", "part_id").distinct()


def exact_prune(values: DataFrame, log: DataFrame) -> DataFrame:
    return all_pairs(log, values, exact_hits(values, log))


def no_prune(values: DataFrame, log: DataFrame) -> DataFrame:
    return all_pairs(log, values, values.select("part_id").distinct().crossJoin(small(log.select("pred_id").distinct())).select("pred_id", "part_id"))


def _positions(v, bits: int, hashes: int):
    return F.array(*(F.pmod(F.xxhash64(v, F.lit(h)), F.lit(bits)) for h in range(hashes)))


def bloom(values: DataFrame, bits: int = 1024, hashes: int = 3) -> DataFrame:
    """(part_id, word_idx, word): a Bloom filter of each partition as words of 32 bits."""
    at = values.select("part_id", F.explode(_positions(F.col("v"), bits, hashes)).alias("at"))
    return at.groupBy("part_id", F.expr("at div 32").cast("int").alias("word_idx")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 32 as int))")).alias("word"))


def bloom_prune(filters: DataFrame, log: DataFrame, bits: int = 1024, hashes: int = 3) -> DataFrame:
    """Point predicates (lo = hi) against the filters; a longer interval is always kept."""
    points = log.where("lo = hi").select("pred_id", F.col("lo").alias("p"))
    asked = points.select("pred_id", "p", F.explode(F.array_distinct(_positions(F.col("p"), bits, hashes))).alias("at")).select("pred_id", "p", F.expr("at div 32").cast("int").alias("word_idx"), F.expr("shiftleft(1L, cast(at % 32 as int))").alias("bit"))
    need = asked.groupBy("pred_id", "p").agg(F.count(F.lit(1)).alias("need"))
    got = filters.join(small(asked), "word_idx").where(F.col("word").bitwiseAND(F.col("bit")) != 0).groupBy("pred_id", "p", "part_id").agg(F.count(F.lit(1)).alias("got"))
    hit = got.join(small(need), ["pred_id", "p"]).where("got = need").select("pred_id", "part_id").distinct()
    wide = log.where("lo < hi").select("pred_id").distinct().crossJoin(filters.select("part_id").distinct())
    return all_pairs(log, filters, hit.union(wide).distinct())


def adaptive_filter(values: DataFrame, log: DataFrame, leaves: int = 64) -> DataFrame:
    """(part_id, lo, hi, occupied): a range filter of each partition, refined where the log falls into emptiness.

    The hull is split in two again and again, the leaf whose empty values carry most popularity first, until the leaf budget is used.
    A task holds one partition's values and the log's step function over its hull; nothing of the log reaches the driver.
    """
    hulls = values.groupBy("part_id").agg(F.min("v").alias("a"), F.max("v").alias("b"))
    low, high = hulls.agg(F.min("a"), F.max("b")).collect()[0]
    if low is None:
        return values.sparkSession.createDataFrame([], "part_id string, lo long, hi long, occupied boolean")
    steps = workload.steps_of(log.where("lo <= hi"), low, high)
    own_steps = steps.join(small(hulls), (F.col("lo") <= F.col("b")) & (F.col("hi") >= F.col("a"))).select(F.col("part_id").alias("owner"), "lo", "cnt", "cum_before")

    def one(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        v, right = np.sort(left.column("v").to_numpy()), right.sort_by("lo")
        at, cnt, before = (right.column(c).to_numpy() for c in ("lo", "cnt", "cum_before"))
        held = np.concatenate([[0], np.cumsum(cnt[np.searchsorted(at, v, "right") - 1])])

        def through(x: int) -> int:
            i = int(np.searchsorted(at, x, "right")) - 1
            return int(before[i] + cnt[i] * (x - at[i] + 1)) if i >= 0 else int(before[0])

        def empty_mass(lo: int, hi: int) -> int:
            a, b = np.searchsorted(v, [lo, hi + 1])
            return through(hi) - through(lo - 1) - int(held[b] - held[a]) if a < b else 0

        tree = [(int(v[0]), int(v[-1]))]
        mass = [empty_mass(*tree[0])]
        while len(tree) < leaves and max(mass) > 0:
            i = int(np.argmax(mass))
            lo, hi = tree.pop(i)
            mass.pop(i)
            mid = (lo + hi) // 2
            for part in ((lo, mid), (mid + 1, hi)):
                tree.append(part)
                mass.append(empty_mass(*part) if part[0] < part[1] else 0)
        tree.sort()
        full = [bool(np.searchsorted(v, hi + 1) > np.searchsorted(v, lo)) for lo, hi in tree]
        return pa.table([pa.array([key[0].as_py()] * len(tree), pa.string()), pa.array([a for a, _ in tree], pa.int64()), pa.array([b for _, b in tree], pa.int64()), pa.array(full)], names=["part_id", "lo", "hi", "occupied"])

    return values.select("part_id", "v").groupBy("part_id").cogroup(own_steps.groupBy("owner")).applyInArrow(one, "part_id string, lo long, hi long, occupied boolean")


def adaptive_hits(filters: DataFrame, log: DataFrame) -> DataFrame:
    """(pred_id, part_id) of the kept pairs only."""
    return hits(log, filters.where("occupied"))


def adaptive_prune(filters: DataFrame, log: DataFrame) -> DataFrame:
    return all_pairs(log, filters, adaptive_hits(filters, log))
