"""The range list that all partitions share: union of sub-ranges, made disjoint, or built in other ways for comparison."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import gaps, schemas
from .plans.ordered import cuts, next_key, running_sum


def raw(sub: DataFrame) -> DataFrame:
    """(lo, hi, support): distinct sub-ranges and how many partitions have each."""
    return sub.groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("support"))


def numbered(ranges: DataFrame) -> DataFrame:
    """Ascending range_id from 1; the list is as long as the directory, not the data."""
    return ranges.select(F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("lo")).alias("range_id"), "lo", "hi")


def elementary(raw_ranges: DataFrame) -> DataFrame:
    """Disjoint ranges by a cut at every end of every range."""
    edges = raw_ranges.select(F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-1).alias("d")))).alias("e")).select("e.*")
    points = edges.groupBy("at").agg(F.sum("d").alias("d"))
    borders = cuts(points, "at")
    depth = next_key(running_sum(points, "at", "d", "depth", borders), "at", "then", borders)
    return depth.where("depth > 0").select(F.col("at").alias("lo"), (F.col("then") - 1).alias("hi"))


def _sweep(rows: list[tuple[int, int]], pieces: bool) -> list[tuple[int, int]]:
    """Ranges in order of their ends: what earlier ones cover is taken out (``pieces``), or the whole range is dropped.

    Covered stretches form a stack, and a range takes those off that it reaches back over, so the pass is linear.
    """
    out, covered = [], []
    for hi, lo in rows:
        if not pieces:
            if not covered or lo > covered[-1][1]:
                covered.append((lo, hi))
                out.append((lo, hi))
            continue
        at, start = hi, lo
        while covered and covered[-1][1] >= lo - 1:
            a, b = covered.pop()
            if b < at:
                out.append((max(b + 1, lo), at))
            at = min(at, a - 1)
            start = min(start, a)
        if at >= lo:
            out.append((lo, at))
        covered.append((start, hi))
    return out


def _swept(raw_ranges: DataFrame, pieces: bool) -> DataFrame:
    def one(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [r for b in batches for r in zip(b.column("hi").to_pylist(), b.column("lo").to_pylist(), strict=True)]
        out = _sweep(sorted(rows), pieces)
        yield pa.RecordBatch.from_arrays([pa.array([lo for lo, _ in out], pa.int64()), pa.array([hi for _, hi in out], pa.int64())], ["lo", "hi"])

    # At most k ranges a partition: the list is bounded by partitions, not by data, and the pass is linear.
    return raw_ranges.select("lo", "hi").coalesce(1).mapInArrow(one, "lo long, hi long")


def remainder(raw_ranges: DataFrame) -> DataFrame:
    """Disjoint ranges in order of ends: each range enters with the parts that no earlier one covers."""
    return _swept(raw_ranges, True)


def schedule_only(raw_ranges: DataFrame) -> DataFrame:
    """Interval scheduling: a range that meets an earlier one is dropped.  It loses values, so it serves comparison, never pruning."""
    return _swept(raw_ranges, False)


def disjoint(raw_ranges: DataFrame, mode: str = "remainder") -> DataFrame:
    """(range_id, lo, hi) by ``remainder`` or ``elementary``."""
    return numbered(remainder(raw_ranges) if mode == "remainder" else elementary(raw_ranges))


def drop_empty(directory: DataFrame, stats: DataFrame) -> DataFrame:
    """Without the ranges that no partition has a value in; they would only take up bits."""
    return numbered(directory.join(stats.where(F.size("active") > 0).select("range_id"), "range_id", "left_semi"))


def single_phase(massed: DataFrame, m: int) -> DataFrame:
    """(range_id, lo, hi): the whole column's value set cut at once at its m - 1 costliest holes.

    Neighbours are found by bucketed windows, so no task sorts the whole column.
    """
    whole = massed.select("v", "c", "f").distinct()
    borders = cuts(whole, "v")
    keyed = next_key(whole, "v", "right_v", borders)
    right = whole.select(F.col("v").alias("right_v"), (F.col("f") - F.col("c")).alias("before"))
    holes = keyed.join(right, "right_v").select("v", "right_v", (F.col("before") - F.col("f")).alias("cost")).where("cost > 0")
    chosen = holes.orderBy(F.desc("cost"), "v").limit(max(0, m - 1))
    ends = whole.agg(F.min("v").alias("a"), F.max("v").alias("b")).where("a is not null")
    starts = chosen.select(F.col("right_v").alias("lo")).union(ends.select("a"))
    stops = chosen.select(F.col("v").alias("hi")).union(ends.select("b"))
    w = Window.partitionBy(F.lit(0))
    a = starts.select("lo", F.row_number().over(w.orderBy("lo")).alias("range_id"))
    b = stops.select("hi", F.row_number().over(w.orderBy("hi")).alias("range_id"))
    return a.join(b, "range_id").select("range_id", "lo", "hi")


def equal_width(values: DataFrame, m: int) -> DataFrame:
    """(range_id, lo, hi): m ranges of equal width over the hull."""
    low, high = gaps.universe_bounds(values)
    n = min(m, high - low + 1)
    return values.sparkSession.range(n).select((F.col("id") + 1).cast("int").alias("range_id"), F.expr(f"{low}L + (id * {high - low + 1}L) div {max(1, n)}L").alias("lo"), F.expr(f"{low}L + ((id + 1) * {high - low + 1}L) div {max(1, n)}L - 1").alias("hi"))


def equal_depth(values: DataFrame, m: int) -> DataFrame:
    """(range_id, lo, hi): m ranges with as many distinct values each, as nearly as can be.

    Ranks come from bucketed running sums; the first buckets get the extra values, as ntile deals them.
    """
    whole = values.select("v").distinct().withColumn("one", F.lit(1))
    n = whole.count()
    ranked = running_sum(whole, "v", "one", "rank").withColumn("rank", F.col("rank") - 1)
    size, extra = divmod(n, m)
    border = extra * (size + 1)
    tile = F.when(F.col("rank") < border, F.expr(f"rank div {size + 1}")).otherwise(F.lit(extra) + F.expr(f"(rank - {border}) div {max(1, size)}"))
    cut = ranked.groupBy((tile + 1).cast("int").alias("range_id")).agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
    return cut.select("range_id", "lo", "hi")


def literal(spark, ranges: list[tuple[int, int]]) -> DataFrame:
    return spark.createDataFrame([(i, lo, hi) for i, (lo, hi) in enumerate(sorted(ranges), 1)], schemas.DIRECTORY)
