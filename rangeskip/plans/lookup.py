"""Range lookup and overlap joins as equi-joins on bins.

Ranges are copied into bins of equal width, so a value meets the few ranges of its bin only.  The width follows the hull of the ranges
and the sum of their lengths, so however they overlap n ranges make at most 3n rows (and one bin each).  The range side is broadcast if that number is small, and
shuffled otherwise: then by a hint, since Spark goes by the size of compressed files, before the copies into bins.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BROADCAST_RANGES = 500_000


def _binned(ranges: DataFrame, most_rows: int = BROADCAST_RANGES) -> tuple[DataFrame, int, bool]:
    n, least, most, length = ranges.agg(F.count(F.lit(1)), F.min("lo"), F.max("hi"), F.sum(F.col("hi").cast("double") - F.col("lo"))).collect()[0]
    width = max(1, (int(most or 0) - int(least or 0)) // max(1, 2 * n), int((length or 0) / max(1, 2 * n)))
    bins = F.explode(F.sequence(F.expr(f"lo div {width}"), F.expr(f"hi div {width}")))
    return ranges.withColumn("__bin", bins), width, 3 * n <= most_rows


def small(df: DataFrame, rows: int = BROADCAST_RANGES) -> DataFrame:
    """``df`` to be broadcast if a count shows it to have at most ``rows`` rows, and as it is otherwise."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def within(values: DataFrame, ranges: DataFrame, v: str = "v", how: str = "inner", most_rows: int = BROADCAST_RANGES) -> DataFrame:
    """Each row of ``values`` with the range [lo, hi] of ``ranges`` (disjoint or not) that holds its ``v``."""
    binned, width, few = _binned(ranges, most_rows)
    keyed = values.withColumn("__bin", F.expr(f"`{v}` div {width}"))
    side = (F.broadcast(binned) if few else binned.hint("merge")).withColumnRenamed("__bin", "__own")
    return keyed.join(side, (F.col("__bin") == F.col("__own")) & (F.col(v) >= F.col("lo")) & (F.col(v) <= F.col("hi")), how).drop("__bin", "__own")


def overlapping(left: DataFrame, ranges: DataFrame, lo: str, hi: str) -> DataFrame:
    """Each row of ``left`` (bounds in the columns that ``lo`` and ``hi`` name, not lo and hi) with every range that it overlaps, once."""
    binned, width, few = _binned(ranges)
    least, most = ranges.agg(F.min("lo"), F.max("hi")).collect()[0]
    if least is None:
        return left.crossJoin(ranges.limit(0))
    # Bounds outside the ranges are pulled in, so that open intervals need no more bins than the ranges have.
    first_bin, last_bin = (F.expr(f"{f}(`{c}`, {x}L) div {width}") for f, c, x in (("greatest", lo, least), ("least", hi, most)))
    keyed = left.where((F.col(lo) <= F.col(hi)) & (F.col(lo) <= most) & (F.col(hi) >= least)).withColumn("__a", first_bin)
    keyed = keyed.withColumn("__of", F.explode(F.sequence("__a", last_bin)))
    side = F.broadcast(binned) if few else binned.hint("merge")
    first = F.greatest(F.col("__a"), F.expr(f"lo div {width}"))
    meet = (F.col(lo) <= F.col("hi")) & (F.col(hi) >= F.col("lo"))
    joined = keyed.join(side, F.col("__of") == F.col("__bin")).where(meet & (F.col("__bin") == first))
    return joined.drop("__a", "__of", "__bin")

