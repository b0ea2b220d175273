"""Value sets of partitions and the cost of the holes between their values."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .plans.lookup import within
from .plans.ordered import running_sum


def value_sets(df: DataFrame, part: Column, value: Column) -> DataFrame:
    """(part_id, v): the distinct ordinals of each partition; nulls lie outside the universe."""
    return df.select(part.alias("part_id"), value.alias("v")).where(F.col("v").isNotNull()).distinct()


def null_flags(df: DataFrame, part: Column, value: Column) -> DataFrame:
    """(part_id, has_null) of every partition, those without any value included."""
    return df.groupBy(part.alias("part_id")).agg(F.coalesce(F.bool_or(value.isNull()), F.lit(False)).alias("has_null"))


def universe_bounds(values: DataFrame) -> tuple[int, int]:
    """Smallest and largest ordinal; (0, -1) for an empty table."""
    low, high = values.agg(F.min("v"), F.max("v")).collect()[0]
    return (0, -1) if low is None else (low, high)


def guarded(predicates: int, low: int, high: int, partitions: int) -> bool:
    """Whether sums of popularity over the universe and all partitions stay within BIGINT."""
    return predicates * (high - low + 1) * max(1, partitions) < 2**62


def with_mass(values: DataFrame, steps: DataFrame, universe: str = "lattice") -> DataFrame:
    """``values`` with c, the count of predicates that v satisfies, and f, the mass of all values of the universe up to v.

    ``lattice``: every ordinal counts.  ``observed``: only ordinals that some partition holds; for identifiers so sparse that a lattice
    would overflow, and for maps that are not one-to-one.
    """
    if universe == "lattice":
        found = within(values, steps)
        return found.select(*values.columns, F.col("cnt").alias("c"), (F.col("cum_before") + F.col("cnt") * (F.col("v") - F.col("lo") + 1)).alias("f"))
    seen = within(values.select("v").distinct(), steps).select("v", F.col("cnt").alias("c"))
    return values.join(running_sum(seen, "v", "c", "f"), "v").select(*values.columns, "c", "f")


def positions(massed: DataFrame) -> DataFrame:
    """Every value of a partition with its index, its right neighbour, and the cost of the hole between them.

    cum is the cost of the partition's holes up to this one; right_v is null at the last value.
    """
    w = Window.partitionBy("part_id").orderBy("v")
    seen = massed.select("part_id", F.row_number().over(w).alias("idx"), F.col("v").alias("left_v"), F.lead("v").over(w).alias("right_v"), F.coalesce(F.lead(F.col("f") - F.col("c")).over(w) - F.col("f"), F.lit(0)).alias("cost"), F.first("v").over(w).alias("first_v"))
    return seen.withColumn("cum", F.sum("cost").over(Window.partitionBy("part_id").orderBy("left_v").rowsBetween(Window.unboundedPreceding, 0)))


def gap_costs(massed: DataFrame) -> DataFrame:
    """(part_id, idx, left_v, right_v, lo, hi, cost) of the holes: at least one ordinal wide."""
    holes = positions(massed).where("right_v - left_v > 1")
    return holes.select("part_id", "idx", "left_v", "right_v", (F.col("left_v") + 1).alias("lo"), (F.col("right_v") - 1).alias("hi"), "cost")
