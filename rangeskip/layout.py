"""Physical partitions: a table with a part_id made from one of its columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def part_of(col: Column, unit: str) -> Column:
    """Partition id as text: month, day, hour, year and week of a timestamp, or the column itself (``value``)."""
    patterns = {"year": "yyyy", "month": "yyyy-MM", "day": "yyyy-MM-dd", "hour": "yyyy-MM-dd HH"}
    if unit in patterns:
        return F.date_format(col, patterns[unit])
    if unit == "week":
        return F.date_format(F.date_trunc("week", col), "yyyy-MM-dd")
    return col.cast("string")


def with_partition(df: DataFrame, expr: Column, unit: str = "month") -> DataFrame:
    return df.withColumn("part_id", part_of(expr, unit))


def with_width_partition(df: DataFrame, value: Column, low: float, high: float, parts: int) -> DataFrame:
    """Range partitions of equal width; what lies outside goes to the first or last one."""
    return df.withColumn("part_id", F.greatest(F.lit(1), F.least(F.lit(parts), F.width_bucket(value, F.lit(low), F.lit(high), F.lit(parts)))).cast("string"))


def write(df: DataFrame, path: str, sort: str | None = None) -> None:
    """One folder per partition.  Rows are dealt by part_id with a rebalance, which splits a hot partition over several tasks and puts small ones together."""
    dealt = df.hint("rebalance", F.col("part_id"))
    (dealt.sortWithinPartitions("part_id", *([sort] if sort else []))).write.mode("overwrite").partitionBy("part_id").parquet(path)
