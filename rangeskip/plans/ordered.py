"""Running sums and neighbours in a global order without a one-task window.

Rows are cut into value buckets at approximate quantiles.  Windows run inside buckets; one small row per bucket carries what the
buckets before (or behind) add.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ROWS_A_BUCKET = 50_000


def cuts(df: DataFrame, key: str, rows_a_bucket: int = ROWS_A_BUCKET) -> list[int]:
    """Ascending bucket borders; empty for a table that fits one bucket."""
    n = df.count()
    buckets = min(10_000, n // rows_a_bucket)
    if buckets < 2:
        return []
    shares = [i / buckets for i in range(1, buckets)]
    return sorted(set(df.select(F.percentile_approx(key, shares, 10 * buckets).alias("q")).collect()[0]["q"]))


def bucket_of(key: Column, borders: list[int]) -> Column:
    """Number of the bucket: how many borders are below the key."""
    if not borders:
        return F.lit(0)
    return F.size(F.filter(F.array(*(F.lit(b) for b in borders)), lambda b: b < key))


def running_sum(df: DataFrame, key: str, value: str, out: str, borders: list[int] | None = None) -> DataFrame:
    """``df`` with the sum of ``value`` over all rows whose key is not above its own; keys are unique."""
    borders = cuts(df, key) if borders is None else borders
    if not borders:
        return df.withColumn(out, F.sum(value).over(Window.partitionBy(F.lit(0)).orderBy(key).rowsBetween(Window.unboundedPreceding, 0)))
    df = df.withColumn("__bucket", bucket_of(F.col(key), borders))
    totals = df.groupBy("__bucket").agg(F.sum(value).alias("__total"))
    before = F.coalesce(F.sum("__total").over(Window.partitionBy(F.lit(0)).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    carried = totals.select("__bucket", before.alias("__before"))
    inside = F.sum(value).over(Window.partitionBy("__bucket").orderBy(key).rowsBetween(Window.unboundedPreceding, 0))
    return df.withColumn("__inside", inside).join(F.broadcast(carried), "__bucket").withColumn(out, F.col("__inside") + F.col("__before")).drop("__bucket", "__inside", "__before")


def next_key(df: DataFrame, key: str, out: str, borders: list[int] | None = None) -> DataFrame:
    """``df`` with the next larger key; null for the last row."""
    borders = cuts(df, key) if borders is None else borders
    if not borders:
        return df.withColumn(out, F.lead(key).over(Window.partitionBy(F.lit(0)).orderBy(key)))
    df = df.withColumn("__bucket", bucket_of(F.col(key), borders))
    firsts = df.groupBy("__bucket").agg(F.min(key).alias("__first"))
    behind = firsts.select("__bucket", F.lead("__first").over(Window.partitionBy(F.lit(0)).orderBy("__bucket")).alias("__behind"))
    inside = F.lead(key).over(Window.partitionBy("__bucket").orderBy(key))
    return df.withColumn("__next", inside).join(F.broadcast(behind), "__bucket").withColumn(out, F.coalesce("__next", "__behind")).drop("__bucket", "__next", "__behind")
