"""Sub-ranges of each partition: cut at the costliest holes."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import schemas
from .gaps import positions


def _pieces(cut: DataFrame) -> DataFrame:
    """Sub-ranges from the positions that end one: chosen cuts and each partition's last value."""
    w = Window.partitionBy("part_id").orderBy("idx")
    before = {c: F.lag(c).over(w) for c in ("right_v", "idx", "cum")}
    return cut.select(
        "part_id",
        F.row_number().over(w).alias("sub_id"),
        F.coalesce(before["right_v"], F.col("first_v")).alias("lo"),
        F.col("left_v").alias("hi"),
        (F.col("idx") - F.coalesce(before["idx"], F.lit(0))).cast("bigint").alias("n_values"),
        (F.col("cum") - F.col("cost") - F.coalesce(before["cum"], F.lit(0))).alias("cost"),
    )


def largest_gap(massed: DataFrame, k: int, exact_k: bool = False) -> DataFrame:
    """At most ``k`` sub-ranges per partition, cut at its k - 1 costliest holes; ties go to the first hole.

    The cut set is a limit by rank inside the partition, which Spark applies before and after the shuffle.  A hole of no cost stays uncut,
    unless ``exact_k`` asks for k pieces wherever there are k values.
    """
    seen = positions(massed)
    rank = F.row_number().over(Window.partitionBy("part_id").orderBy(F.desc("cost"), "idx"))
    inner = seen.where("right_v is not null" if exact_k else "right_v is not null and cost > 0")
    chosen = inner.withColumn("rank", rank).where(F.col("rank") <= k - 1).drop("rank") if k > 1 else inner.limit(0)
    return _pieces(chosen.unionByName(seen.where("right_v is null")))


def largest_gap_heap(massed: DataFrame, k: int) -> DataFrame:
    """The same by one pass over each partition's sorted values with a bounded min-heap; an ablation of ``largest_gap``."""

    def one(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches)).sort_by("v")
        v, c, f = (rows.column(n).to_pylist() for n in ("v", "c", "f"))
        heap: list[tuple[int, int]] = []
        for i in range(len(v) - 1):
            cost = f[i + 1] - c[i + 1] - f[i]
            if cost > 0 and k > 1:
                (heapq.heappush if len(heap) < k - 1 else heapq.heappushpop)(heap, (cost, -i))
        ends = sorted(-i for _, i in heap) + [len(v) - 1]
        starts = [0, *(e + 1 for e in ends[:-1])]
        cost = [sum(f[i + 1] - c[i + 1] - f[i] for i in range(a, b)) for a, b in zip(starts, ends, strict=True)]
        n = len(ends)
        columns = [[key[0].as_py()] * n, list(range(1, n + 1)), [v[a] for a in starts], [v[b] for b in ends], [b - a + 1 for a, b in zip(starts, ends, strict=True)], cost]
        kinds = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, kinds, strict=True)], schemas.SUBRANGES.names)

    return massed.select("part_id", "v", "c", "f").groupBy("part_id").applyInArrow(one, schemas.ddl(schemas.SUBRANGES))


def quota(massed: DataFrame, budget: int, policy: str = "global") -> DataFrame:
    """Sub-ranges under one budget for all partitions, more for sparse ones.

    ``global`` keeps the costliest holes of all partitions, which leaves the least total cost for the budget.  ``proportional`` shares the
    budget by hole mass: each partition one range, the rest in proportion, remainders to the largest fractions.
    """
    seen = positions(massed)
    parts = seen.where("right_v is null").select("part_id", F.col("cum").alias("total"))
    n, mass = parts.agg(F.count(F.lit(1)), F.sum("total")).collect()[0]
    spare = max(0, budget - n)
    inner = seen.where("right_v is not null and cost > 0")
    if policy == "global":
        chosen = inner.orderBy(F.desc("cost"), "part_id", "idx").limit(spare)
    else:
        exact = F.col("total") * F.lit(spare)
        whole = F.expr(f"(total * {spare}L) div {max(1, mass or 1)}L")
        shared = parts.withColumn("whole", whole).withColumn("rest", exact - F.col("whole") * F.lit(max(1, mass or 1)))
        left = spare - (shared.agg(F.sum("whole")).collect()[0][0] or 0)
        extra = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.desc("rest"), "part_id")) <= left
        shares = shared.select("part_id", (F.col("whole") + F.when(extra, 1).otherwise(0)).alias("share"))
        rank = F.row_number().over(Window.partitionBy("part_id").orderBy(F.desc("cost"), "idx"))
        chosen = inner.withColumn("rank", rank).join(shares, "part_id").where("rank <= share").select(*inner.columns)
    return _pieces(chosen.unionByName(seen.where("right_v is null")))


def sparsity(massed: DataFrame) -> DataFrame:
    """(part_id, n_values, width, holes): how sparse each partition is."""
    hull: Column = F.max("v") - F.min("v") + 1
    return massed.groupBy("part_id").agg(F.count(F.lit(1)).alias("n_values"), hull.alias("width"), (hull - F.count(F.lit(1))).alias("holes"))
