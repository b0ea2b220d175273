"""Merging neighbouring ranges down to a bit budget at the least added cost.

A range's cost is its popularity mass times the partitions active in it, less the mass that these really hold.  All three parts add up or
unite under merging, so base data is read once, for the statistics.  The greedy order is sequential; it runs in one task over a list as
long as the directory, with partition sets as bit masks.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import schemas
from .plans.lookup import small, within


def _mass_at(ranges: DataFrame, steps: DataFrame, bound: str, out: str) -> DataFrame:
    """Mass up to a bound of each range on the lattice; bounds outside the steps count as their ends."""
    low, high, total = steps.agg(F.min("lo"), F.max("hi"), F.max(F.col("cum_before") + F.col("cnt") * (F.col("hi") - F.col("lo") + 1))).collect()[0]
    at = ranges.select("range_id", F.expr(bound).alias("v"))
    inside = within(at, steps).select("range_id", (F.col("cum_before") + F.col("cnt") * (F.col("v") - F.col("lo") + 1)).alias(out))
    outside = F.when(F.expr(bound) < low, F.lit(0)).when(F.expr(bound) > high, F.lit(total))
    return ranges.join(inside, "range_id", "left").withColumn(out, F.coalesce(out, outside).cast("bigint"))


def part_ids(values: DataFrame) -> DataFrame:
    """(part_id, part): a dense number from 0 for each partition."""
    return values.select("part_id").distinct().select("part_id", (F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("part_id")) - 1).cast("bigint").alias("part"))


def stats(directory: DataFrame, massed: DataFrame, steps: DataFrame, universe: str = "lattice") -> DataFrame:
    """(range_id, lo, hi, f_lo, f_hi, active, present_pop) of each range.

    f_lo is the mass below the range, f_hi the mass up to its end, active the sorted numbers of the partitions with a value in it, and
    present_pop the mass of those values, summed over partitions.
    """
    found = within(massed, directory)
    held = found.join(small(part_ids(massed)), "part_id").groupBy("range_id").agg(F.array_sort(F.collect_set("part")).alias("active"), F.sum("c").alias("present_pop"), F.min(F.col("f") - F.col("c")).alias("o_lo"), F.max("f").alias("o_hi"))
    if universe == "lattice":
        ranges = _mass_at(_mass_at(directory, steps, "lo - 1", "f_lo"), steps, "hi", "f_hi")
        joined = ranges.join(held, "range_id", "left")
    else:
        joined = directory.join(held, "range_id", "left").withColumn("f_lo", F.col("o_lo")).withColumn("f_hi", F.col("o_hi"))
    return joined.select("range_id", "lo", "hi", "f_lo", "f_hi", F.coalesce("active", F.array().cast("array<bigint>")).alias("active"), F.coalesce("present_pop", F.lit(0)).cast("bigint").alias("present_pop"))


def range_cost() -> Column:
    return (F.col("f_hi") - F.col("f_lo")) * F.size("active") - F.col("present_pop")


def penalties(st: DataFrame) -> DataFrame:
    """(range_id, lo, hi, next_lo, next_hi, penalty) of joining each range with the next one."""
    w = Window.partitionBy(F.lit(0)).orderBy("lo")
    nxt = {c: F.lead(c).over(w) for c in ("lo", "hi", "f_lo", "f_hi", "active")}
    pairs = st.select("*", *(x.alias(f"next_{c}") for c, x in nxt.items())).where("next_lo is not null")
    new_hole = (F.col("next_f_lo") - F.col("f_hi")) * F.size(F.array_union("active", "next_active"))
    foreign = (F.col("f_hi") - F.col("f_lo")) * F.size(F.array_except("next_active", "active")) + (F.col("next_f_hi") - F.col("next_f_lo")) * F.size(F.array_except("active", "next_active"))
    return pairs.select("range_id", "lo", "hi", "next_lo", "next_hi", (new_hole + foreign).alias("penalty"))


def span_penalty(st: DataFrame, first: int, last: int) -> DataFrame:
    """One row: the penalty of joining the ranges numbered ``first`` to ``last`` at once."""
    span = st.where(F.col("range_id").between(first, last))
    whole = (F.max("f_hi") - F.min("f_lo")) * F.size(F.array_distinct(F.flatten(F.collect_list("active")))) - F.sum("present_pop")
    return span.agg((whole - F.sum(range_cost())).cast("bigint").alias("penalty"))


class _List:
    """Ranges as a linked list with live penalties."""

    def __init__(self, rows: list[tuple[int, int, int, int, int, int]]):
        self.rows = [list(r) for r in sorted(rows)]
        n = len(self.rows)
        self.right, self.left, self.version = [*range(1, n), -1], [-1, *range(n - 1)], [0] * n

    def penalty(self, i: int) -> int:
        _, _, alo, ahi, am, _ = self.rows[i]
        _, _, blo, bhi, bm, _ = self.rows[self.right[i]]
        return (blo - ahi) * (am | bm).bit_count() + (ahi - alo) * (bm & ~am).bit_count() + (bhi - blo) * (am & ~bm).bit_count()

    def join(self, i: int) -> tuple[int, int, int, int]:
        j = self.right[i]
        a, b = self.rows[i], self.rows[j]
        made = (a[0], a[1], b[0], b[1])
        a[1], a[3], a[4], a[5] = b[1], b[3], a[4] | b[4], a[5] + b[5]
        self.right[i] = self.right[j]
        if self.right[j] >= 0:
            self.left[self.right[j]] = i
        self.right[j] = -2
        self.version[j] += 1
        return made


def greedy_rows(rows: list[tuple[int, int, int, int, int, int]], m: int) -> tuple[list[list[int]], list[tuple[int, int, int, int, int, int]]]:
    """Merged rows and the trace; ties go to the lower range.  Penalties live in a heap, outdated ones are told by a version."""
    ranges = _List(rows)
    heap = [(ranges.penalty(i), ranges.rows[i][0], i, 0) for i in range(len(rows) - 1)]
    heapq.heapify(heap)
    trace, left = [], len(rows)
    while left > max(1, m):
        cost, _, i, version = heapq.heappop(heap)
        if ranges.right[i] < 0 or version != ranges.version[i]:
            continue
        trace.append((len(trace) + 1, *ranges.join(i), cost))
        left -= 1
        for k in (ranges.left[i], i):
            if k >= 0 and ranges.right[k] >= 0:
                ranges.version[k] += 1
                heapq.heappush(heap, (ranges.penalty(k), ranges.rows[k][0], k, ranges.version[k]))
    return [r for i, r in enumerate(ranges.rows) if ranges.right[i] != -2], trace


def matrix_rows(rows: list[tuple[int, int, int, int, int, int]], m: int) -> list[list[int]]:
    """The first form, with the penalty of every span: the cheapest span is joined, the narrower then the lower on ties."""
    own = [list(r) for r in sorted(rows)]
    while len(own) > max(1, m):
        best = None
        for i in range(len(own)):
            mask = cost = 0
            for j in range(i, len(own)):
                mask |= own[j][4]
                cost += (own[j][3] - own[j][2]) * own[j][4].bit_count()
                if j > i and len(own) - (j - i) >= max(1, m):
                    extra = (own[j][3] - own[i][2]) * mask.bit_count() - cost
                    if best is None or (extra, j - i, own[i][0]) < best[:3]:
                        best = (extra, j - i, own[i][0], i, j, mask)
        assert best is not None
        _, _, _, i, j, mask = best
        own[i : j + 1] = [[own[i][0], own[j][1], own[i][2], own[j][3], mask, sum(r[5] for r in own[i : j + 1])]]
    return own


def optimal_rows(rows: list[tuple[int, int, int, int, int, int]], m: int) -> list[list[int]]:
    """Least total cost over all ways to join neighbours to at most ``m`` ranges, by dynamic programming."""
    own = sorted(rows)
    n = len(own)
    cost = [[0] * n for _ in range(n)]
    for i in range(n):
        mask = present = 0
        for j in range(i, n):
            mask |= own[j][4]
            present += own[j][5]
            cost[i][j] = (own[j][3] - own[i][2]) * mask.bit_count() - present
    best: list[list[tuple[int, int]]] = [[(cost[0][j], 0) for j in range(n)]]
    for _ in range(1, min(m, n)):
        last = best[-1]
        best.append([min((last[j][0], -1), *((last[i - 1][0] + cost[i][j], i) for i in range(1, j + 1))) if j else (last[0][0], -1) for j in range(n)])
    cuts, level, j = [], len(best) - 1, n - 1
    while j >= 0:
        _, i = best[level][j]
        if level and i < 0:
            level -= 1
            continue
        cuts.append((i, j))
        j, level = i - 1, max(0, level - 1)
    out = []
    for i, j in reversed(cuts):
        mask = 0
        for r in own[i : j + 1]:
            mask |= r[4]
        out.append([own[i][0], own[j][1], own[i][2], own[j][3], mask, sum(r[5] for r in own[i : j + 1])])
    return out


def _mask(active: list[int]) -> int:
    mask = 0
    for p in active:
        mask |= 1 << p
    return mask


def _bits(mask: int) -> list[int]:
    out = []
    while mask:
        low = mask & -mask
        out.append(low.bit_length() - 1)
        mask ^= low
    return out


def _run(st: DataFrame, work) -> DataFrame:
    """``work`` on all rows of the statistics in one task.

    Result rows have kind ``range`` (a, b: bounds; f_lo, f_hi, active, present_pop) or ``merge`` (step; a, b, c, d: bounds of both sides; cost).
    """
    schema = "kind string, step int, a long, b long, c long, d long, cost long, active array<long>, present_pop long"

    def one(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [(r["lo"], r["hi"], r["f_lo"], r["f_hi"], _mask(r["active"]), r["present_pop"]) for b in batches for r in b.to_pylist()]
        ranges, trace = work(rows)
        out = [("range", i, r[0], r[1], r[2], r[3], (r[3] - r[2]) * r[4].bit_count() - r[5], _bits(r[4]), r[5]) for i, r in enumerate(ranges, 1)]
        out += [("merge", s, a, b, c, d, cost, None, None) for s, a, b, c, d, cost in trace]
        kinds = (pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int64())
        columns = list(zip(*out, strict=True)) if out else [()] * 9
        yield pa.RecordBatch.from_arrays([pa.array(list(x), t) for x, t in zip(columns, kinds, strict=True)], ["kind", "step", "a", "b", "c", "d", "cost", "active", "present_pop"])

    return st.select("lo", "hi", "f_lo", "f_hi", "active", "present_pop").coalesce(1).mapInArrow(one, schema)


def ranges_of(result: DataFrame) -> DataFrame:
    """Statistics of the merged ranges, as ``stats`` has them."""
    return result.where("kind = 'range'").select(F.col("step").alias("range_id"), F.col("a").alias("lo"), F.col("b").alias("hi"), F.col("c").alias("f_lo"), F.col("d").alias("f_hi"), "active", "present_pop")


def trace_of(result: DataFrame) -> DataFrame:
    return result.where("kind = 'merge'").select("step", F.col("a").alias("left_lo"), F.col("b").alias("left_hi"), F.col("c").alias("right_lo"), F.col("d").alias("right_hi"), F.col("cost").alias("penalty"))


def greedy(st: DataFrame, m: int | None) -> DataFrame:
    """Merge to ``m`` ranges, the cheapest neighbours first; None leaves the list as it is.  See ``ranges_of`` and ``trace_of``."""
    return _run(st, lambda rows: greedy_rows(rows, len(rows) if m is None else m))


def greedy_matrix(st: DataFrame, m: int) -> DataFrame:
    return _run(st, lambda rows: (matrix_rows(rows, m), []))


def optimal(st: DataFrame, m: int) -> DataFrame:
    return _run(st, lambda rows: (optimal_rows(rows, m) if rows else [], []))


def at_budget(directory: DataFrame, trace: DataFrame, m: int) -> DataFrame:
    """(range_id, lo, hi, new_id) of the unmerged ranges under the directory of ``m`` ranges: one trace serves every budget."""
    n = directory.count()
    gone = trace.where(F.col("step") <= n - m).select(F.col("right_lo").alias("lo"), F.lit(0).alias("head"))
    w = Window.partitionBy(F.lit(0)).orderBy("lo").rowsBetween(Window.unboundedPreceding, 0)
    return directory.join(gone, "lo", "left").select("range_id", "lo", "hi", F.sum(F.coalesce("head", F.lit(1))).over(w).cast("int").alias("new_id"))


def merged_ranges(mapping: DataFrame) -> DataFrame:
    """(range_id, lo, hi) of the merged ranges of such a mapping."""
    return mapping.groupBy(F.col("new_id").alias("range_id")).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))


def directory_of(st: DataFrame) -> DataFrame:
    return st.select(*(F.col(f.name).cast(f.dataType) for f in schemas.DIRECTORY))
