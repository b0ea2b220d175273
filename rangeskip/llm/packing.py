"""Best-fit packing by a configuration linear program over the histogram of piece lengths.

A configuration is a multiset of lengths that fits a sequence.  The program covers the count of every length with as few
configurations as possible.  Multiplicative weights solve it: each turn prices the lengths, a knapsack dynamic program finds the
configurations of most worth, and the prices of the lengths they cover fall.  The solution is rounded down, and what is left is
packed best-fit, longest piece first.

The plan depends on the histogram alone, which has as many entries as a sequence has tokens, so the driver holds no more for a
larger corpus.  Pieces find their place in it by their rank among the pieces of their length: the task that cut a piece counts its own,
and a running sum over tasks adds the rest.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch
from .tokens import REMEMBERED, token_pieces


class Knapsack:
    """Unbounded knapsack over all capacities at once; ``worth`` is by length, minus infinity where there is none."""

    def __init__(self, worth: np.ndarray):
        n = len(worth)
        self.value, self.item, self.solid = np.zeros(n), np.zeros(n, np.int64), np.zeros(n, np.int64)
        value, item, solid = self.value, self.item, self.solid
        for room in range(1, n):
            gain = value[room - 1 :: -1] + worth[1 : room + 1]
            j = int(gain.argmax())
            if gain[j] > value[room - 1]:
                value[room], item[room], solid[room] = gain[j], j + 1, room
            else:
                value[room], solid[room] = value[room - 1], solid[room - 1]

    def best(self, room: int) -> list[int]:
        out = []
        while (room := int(self.solid[room])) > 0:
            out.append(int(self.item[room]))
            room -= out[-1]
        return out


def solve(histogram: np.ndarray, capacity: int, turns: int = 80, columns: int = 64, rate: float = 3.0) -> dict[tuple[int, ...], float]:
    """Configurations (lengths, longest first) and how often the fractional cover takes each.

    One dynamic program prices a turn: beside the best configuration it gives the best one that holds any given length, and the
    turn takes up to ``columns`` of those within a tenth of the best.  The price of a length falls exponentially with the share of
    its count that is covered; the start prices are the lengths themselves.
    """
    counts = histogram.astype(float)
    some = np.flatnonzero(histogram[:capacity])
    some = some[some > 0]
    out: dict[tuple[int, ...], float] = {(capacity,): counts[capacity]} if histogram[capacity] else {}
    if not len(some):
        return out
    covered = np.zeros(capacity + 1)
    for _ in range(turns):
        worth = np.full(capacity + 1, -np.inf)
        share = covered[some] / counts[some]
        worth[some] = some * np.exp(-rate * (share - share.min()))
        pack = Knapsack(worth)
        value = worth[some] + pack.value[capacity - some]
        near = np.argsort(-value, kind="stable")[:columns]
        near = near[value[near] >= 0.9 * pack.value[capacity]]
        for config in {tuple(sorted([int(n), *pack.best(capacity - int(n))], reverse=True)) for n in some[near]}:
            held, times = np.unique(config, return_counts=True)
            step = float((counts[held] / times).min()) / 4
            out[config] = out.get(config, 0.0) + step
            covered[held] += step * times
    over = np.maximum(1.0, covered / np.maximum(1, counts))
    # Configurations of lengths that the turns covered more than once are scaled back by the most covered of them.
    return {c: x / max(over[list(c)]) for c, x in out.items()}


@dataclass(frozen=True)
class Plan:
    """Rank intervals by length: the i-th piece of a length falls into the interval whose ``first`` is the last not above i."""

    length: np.ndarray
    first: np.ndarray
    per: np.ndarray  # pieces of that length in one sequence of the interval's configuration
    sequence: np.ndarray  # number of the configuration's first sequence
    offset: np.ndarray  # where the pieces of that length begin in it
    sequences: int

    def place(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        base = np.int64(1) << np.int64(44)
        at = np.searchsorted(self.length * base + self.first, length * base + rank, "right") - 1
        inside = rank - self.first[at]
        return self.sequence[at] + inside // self.per[at], self.offset[at] + inside % self.per[at] * length


def plan(histogram: np.ndarray, capacity: int) -> Plan:
    from .tokens import best_fit_decreasing

    taken, rows, used = np.zeros(capacity + 1, np.int64), [], 0

    def use(config: np.ndarray, times: int) -> None:
        nonlocal used
        offset = 0
        for n, per in zip(*np.unique(config, return_counts=True), strict=True):
            rows.append((int(n), int(taken[n]), int(per), used, offset))
            taken[n] += times * per
            offset += int(n * per)
        used += times

    for config, share in sorted(solve(histogram, capacity).items(), key=lambda x: (-x[1], x[0])):
        held, per = np.unique(config, return_counts=True)
        times = int(min(np.floor(share + 1e-9), ((histogram - taken)[held] // per).min()))
        if times > 0:
            use(np.array(config), times)
    rest = np.repeat(np.arange(capacity + 1), histogram - taken)
    sequence, _ = best_fit_decreasing(rest, capacity)
    order = np.argsort(sequence, kind="stable")
    for part in np.split(rest[order], np.flatnonzero(np.diff(sequence[order])) + 1) if len(rest) else []:
        use(part, 1)
    columns = np.array(sorted(rows), np.int64).reshape(-1, 5).T
    return Plan(*columns, used)


def pack(spark: SparkSession, docs: DataFrame, path: str | None = None, capacity: int = 2048, end_id: int = 0, remembered: int = REMEMBERED) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset: one row per piece of every row of ``docs``."""
    scratch = Scratch(spark, "packing")
    pieces = scratch.put(token_pieces(docs, path, capacity, end_id, remembered), "pieces")
    counts = scratch.put(pieces.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n")), "counts")
    histogram = np.zeros(capacity + 1, np.int64)
    for n, c in counts.groupBy("length").agg(F.sum("n")).collect():
        histogram[n] = c
    made = plan(histogram, capacity)
    before = F.sum("n").over(Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1))
    starts = counts.select("length", "task", F.coalesce(before, F.lit(0)).alias("before"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            sequence, offset = made.place(length, rank)
            kept = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(sequence), pa.array(offset)], [*kept, "sequence_id", "offset"])

    ranked = pieces.join(starts, ["length", "task"]).withColumn("rank", F.col("place") + F.col("before"))
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
