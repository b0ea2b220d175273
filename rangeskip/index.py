"""A built index: directory and signatures of one column, always swapped together."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import compaction, directory, gaps, scan, signatures, subranges, workload


@dataclass
class Index:
    """``directory`` (range_id, lo, hi) and ``signatures`` (part_id, has_null, words, n_set) with the length ``m``."""

    directory: DataFrame
    signatures: DataFrame
    m: int
    stats: DataFrame | None = None

    def save(self, path: str) -> None:
        """Both tables under one folder; a reader never sees one without the other if ``path`` is new."""
        self.signatures.write.mode("overwrite").parquet(f"{path}/signatures")
        self.directory.write.mode("overwrite").parquet(f"{path}/directory")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Index:
        found = spark.read.parquet(f"{path}/directory")
        return Index(found, spark.read.parquet(f"{path}/signatures"), found.count())

    def ranges(self) -> list[tuple[int, int]]:
        """The directory on the driver, ascending by range_id: as long as a signature."""
        return [(r["lo"], r["hi"]) for r in self.directory.orderBy("range_id").collect()]

    def survivors(self, pred: tuple, bound=None) -> DataFrame:
        """part_id of the partitions that a predicate keeps."""
        own = workload.intervals(pred, bound) if bound else workload.intervals(pred)
        return signatures.survivors_of_one(self.signatures, signatures.encode_one(own, self.ranges()), workload.may_be_null(pred))

    def refreshed(self, new_values: DataFrame) -> Index:
        grown, sigs = signatures.refresh(self.signatures, self.directory, new_values)
        return Index(scan.stored(grown), scan.stored(sigs), grown.count())


def pinned(ranges: DataFrame, most: int = 1_000_000) -> DataFrame:
    """A directory as a local relation: it is as long as a signature.  A longer one is stored instead."""
    rows = ranges.limit(most + 1).collect()
    return scan.stored(ranges) if len(rows) > most else ranges.sparkSession.createDataFrame(rows, ranges.schema)


def build(
    df: DataFrame, part: Column, value: Column, log: DataFrame | None = None, k: int = 8, m: int | None = 64, mode: str = "elementary", universe: str = "lattice", keep_empty: bool = False, quota: str | None = None
) -> Index:
    """The two-phase build: sub-ranges of each partition, then one disjoint list, merged to ``m`` ranges, then signatures.

    Base data is read once: the distinct (partition, value) pairs, nulls among them, are stored, and everything after works on them or less.
    """
    held = scan.stored(df.select(part.alias("part_id"), value.alias("v")).distinct())
    nulls = held.groupBy("part_id").agg(F.bool_or(F.col("v").isNull()).alias("has_null"))
    return _from_stored(held.where("v is not null"), log, k, m, mode, universe, keep_empty, quota, nulls)


def from_values(values: DataFrame, log: DataFrame | None = None, k: int = 8, m: int | None = 64, mode: str = "elementary", universe: str = "lattice", keep_empty: bool = False, quota: str | None = None, nulls: DataFrame | None = None) -> Index:
    """The same from (part_id, v) pairs, which are computed and stored once."""
    return _from_stored(scan.stored(values), log, k, m, mode, universe, keep_empty, quota, nulls)


def _from_stored(values: DataFrame, log: DataFrame | None = None, k: int = 8, m: int | None = 64, mode: str = "elementary", universe: str = "lattice", keep_empty: bool = False, quota: str | None = None, nulls: DataFrame | None = None) -> Index:
    spark = values.sparkSession
    low, high = gaps.universe_bounds(values)
    if high < low:
        empty = directory.literal(spark, [])
        return Index(empty, signatures.from_pairs(values.select("part_id", F.lit(1).alias("range_id")), 1, nulls), 1)
    steps = workload.uniform(spark, low, high) if log is None else workload.popularity(log, low, high)
    return _from_massed(values, gaps.with_mass(values, steps, universe), steps, k, m, mode, universe, keep_empty, quota, nulls)


def _from_massed(values: DataFrame, massed: DataFrame, steps: DataFrame, k: int, m: int | None, mode: str = "elementary", universe: str = "lattice", keep_empty: bool = False, quota: str | None = None, nulls: DataFrame | None = None) -> Index:
    """The same from stored values and their mass; all costs are differences of mass, so it may count from below the least value."""
    if quota:
        sub = subranges.quota(massed, k * values.select("part_id").distinct().count(), quota)
    else:
        sub = subranges.largest_gap(massed, k)
    made = scan.stored(directory.disjoint(scan.stored(directory.raw(sub)), mode))
    st = compaction.stats(made, massed, steps, universe)
    if not keep_empty:
        st = st.where(F.size("active") > 0)
    st = scan.stored(compaction.ranges_of(compaction.greedy(st, m)))
    final = compaction.directory_of(st)
    n = final.count()
    return Index(final, scan.stored(signatures.partitions(values, final, n, nulls)), n, st)


def build_groups(values: DataFrame, group: Column, log: DataFrame | None, k: int, m_total: int, weights: str = "cost") -> dict[str, Index]:
    """One index per partition group under a common budget of bits.

    A group's share follows its hole mass (``cost``) or its number of holes (``holes``), by largest remainders, one range at least.
    Values and their mass are computed once for all groups and stored by group, so a group's build reads its own rows only.
    """
    values = scan.stored(values)
    low, high = gaps.universe_bounds(values)
    steps = workload.uniform(values.sparkSession, low, high) if log is None else scan.stored(workload.popularity(log, low, high))
    massed = scan.stored(gaps.with_mass(values, steps).withColumn("group_id", group), "group_id")
    holes = gaps.gap_costs(massed.drop("group_id")).withColumn("group_id", group)
    measure = F.sum("cost") if weights == "cost" else F.count(F.lit(1))
    found = {r["group_id"]: int(r["w"] or 0) for r in massed.select("group_id").distinct().join(holes.groupBy("group_id").agg(measure.alias("w")), "group_id", "left").collect()}
    shares = shared(found, m_total)
    own = {g: massed.where(F.col("group_id") == g).drop("group_id") for g in sorted(found)}
    return {g: _from_massed(x.select("part_id", "v"), x, steps, k, shares[g]) for g, x in own.items()}


def shared(weights: dict[str, int], total: int) -> dict[str, int]:
    """``total`` dealt in proportion to weights by largest remainders, one each at least."""
    spare, whole = total - len(weights), sum(weights.values()) or 1
    exact = {g: w * spare / whole for g, w in weights.items()}
    out = {g: 1 + int(x) for g, x in exact.items()}
    left = total - sum(out.values())
    for g in sorted(weights, key=lambda g: (-(exact[g] - int(exact[g])), g))[: max(0, left)]:
        out[g] += 1
    return out
