"""Partitioned columns of the given tables that the experiment workloads summarise."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import directory, gaps, layout, ordinals, scan, subranges, workload


@dataclass(frozen=True)
class Case:
    """A table, a partitioning column with its unit, and a value column with its kind; ``part_sql`` and ``value_sql`` say the same in SQL."""

    table: str
    part: str
    unit: str
    value: str
    kind: str
    part_sql: str
    value_sql: str
    universe: str = "lattice"

    def rows(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.read.parquet(f"{sf_dir}/{self.table}.parquet")

    def part_column(self):
        return layout.part_of(F.col(self.part), self.unit)

    def value_column(self):
        if self.kind == "md5":
            return F.conv(F.substring(F.md5(F.col(self.value).cast("string")), 1, 15), 16, 10).cast("bigint")
        return ordinals.encode(F.col(self.value), self.kind, quantum=0.01)

    def values(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return gaps.value_sets(self.rows(spark, sf_dir), self.part_column(), self.value_column())


def _cents(c: str) -> str:
    return f"CAST(round({c} * 100) AS BIGINT)"


CASES = {
    "orderkey": Case("orders", "o_orderdate", "month", "o_orderkey", "int", "strftime(o_orderdate, '%Y-%m')", "o_orderkey"),
    "price": Case("orders", "o_orderdate", "month", "o_totalprice", "grid", "strftime(o_orderdate, '%Y-%m')", _cents("o_totalprice")),
    "md5": Case("orders", "o_orderdate", "month", "o_orderkey", "md5", "strftime(o_orderdate, '%Y-%m')", "CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 15) AS BIGINT)", "observed"),
    "partkey": Case("lineitem", "l_shipdate", "month", "l_partkey", "int", "strftime(l_shipdate, '%Y-%m')", "l_partkey"),
    "partyear": Case("lineitem", "l_shipdate", "year", "l_partkey", "int", "strftime(l_shipdate, '%Y')", "l_partkey"),
    "lineorder": Case("lineitem", "l_shipdate", "month", "l_orderkey", "int", "strftime(l_shipdate, '%Y-%m')", "l_orderkey"),
    "eventvalue": Case("events", "ts", "day", "value", "grid", "strftime(ts, '%Y-%m-%d')", _cents("value")),
    "eventuser": Case("events", "ts", "hour", "user_id", "int", "strftime(ts, '%Y-%m-%d %H')", "user_id"),
    "docs": Case("documents", "source", "value", "n_chars", "int", "source", "n_chars"),
    "acctbal": Case("customer", "c_nationkey", "value", "c_acctbal", "grid", "CAST(c_nationkey AS VARCHAR)", _cents("c_acctbal")),
    "retail": Case("part", "p_brand", "value", "p_retailprice", "grid", "p_brand", _cents("p_retailprice")),
    "embeddings": Case("embeddings", "label", "value", "vec_id", "int", "CAST(label AS VARCHAR)", "vec_id"),
}


@dataclass
class Built:
    """What most queries start from: value sets with their mass under a log, the steps, and the universe."""

    values: DataFrame
    massed: DataFrame
    steps: DataFrame
    low: int
    high: int
    log: DataFrame | None

    @property
    def universe(self) -> int:
        return self.high - self.low + 1

    def partitions(self) -> int:
        return self.values.select("part_id").distinct().count()

    def predicates(self) -> int:
        return self.log.select("pred_id").distinct().count()

    def sub(self, k: int) -> DataFrame:
        return subranges.largest_gap(self.massed, k)

    def disjoint(self, k: int, mode: str = "elementary") -> DataFrame:
        return directory.disjoint(directory.raw(self.sub(k)), mode)


def start(spark: SparkSession, sf_dir: str, case: str, log: str | None = None, held: DataFrame | None = None) -> Built:
    """``held`` are the case's value sets as stored before, for several logs; then the steps and the mass are stored as well."""
    c = CASES[case]
    values = c.values(spark, sf_dir) if held is None else held
    low, high = gaps.universe_bounds(values)
    asked = workload.log(spark.read.parquet(f"{sf_dir}/events.parquet"), high + 1, log) if log else None
    steps = workload.popularity(asked, low, high) if asked is not None else workload.uniform(spark, low, high)
    if held is not None:
        steps = scan.stored(steps)
    massed = gaps.with_mass(values, steps, c.universe)
    return Built(values, massed if held is None else scan.stored(massed), steps, low, high, asked)
