"""Streaming queries: events arrive as files, each run goes to the end of its input, and the oracle is the batch answer."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import gaps, index, layout, scan, signatures
from . import live

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
_replayed: dict[str, str] = {}


def add(name: str, sql: str):
    def keep(f):
        QUERIES[f"stream_{name}"], ORACLE[f"stream_{name}"] = f, sql
        return f

    return keep


def replay(spark: SparkSession, sf_dir: str, copies: int = 2) -> str:
    """Events in one file per week, every file delivered ``copies`` times."""
    key = f"{scan.work_dir(spark)}/{sf_dir}/{copies}"
    if key not in _replayed:
        path = f"{scan.work_dir(spark)}/replay-{uuid.uuid4().hex[:8]}"
        events = spark.read.parquet(f"{sf_dir}/events.parquet")
        for w in (0, 1, 2, 3, 4):
            part = events.where(F.dayofmonth("ts").between(7 * w + 1, 7 * w + 7)).orderBy("ts").coalesce(1)
            for _ in range(copies):
                part.write.mode("append").parquet(path)
        _replayed[key] = path
    return _replayed[key]


def arriving(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return live.event_stream(spark, replay(spark, sf_dir), schema, 4)


def once(spark: SparkSession, sf_dir: str) -> DataFrame:
    return live.deduplicated(arriving(spark, sf_dir), "event_id", "2 hours")


def _folders(spark: SparkSession) -> tuple[str, str]:
    root = f"{scan.work_dir(spark)}/run-{uuid.uuid4().hex[:8]}"
    return f"{root}/out", f"{root}/state"


@add("dedup", "SELECT event_id, user_id FROM events")
def dedup(spark, sf_dir):
    return live.drain(once(spark, sf_dir).select("event_id", "user_id", "ts"), *_folders(spark)).select("event_id", "user_id")


_EDGES = "e AS (SELECT ts, user_id AS x, 1 AS d FROM events UNION ALL SELECT ts, user_id + 4, -1 FROM events)"


def _popularity(spark, sf_dir, slide):
    asked = once(spark, sf_dir).select("ts", F.col("user_id").alias("lo"), (F.col("user_id") + 3).alias("hi"))
    return live.drain(live.popularity(asked, "1 hour", slide, None), *_folders(spark))


@add("popularity_tumbling", f"WITH {_EDGES}, w AS (SELECT date_trunc('hour', ts) AS start, x, sum(d) AS d FROM e GROUP BY 1, 2) SELECT strftime(start, '%Y-%m-%d %H:%M') AS start, x AS at, CAST(d AS BIGINT) AS d FROM w WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)")
def popularity_tumbling(spark, sf_dir):
    """Windows that the watermark has closed; later ones are still open when the input ends."""
    return _popularity(spark, sf_dir, None).select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "at", "d")


@add("popularity_sliding", f"WITH {_EDGES}, w AS (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE * i AS start, x, sum(d) AS d FROM e, range(2) t(i) GROUP BY 1, 2) SELECT strftime(start, '%Y-%m-%d %H:%M') AS start, x AS at, CAST(d AS BIGINT) AS d FROM w WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)")
def popularity_sliding(spark, sf_dir):
    return _popularity(spark, sf_dir, "30 minutes").select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "at", "d")


@add("sessions", "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS i FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, i")
def sessions(spark, sf_dir):
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    plain = live.event_stream(spark, replay(spark, sf_dir, 1), schema, 2)
    return live.drain_complete(live.session_counts(plain, "user_id"), *_folders(spark)).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@add("refresh", "SELECT count(*) AS pairs, CAST(0 AS BIGINT) AS missing FROM (SELECT DISTINCT strftime(ts, '%Y-%m-%d'), CAST(round(value * 100) AS BIGINT) FROM events)")
def refresh(spark, sf_dir):
    """Signatures kept fresh over the replayed stream: no (partition, value) pair lacks its bit."""
    part, value = layout.part_of(F.col("ts"), "day"), F.round(F.col("value") * 100).cast("bigint")
    values = scan.stored(gaps.value_sets(spark.read.parquet(f"{sf_dir}/events.parquet"), part, value))
    first = index.from_values(values.where("part_id < '2024-01-03'"), None, 4, 64)
    query, state = live.refresh(arriving(spark, sf_dir), part, value, first, lambda i, n: i, _folders(spark)[1])
    query.awaitTermination()
    final = state["index"]
    from ..plans.lookup import within

    bits = final.signatures.select("part_id", F.posexplode("words").alias("i", "w"))
    held = within(values, final.directory).withColumn("i", F.expr(f"(range_id - 1) div {signatures.WORD}").cast("int")).join(bits, ["part_id", "i"]).where(f"shiftright(w, (range_id - 1) % {signatures.WORD}) & 1 = 1")
    return held.agg(F.count(F.lit(1)).alias("pairs")).select("pairs", (F.lit(values.count()) - F.col("pairs")).alias("missing"))


@add("zone_map", "SELECT strftime(ts, '%Y-%m-%d') AS part_id, min(user_id) AS lo, max(user_id) AS hi FROM events GROUP BY 1")
def zone_map(spark, sf_dir):
    """A stateful zone map; each batch gives the new state of the partitions it touched, the widest is the last."""
    values = arriving(spark, sf_dir).select(layout.part_of(F.col("ts"), "day").alias("part_id"), F.col("user_id").alias("v"))
    out, state = _folders(spark)
    batches = []

    def batch(df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/{number}")
        batches.append(number)

    live.stateful_zone_map(values).writeStream.outputMode("update").foreachBatch(batch).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(*(f"{out}/{n}" for n in sorted(set(batches)))).groupBy("part_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
