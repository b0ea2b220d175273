"""Streams run to the end of their input and held against the batch answer."""

import pytest
from pyspark.sql import functions as F

from rangeskip import gaps, index, layout, scan, signatures, workload
from rangeskip.streaming import live


@pytest.fixture(scope="module")
def events(spark, sf_dir):
    """Events as one file per day, twice over for the first days: a replay."""
    path = f"{scan.work_dir(spark)}/events-by-day"
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    for d in sorted(r[0] for r in e.select(F.to_date("ts")).distinct().collect())[:6]:
        e.where(F.to_date("ts") == F.lit(d)).coalesce(1).write.mode("append").parquet(path)
    return path, e.schema, spark.read.parquet(path)


def folder(spark, name):
    return f"{scan.work_dir(spark)}/stream-{name}"


def test_refresh_equals_batch(spark, events):
    path, schema, batch = events
    part, value = layout.part_of(F.col("ts"), "day"), F.round(F.col("value") * 100).cast("bigint")
    values = gaps.value_sets(batch, part, value)
    first = index.from_values(values.where(F.col("part_id") == values.agg(F.min("part_id")).collect()[0][0]), None, 4, 32)
    query, state = live.refresh(live.event_stream(spark, path, schema, 1), part, value, first, lambda i, n: i, folder(spark, "refresh"))
    query.awaitTermination()
    final = state["index"]
    missing = values.join(final.signatures.select("part_id"), "part_id", "left_anti")
    assert missing.count() == 0
    again = signatures.partitions(values, final.directory, final.m)
    a = {r["part_id"]: list(r["words"]) for r in final.signatures.collect()}
    assert all(x & y == y for r in again.collect() for x, y in zip(a[r["part_id"]], r["words"], strict=True))


def test_sliding_popularity_and_dedup(spark, events):
    path, schema, batch = events
    stream = live.event_stream(spark, path, schema, 2)
    asked = live.deduplicated(stream, "event_id").select("ts", F.col("user_id").alias("lo"), (F.col("user_id") + 3).alias("hi"))
    got = live.drain(live.popularity(asked, "1 hour", None, None), folder(spark, "pop-out"), folder(spark, "pop-ck"))
    want = batch.dropDuplicates(["event_id"]).select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("lo"), (F.col("user_id") + 3).alias("hi"))
    end = got.agg(F.max("start")).collect()[0][0]
    rows = want.select("ts", F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-1).alias("d")))).alias("e")).groupBy(F.window("ts", "1 hour").alias("w"), F.col("e.at").alias("at")).agg(F.sum("e.d").alias("d")).select(F.col("w.start").alias("start"), "at", "d")
    assert got.count() > 0
    assert set(map(tuple, got.collect())) == set(map(tuple, rows.where(F.col("start") <= F.lit(end)).collect()))


def test_sessions_and_zone_map(spark, events):
    path, schema, batch = events
    got = live.drain(live.session_counts(live.event_stream(spark, path, schema, 2), "user_id"), folder(spark, "ses-out"), folder(spark, "ses-ck"))
    assert 0 < got.agg(F.sum("n")).collect()[0][0] <= batch.count()
    values = live.event_stream(spark, path, schema, 2).select(layout.part_of(F.col("ts"), "day").alias("part_id"), F.col("user_id").alias("v"))
    query = live.stateful_zone_map(values).writeStream.outputMode("update").format("memory").queryName("zones").option("checkpointLocation", folder(spark, "zm-ck")).trigger(availableNow=True).start()
    query.awaitTermination()
    last = {r["part_id"]: (r["lo"], r["hi"], r["n"]) for r in spark.table("zones").groupBy("part_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("n").alias("n")).collect()}
    want = batch.groupBy(layout.part_of(F.col("ts"), "day").alias("p")).agg(F.min("user_id"), F.max("user_id"), F.count(F.lit(1))).collect()
    assert last == {r[0]: (r[1], r[2], r[3]) for r in want}


def test_probe_and_stream_join(spark, events, sf_dir):
    path, schema, batch = events
    values = gaps.value_sets(batch, layout.part_of(F.col("ts"), "day"), F.col("user_id"))
    built = index.from_values(values, None, 4, 16)
    asked = live.event_stream(spark, path, schema, 3).select(F.col("event_id").alias("pred_id"), F.col("user_id").alias("lo"), F.col("user_id").alias("hi"), "ts")
    got = live.drain(live.probe(asked, built), folder(spark, "probe-out"), folder(spark, "probe-ck"))
    log = batch.select(F.col("event_id").alias("pred_id"), F.col("user_id").alias("lo"), F.col("user_id").alias("hi"))
    want = signatures.survivors(built.signatures, signatures.predicates(log, built.directory, built.m))
    assert set(map(tuple, got.distinct().collect())) == set(map(tuple, want.collect()))
    left = live.event_stream(spark, path, schema, 3).where("event_type = 'view'")
    right = live.event_stream(spark, path, schema, 3).where("event_type = 'purchase'")
    pairs = live.drain(live.within_hour(left, right), folder(spark, "join-out"), folder(spark, "join-ck"))
    a, b = batch.where("event_type = 'view'").alias("a"), batch.where("event_type = 'purchase'").alias("b")
    expect = a.join(b, F.expr("a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")).select("a.event_id", "b.event_id")
    assert set(map(tuple, pairs.collect())) == set(map(tuple, expect.collect()))


def test_recent_window(spark, sf_dir):
    log = workload.log(spark.read.parquet(f"{sf_dir}/events.parquet"), 1000, "hot")
    end = log.agg(F.max("ts")).collect()[0][0]
    got = workload.recent(log, "7 days").collect()
    assert got and all((end - r["ts"]).days < 7 for r in got)
