"""Structured Streaming: signatures kept fresh, popularity over recent predicates, and probes.

Every function takes a streaming frame and returns a streaming one, or a writer for ``start``; ``drain`` runs one to the end of its
input.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .. import gaps, signatures
from ..index import Index


def event_stream(spark: SparkSession, path: str, schema, max_files: int = 5) -> DataFrame:
    """Events from Parquet files; times without zone are read as UTC."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, out: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Everything that a stream gives by now, written as Parquet and read back."""
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def drain_complete(stream: DataFrame, out: str, checkpoint: str) -> DataFrame:
    """The whole result table of an aggregation at the end of its input, open windows included."""
    last = {"n": -1}

    def batch(df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/{number}")
        last["n"] = max(last["n"], number)

    query = stream.writeStream.outputMode("complete").foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{out}/{last['n']}")


def refresh(stream: DataFrame, part: Column, value: Column, index: Index, publish: Callable[[Index, int], Index], checkpoint: str):
    """Signatures OR-ed with every batch's bits; ``publish`` stores an index under the batch number and returns the stored one.

    Batches may be replayed: OR-ing bits again changes nothing.
    """
    state = {"index": index}

    def batch(df: DataFrame, number: int) -> None:
        values = gaps.value_sets(df, part, value).persist()
        state["index"] = publish(state["index"].refreshed(values), number)
        values.unpersist()

    query = stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return query, state


def deduplicated(stream: DataFrame, key: str, delay: str = "2 hours") -> DataFrame:
    """Replayed rows dropped while the watermark remembers their key."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def popularity(stream: DataFrame, window: str = "1 hour", slide: str | None = "10 minutes", delay: str | None = "2 hours") -> DataFrame:
    """(start, at, d): the difference array of popularity for every window of a stream of predicates (lo, hi, ts).

    ``delay`` is None for a stream that has a watermark already, such as a deduplicated one.
    """
    marked = stream.withWatermark("ts", delay) if delay else stream
    edges = marked.select("ts", F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-1).alias("d")))).alias("e"))
    spans = F.window("ts", window, slide) if slide else F.window("ts", window)
    return edges.groupBy(spans.alias("w"), F.col("e.at").alias("at")).agg(F.sum("e.d").alias("d")).select(F.col("w.start").alias("start"), "at", "d")


def session_counts(stream: DataFrame, key: str, gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    """(key, start, end, n): predicates by session."""
    found = stream.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n"))
    return found.select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def stateful_zone_map(stream: DataFrame) -> DataFrame:
    """(part_id, lo, hi, n): a running zone map of (part_id, v); each batch gives the new state of the partitions it touched."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        lo, hi, n = state.get if state.exists else (None, None, 0)
        for x in frames:
            if len(x):
                lo = int(x["v"].min()) if lo is None else min(lo, int(x["v"].min()))
                hi = int(x["v"].max()) if hi is None else max(hi, int(x["v"].max()))
                n += len(x)
        state.update((lo, hi, n))
        yield pd.DataFrame({"part_id": [key[0]], "lo": [lo], "hi": [hi], "n": [n]})

    return stream.select("part_id", "v").groupBy("part_id").applyInPandasWithState(update, "part_id string, lo long, hi long, n long", "lo long, hi long, n long", "update", GroupStateTimeout.NoTimeout)


def probe(stream: DataFrame, index: Index) -> DataFrame:
    """(pred_id, part_id) of the partitions that each arriving predicate (pred_id, lo, hi, ts) keeps: a stream-static join."""
    words = index.signatures.select("part_id", F.posexplode("words").alias("i", "w")).where("w <> 0")
    ranges = index.directory.select(F.col("lo").alias("r_lo"), F.col("hi").alias("r_hi"), F.expr(f"(range_id - 1) div {signatures.WORD}").cast("int").alias("i"), F.expr(f"shiftleft(1L, (range_id - 1) % {signatures.WORD})").alias("bit"))
    bits = words.join(ranges, "i").where(F.col("w").bitwiseAND(F.col("bit")) != 0).select("part_id", "r_lo", "r_hi")
    met = stream.join(F.broadcast(bits), (F.col("lo") <= F.col("r_hi")) & (F.col("hi") >= F.col("r_lo")))
    return met.withWatermark("ts", "2 hours").dropDuplicates(["pred_id", "part_id", "ts"]).select("pred_id", "part_id")


def within_hour(left: DataFrame, right: DataFrame, delay: str = "2 hours") -> DataFrame:
    """(event_id, later_id): a stream-stream join of one user's events at most an hour apart."""
    a = left.withWatermark("ts", delay).select("event_id", "user_id", "ts")
    b = right.withWatermark("ts", delay).select(F.col("event_id").alias("later_id"), F.col("user_id").alias("later_user"), F.col("ts").alias("later_ts"))
    near = (F.col("later_ts") >= F.col("ts")) & (F.col("later_ts") <= F.col("ts") + F.expr("INTERVAL 1 HOUR"))
    return a.join(b, (F.col("user_id") == F.col("later_user")) & near).select("event_id", "later_id")
