"""Approximate nearest neighbours with a permutation index.

A vector is represented by its nearest pivots in order.  Postings lie in the inverted files of its first few pivots.  A query
reads the files of its own first pivots, ranks what it finds by the footrule distance between the pivot orders, and reranks the best by
exact distance.

Pivots are a bounded sample of the vectors; every vector is indexed.  Equal vectors are indexed once, with their smallest ids, so a
vector that fills a third of the table is one posting.  A long file is dealt over several tasks.  Vectors that are null, all zero or
hold a null or non-finite component take no part; nor does one whose number of components differs from most.  Repeated ids are
separate candidates.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, bounded_sample


def usable(vector: Column) -> Column:
    """Whether a vector has components, all finite and not all zero."""
    x = vector.cast("array<double>")
    finite = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    return F.coalesce((F.size(x) > 0) & finite & F.exists(x, lambda v: v != 0), F.lit(False))


def distances(query: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """Euclidean, in double precision, from the differences of the components."""
    return np.sqrt(((vectors - query) ** 2).sum(axis=1))


def nearest_pivots(vectors: np.ndarray, pivots: np.ndarray, order: int) -> np.ndarray:
    """Numbers of the ``order`` nearest pivots of each vector, nearest first."""
    d = (pivots**2).sum(axis=1) - 2 * vectors @ pivots.T
    part = np.argpartition(d, order - 1, axis=1)[:, :order] if order < d.shape[1] else np.tile(np.arange(d.shape[1]), (len(d), 1))
    return np.take_along_axis(part, np.argsort(np.take_along_axis(d, part, axis=1), axis=1, kind="stable"), axis=1)


def footrule(query: np.ndarray, orders: np.ndarray, n_pivots: int) -> np.ndarray:
    """Spearman's footrule between pivot orders cut to a prefix; a pivot that is not in a prefix stands just behind it."""
    length = orders.shape[1]
    place = np.full(n_pivots, length)
    place[query] = np.arange(length)
    own = np.abs(place[orders] - np.arange(length)).sum(axis=1)
    # What the query has and the other lacks: the sum over all of the query's pivots, without the matched ones.
    matched = np.where(place[orders] < length, length - place[orders], 0).sum(axis=1)
    return own + length * (length + 1) // 2 - matched


def _vectors(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.astype(np.float64).reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def search(
    spark: SparkSession, rows: DataFrame, queries: Column, k: int = 10, pivots: int = 128, order: int = 32, files: int = 12, rerank: int = 1500, rerank_share: float = 0.33, file_rows: int = 20_000, seed: int = 4
) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` nearest found of each row of ``rows`` (vec_id, embedding) that ``queries`` selects.

    Ties go to the smaller vec_id; the query's own row is left out.  A query ranks by footrule what its ``files`` files hold and
    reranks the best ``rerank`` of each part of a file, or the share ``rerank_share`` of it if that is more.  Where fewer than ``k`` others exist, all are returned.
    """
    scratch = Scratch(spark, "permutation")
    kind = "array<float>" if rows.schema["embedding"].dataType.simpleString() == "array<float>" else "array<double>"
    good = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(kind).alias("embedding"), queries.alias("is_query")).where(usable(F.col("embedding")) & F.col("vec_id").isNotNull())
    sizes = good.groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    schema = "query_id long, rank int, vec_id long, score double"
    if not sizes:
        return spark.createDataFrame([], schema)
    good = scratch.put(good.where(F.size("embedding") == sizes[0]["d"]), "vectors")
    # Of equal vectors the k + 1 smallest ids can be among the nearest of anything.
    first = Window.partitionBy("embedding").orderBy("vec_id")
    unique = scratch.put(good.withColumn("n", F.row_number().over(first)).where(F.col("n") <= k + 1).groupBy("embedding").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).withColumn("key", F.col("ids")[0]), "unique")
    sample = bounded_sample(unique.select("key", "embedding"), 8 * pivots, "key").orderBy("key").toArrow()
    picked = _vectors(sample.column("embedding").combine_chunks())
    picked = picked[np.random.default_rng(seed).permutation(len(picked))[:pivots]]
    length, n_files = min(order, len(picked)), min(files, len(picked))

    def orders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                near = nearest_pivots(_vectors(batch.column("embedding")), picked, length).astype(np.int16)
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x.tobytes() for x in near], pa.binary()), pa.array(list(near[:, :n_files].astype(np.int32)), pa.list_(pa.int32()))], [*batch.schema.names, "order", "files"])

    held = unique.mapInArrow(orders, f"embedding {kind}, ids array<long>, key long, order binary, files array<int>").select("key", "ids", "embedding", "order", F.explode("files").alias("file"))
    sought = good.where("is_query").select(F.col("vec_id").alias("query_id"), "embedding").mapInArrow(orders, f"query_id long, embedding {kind}, order binary, files array<int>")
    longest = unique.count() * n_files // max(1, len(picked))
    parts = max(1, -(-4 * longest // file_rows))
    held = held.withColumn("part", F.pmod(F.xxhash64("key"), F.lit(parts)))
    sought = sought.select("query_id", "embedding", "order", F.explode("files").alias("file")).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))

    def rank(q: pd.DataFrame, x: pd.DataFrame) -> pd.DataFrame:
        found: list[tuple[int, int, float]] = []
        if len(q) and len(x):
            vectors = np.stack(x["embedding"].to_numpy()).astype(np.float64)
            most = max(rerank, int(len(x) * rerank_share))
            perms = np.stack([np.frombuffer(o, np.int16) for o in x["order"]])
            ids = x["ids"].to_numpy()
            for query_id, vector, own in zip(q["query_id"], q["embedding"], q["order"], strict=True):
                apart = footrule(np.frombuffer(own, np.int16), perms, len(picked))
                near = np.argpartition(apart, most)[:most] if len(apart) > most else np.arange(len(apart))
                d = distances(np.asarray(vector, np.float64), vectors[near])
                close = np.argpartition(d, k)[: k + 1] if len(d) > k + 1 else np.arange(len(d))
                # Ties with the last one stay in, for the smaller id to win.
                close = np.flatnonzero(d <= d[close].max())
                best = sorted((float(d[c]), int(i)) for c in close for i in ids[near[c]] if i != query_id)[:k]
                found += [(query_id, i, s) for s, i in best]
        return pd.DataFrame(found, columns=["query_id", "vec_id", "score"]).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})

    hits = sought.groupBy("file", "part").cogroup(held.groupBy("file", "part")).applyInPandas(rank, "query_id long, vec_id long, score double").distinct()
    best = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return hits.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
