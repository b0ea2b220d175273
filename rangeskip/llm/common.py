"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_local_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: ``spark.checkpoint.dir``, or a temporary one where it is unset."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    if not _local_dir:
        _local_dir.append("file://" + tempfile.mkdtemp(prefix="rangeskip-shared-"))
    return _local_dir[0]


@contextmanager
def _setting(spark: SparkSession, key: str, value: str) -> Iterator[None]:
    before = spark.conf.get(key)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def small_batches(spark: SparkSession, rows: int = 1000):
    """Arrow batches of at most ``rows`` rows while a job runs: whole texts in rows of pairs would else fill a worker's memory."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = int(spark.conf.get(key))
    return _setting(spark, key, str(min(before, rows) if before > 0 else rows))


def freed_shuffles(spark: SparkSession):
    """Shuffle files of a job go when it ends: else they stay until the driver happens to collect its garbage, which a long stage may never do."""
    return _setting(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true")


# What operators keep in a worker process between tasks, by operator.
kept: dict[str, dict] = {}


def give_back(owner: str = "") -> None:
    """Drop what other operators than ``owner`` kept, and return memory that is free to the system.

    Worker processes live through all stages of an application, and allocators hold on to what a stage once needed.
    """
    for name, held in kept.items():
        if name != owner:
            held.clear()
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc only
        trim(0)


def tidy(run: Callable, owner: str = "") -> Callable:
    """``run``, a function over record batches, between two calls of ``give_back``."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back(owner)
        yield from run(batches)
        give_back(owner)

    return tidied


class Scratch:
    """Tables written to the shared folder; they cut lineage and survive a lost executor.

    ``put`` writes and rereads a frame, and frees what it shuffled.  ``drop`` deletes tables that no returned frame still reads.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"
        self.paths: dict[str, str] = {}
        self.turn = 0

    def put(self, df: DataFrame, name: str) -> DataFrame:
        self.turn += 1
        path = f"{self.root}/{self.turn:03d}-{name}"
        with small_batches(self.spark), freed_shuffles(self.spark):
            df.write.parquet(path)
        self.paths[name] = path
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        jvm, conf = self.spark._jvm, self.spark._jsparkSession.sessionState().newHadoopConf()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(self.paths.pop(name))
            path.getFileSystem(conf).delete(path, True)


def text_chunks(batch: pa.RecordBatch, max_bytes: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of a batch whose texts hold about ``max_bytes`` each; a longer text stands alone."""
    sizes = np.diff(np.asarray(_offsets(batch.column("text"))))
    total = np.concatenate([[0], np.cumsum(sizes)])
    start = 0
    while start < len(sizes):
        end = max(start + 1, int(np.searchsorted(total, total[start] + max_bytes, "right")) - 1)
        yield start, end
        start = end


def texts_of(batch: pa.RecordBatch, rows: int = 256) -> Iterator[str | None]:
    """The texts of a batch, a few at a time as Python strings."""
    column = batch.column("text")
    for at in range(0, len(column), rows):
        yield from column.slice(at, rows).to_pylist()


def _offsets(column: pa.Array) -> np.ndarray:
    lengths = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
    return np.concatenate([[0], np.cumsum(lengths.astype(np.int64))])


def crc_fold(column: str, folds: int):
    """crc32 of the id written as text, modulo ``folds``."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(folds)


def bounded_sample(df: DataFrame, limit: int, *key: str) -> DataFrame:
    """At most ``limit`` rows and about as many if there are more, the same ones on every run and for every split of the table.

    Only classifiers and pivots are fitted on it.  Rows are taken by a hash of ``key``, so nothing is sorted or shuffled: a threshold
    on the hash leaves about four times the limit, in 4,096 classes of another hash, and whole classes are taken while they fit.  Rows that
    repeat a key stand or fall together, so classes of more than an eighth of the limit are passed over.  Where that leaves
    nothing, even without the threshold, the rows of the ``limit`` smallest hashes of all columns are taken.
    """
    rows = df.count()
    if rows <= limit:
        return df
    scale, part = 1 << 30, F.pmod(F.xxhash64(F.lit(1), *key), F.lit(4096))
    for some in (df.where(F.pmod(F.xxhash64(*key), F.lit(scale)) < int(scale * 4 * limit / rows)), df):
        sizes = {r["c"]: r["n"] for r in some.groupBy(part.alias("c")).agg(F.count(F.lit(1)).alias("n")).collect()}
        taken, left = [], limit
        for c in sorted(sizes):
            if sizes[c] <= min(left, max(limit // 8, 1)):
                taken.append(c)
                left -= sizes[c]
        if taken:
            return some.where(part.isin(taken))
    return df.orderBy(F.xxhash64(*df.columns)).limit(limit)


def among(rows: DataFrame, key: str, keys: DataFrame, most: int = 1 << 26) -> DataFrame:
    """Rows whose key may be in ``keys`` (its only column, whole numbers): all that are, and few others.

    Keys set bits of a map of 16 bits a key, of ``most`` bits at most (a million words), which is broadcast.  It spares a shuffle
    rows that a later join would drop.
    """
    bits = 1 << 16
    while bits < min(most, 16 * keys.count()):
        bits *= 2

    def at(column: str):
        slot = F.pmod(F.xxhash64(column), F.lit(bits))
        return F.shiftright(slot, 6), F.expr("shiftleft(1L, CAST(__slot & 63 AS INT))"), slot

    word, bit, slot = at(keys.columns[0])
    words = keys.select(slot.alias("__slot"), word.alias("__word")).groupBy("__word").agg(F.bit_or(bit).alias("__bits"))
    word, bit, slot = at(key)
    marked = rows.withColumn("__slot", slot).withColumn("__word", word)
    return marked.join(F.broadcast(words), "__word").where(F.col("__bits").bitwiseAND(bit) != 0).select(*rows.columns)


def by_key(rows: DataFrame, per_key: DataFrame, key: str, total: int, share: int = 1000) -> DataFrame:
    """``rows`` joined with ``per_key``, whose keys are unique and whose ``size`` tells how many of the ``total`` rows have the key.

    Keys of more than a share of all rows, of which there are fewer than ``share``, are named on the driver and joined by a broadcast, so no
    task gets such a key's rows; the others are shuffled.
    """
    limit = max(total // share, 64)
    hot = [r[key] for r in per_key.where(F.col("size") > limit).select(key).collect()]
    if not hot:
        return rows.join(per_key.hint("merge"), key)
    light = rows.where(~F.col(key).isin(hot)).join(per_key.where(~F.col(key).isin(hot)).hint("merge"), key)
    return light.unionByName(rows.where(F.col(key).isin(hot)).join(F.broadcast(per_key.where(F.col(key).isin(hot))), key))


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser: xor-shifts and odd multipliers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHasher:
    """64-bit hashes of the words of many texts at once, without a Python loop over words."""

    BLANK = b" \t\n\x0b\x0c\r"

    def __init__(self, seed: int = 17):
        rng = np.random.default_rng(seed)
        self.byte = rng.integers(0, 2**64, 256, dtype=np.uint64)
        self.base = np.uint64(int(rng.integers(0, 2**63)) * 2 + 1)
        self.place = np.ones(1, dtype=np.uint64)
        self.blank = np.zeros(256, dtype=bool)
        self.blank[list(self.BLANK)] = True

    def __call__(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Word hashes of all texts, and where each text's words begin (one more entry than texts)."""
        joined = np.frombuffer(b"\n".join(texts) + b"\n", dtype=np.uint8)
        begin = np.cumsum([0, *(len(t) + 1 for t in texts)])
        at = np.flatnonzero(~self.blank[joined])
        if not len(at):
            return np.empty(0, np.uint64), np.zeros(len(texts) + 1, np.int64)
        first = np.flatnonzero(np.diff(at, prepend=-2) != 1)
        lengths = np.diff(first, append=len(at))
        if (most := int(lengths.max())) > len(self.place):
            with np.errstate(over="ignore"):
                self.place = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(2 * most, self.base)]), dtype=np.uint64)
        inside = np.arange(len(at)) - np.repeat(first, lengths)
        with np.errstate(over="ignore"):
            hashes = mix64(np.add.reduceat(self.byte[joined[at]] * self.place[inside], first) + lengths.astype(np.uint64))
        return hashes, np.searchsorted(at[first], begin)


def without(rows: DataFrame, drop: DataFrame, key: str, broadcast_rows: int = 1_000_000) -> DataFrame:
    """Rows whose key is not in ``drop``; rows without a key stay.  A counted small side is broadcast, a larger one is shuffled."""
    drop = drop.select(key).where(F.col(key).isNotNull()).distinct()
    return rows.join(F.broadcast(drop) if drop.count() <= broadcast_rows else drop, key, "left_anti").select(*rows.columns)
