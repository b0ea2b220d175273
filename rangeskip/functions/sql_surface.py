"""Functions for SQL users: pruning and reading signatures inside a statement."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .. import signatures
from ..index import Index


def register(spark: SparkSession, index: Index) -> None:
    """``prune_partitions(lo, hi)`` gives the part_id values that a range predicate keeps; ``explain_signature(text)`` the set range ids.

    The index travels in the functions, so it has to fit a task: partitions times words, which is checked.
    """
    ranges = index.ranges()
    if index.signatures.count() * signatures.n_words(index.m) > 20_000_000:
        raise ValueError("the index is too large for a table function; use scan.pruned")
    held = [(r["part_id"], list(r["words"])) for r in index.signatures.collect()]

    @udtf(returnType="part_id string")
    class PrunePartitions:
        def eval(self, lo: int, hi: int) -> Iterator[tuple[str]]:
            words = signatures.encode_one([(lo, hi)], ranges)
            for part, own in held:
                if any(a & b for a, b in zip(own, words, strict=True)):
                    yield (part,)

    @udtf(returnType="range_id int, lo bigint, hi bigint")
    class ExplainSignature:
        def eval(self, bits: str) -> Iterator[tuple[int, int, int]]:
            for i, bit in enumerate(reversed(bits)):
                if bit == "1":
                    yield (i + 1, *ranges[i])

    spark.udtf.register("prune_partitions", PrunePartitions)
    spark.udtf.register("explain_signature", ExplainSignature)
    index.directory.createOrReplaceTempView("directory")
    index.signatures.createOrReplaceTempView("signatures")
