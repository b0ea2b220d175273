"""Reading only the partitions that an index keeps."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workload

IN_LIST = 1000


_made: dict[str, str] = {}


def work_dir(spark: SparkSession) -> str:
    """This application's folder for partitioned copies, saved indexes and stored tables.

    It lies under spark.checkpoint.dir, which all executors see, or is a temporary one where that is unset.
    """
    app = spark.sparkContext.applicationId
    if app not in _made:
        base = spark.conf.get("spark.checkpoint.dir", None)
        _made[app] = f"{base.rstrip('/')}/rangeskip-{app}" if base else "file://" + tempfile.mkdtemp(prefix="rangeskip-")
    return _made[app]


def stored(df: DataFrame, by: str | None = None) -> DataFrame:
    """``df`` written to the work folder, in folders by the column ``by`` if named, and read back: computed once, and lost with no executor."""
    path = f"{work_dir(df.sparkSession)}/{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def keep_only(df: DataFrame, kept: DataFrame) -> DataFrame:
    """Rows of the kept partitions: a literal list, which prunes folders when files are listed, or a semi-join that prunes at run time.

    One row more than the list allows is fetched, so the driver never holds more.
    """
    ids = [r["part_id"] for r in kept.limit(IN_LIST + 1).collect()]
    if not ids:
        return df.where(F.lit(False))
    if len(ids) <= IN_LIST:
        return df.where(F.col("part_id").isin(ids))
    return df.join(kept.select("part_id").distinct(), "part_id", "left_semi")


def pruned(df: DataFrame, predicate: tuple | str, column: str, index, bound=None) -> DataFrame:
    """Rows of ``df`` that satisfy ``predicate`` on ``column``; partitions that the index rules out are not read.

    The predicate itself stays in the plan, so the result equals the full scan's.
    """
    pred = workload.parse(df.sparkSession, predicate, column) if isinstance(predicate, str) else predicate
    return keep_only(df, index.survivors(pred, bound)).where(workload.sql(pred, column))


def files_read(df: DataFrame) -> int:
    """How many files a plan reads rows from."""
    return df.select("_metadata.file_path").distinct().count()
