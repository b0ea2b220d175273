"""A Python data source ``rangeskip``: Parquet partitions behind a saved index, skipped by the filters pushed to it.

Options: ``path`` (folder with one ``part_id=`` folder per partition), ``index`` (a saved index), ``column`` (the indexed one) and, where its values are no
whole numbers, ``kind`` with ``quantum`` or ``scale``, as ``ordinals.encode`` takes them; literals of filters become ordinals by them.  Filter
push-down needs ``spark.sql.python.filterPushdown.enabled``, which ``register`` sets for the session.  Paths must be readable by pyarrow on driver and executors.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.pandas.types import from_arrow_schema

from .. import ordinals, signatures, workload


@dataclass
class Part(InputPartition):
    value: str


def _plain(path: str) -> str:
    return path.removeprefix("file://")


class SkippingReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.path, self.column = _plain(options["path"]), options["column"]
        self.index = _plain(options["index"])
        kind, quantum, scale = options.get("kind", "int"), options.get("quantum"), options.get("scale")
        self.bound = lambda x: ordinals.bounds(x, kind, float(quantum) if quantum else None, int(scale) if scale else None)
        self.asked: list[list[tuple[int, int]]] = []

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        ops = {EqualTo: "=", LessThan: "<", LessThanOrEqual: "<=", GreaterThan: ">", GreaterThanOrEqual: ">="}
        for f in filters:
            if getattr(f, "attribute", None) == (self.column,):
                if type(f) in ops:
                    self.asked.append(workload.intervals((ops[type(f)], f.value), self.bound))
                elif isinstance(f, In):
                    self.asked.append(workload.intervals(("in", tuple(f.value)), self.bound))
            yield f  # Spark keeps every filter: the index only rules partitions out

    def partitions(self) -> list[Part]:
        ranges = sorted(ds.dataset(f"{self.index}/directory").to_table().to_pylist(), key=lambda r: r["range_id"])
        rows = ds.dataset(f"{self.index}/signatures").to_table(columns=["part_id", "words"]).to_pylist()
        asked = [signatures.encode_one(own, [(r["lo"], r["hi"]) for r in ranges]) for own in self.asked]
        kept = [Part(row["part_id"]) for row in rows if all(any(a & b for a, b in zip(row["words"], words, strict=True)) for words in asked)]
        return kept or [Part("")]

    def read(self, partition: Part) -> Iterator[pa.RecordBatch]:
        if partition.value:
            folder = f"{self.path}/part_id={quote(partition.value, safe=' -_.')}"
            for batch in ds.dataset(folder, format="parquet").to_batches():
                yield batch.append_column("part_id", pa.array([partition.value] * batch.num_rows, pa.string()))


class SkippingSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "rangeskip"

    def schema(self):
        import glob

        first = sorted(glob.glob(f"{_plain(self.options['path'])}/part_id=*/*.parquet"))[0]
        return from_arrow_schema(pq.read_schema(first)).add("part_id", "string")

    def reader(self, schema) -> SkippingReader:
        return SkippingReader(self.options)


def register(spark) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(SkippingSource)
