"""The entry point's contract, and that the core stands without the training-data operators."""

import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from rangeskip import queries as core
from rangeskip.operators import surface

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ("popularity_hot", "gap_costs_orderkey", "subranges_k4_orderkey", "disjoint_remainder", "compact_trace", "partition_signatures", "prune_pairs", "gaps_preserved", "op_range_join", "op_asof_join", "op_pivot", "files_and_rows_read", "example_encoding", "example_popularity", "example_cuts", "example_split", "example_merge", "semi_join_reduced", "flagship")


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert rows and set(rows[0].asDict()) == {"o_orderstatus", "n", "total"}


def test_names():
    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names) and set(core.QUERIES) | set(surface.QUERIES) <= set(names)


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_oracle(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    df = entry.queries()[name](spark, sf_dir)
    found = con.execute(entry.oracle_sql()[name])
    order = [[d[0] for d in found.description].index(c) for c in df.columns]
    want = [tuple(r[i] for i in order) for r in found.fetchall()]
    assert sorted(map(repr, map(tuple, df.collect()))) == sorted(map(repr, want))


def test_imports_without_training_data_operators(tmp_path):
    root = Path(entry.__file__).parent
    shutil.copytree(root / "rangeskip", tmp_path / "rangeskip", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), any(n[:2] == 'op' and n[2].isdigit() for n in e.queries()))"], cwd=tmp_path, env={"PATH": "", "PYTHONPATH": ""}, capture_output=True, text=True)
    assert out.stdout.split() == [str(len(set(core.QUERIES) | set(surface.QUERIES) | set(entry.streams.QUERIES))), "False"], out.stderr


@pytest.mark.parametrize(("name", "table"), [("example_popularity", "orders"), ("example_split", "lineitem"), ("example_cuts", "lineitem"), ("example_merge", "lineitem"), ("example_encoding", "orders")])
def test_examples_read_a_given_table(spark, sf_dir, monkeypatch, name, table):
    from pyspark.sql.classic.dataframe import DataFrame
    from pyspark.sql.readwriter import DataFrameReader

    asked, plain = [], DataFrameReader.parquet
    monkeypatch.setattr(DataFrameReader, "parquet", lambda self, *paths, **options: asked.extend(paths) or plain(self, *paths, **options))
    assert isinstance(entry.queries()[name](spark, sf_dir), DataFrame) and f"{sf_dir}/{table}.parquet" in asked
