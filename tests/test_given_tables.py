"""Queries whose job stood on made-up rows: they read a given table and equal their SQL."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from sparseanon.sources import fixtures

ON_TABLES = [
    "gray_code_table",
    "gray_decode_bits",
    "gray_run_lengths",
    "lsh_tables_needed",
    "bit_sampling_chance",
    "dense_pivot_example",
    "gray_order_example",
    "udtf_probe_example",
    "bfs_sql_example",
    "gray_example_groups",
]


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for f in glob.glob(f"{tiny}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", ON_TABLES)
def test_reads_a_table_and_equals_sql(spark, tiny, con, monkeypatch, name):
    read, table = [], fixtures.table
    monkeypatch.setattr(fixtures, "table", lambda *x: read.append(x[-1]) or table(*x))
    got = entry.queries()[name](spark, tiny)
    res = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in res.description]
    want = sorted(res.fetchall())
    assert sorted(names) == sorted(got.columns)
    assert sorted(tuple(r[c] for c in names) for r in got.collect()) == want
    assert read and want
