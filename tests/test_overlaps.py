"""Links between baskets that share items, without the pairs."""

import glob
import os
import random

import duckdb
import pytest

import __spark_entry__ as entry
from sparseanon.operators import band, measure, order

RNG = random.Random(3)
BASKETS = {t: set(RNG.sample(range(300), RNG.randint(1, 6))) for t in range(120)} | {t: {0, RNG.randint(300, 500)} for t in range(120, 200)} | {200: {999}, 201: {5, 6}, 202: {5, 6}}


@pytest.fixture(scope="module")
def cells(spark):
    return spark.createDataFrame([(t, str(x)) for t, b in BASKETS.items() for x in b], "tid long, item string").cache()


def no_pairs(cells):
    raise AssertionError("edges were made")


@pytest.mark.parametrize("block", [7, 1 << 14])
def test_degree_by_brute_force(spark, cells, monkeypatch, block):
    monkeypatch.setattr(band, "overlap_edges", no_pairs)
    monkeypatch.setattr(band, "BLOCK_CONTENTS", block)
    want = {t: sum(u != t and bool(b & c) for u, c in BASKETS.items()) for t, b in BASKETS.items()}
    assert dict(band.overlap_degree(cells).select("tid", "degree").collect()) == want


def test_degree_of_nothing(cells):
    assert band.overlap_degree(cells.limit(0)).count() == 0


def test_bandwidth_equals_that_of_the_edges(spark, cells):
    at = order.with_position(cells.select("tid").distinct(), ["tid"])
    assert measure.overlap_bandwidth(cells, at).first()[0] == measure.graph_bandwidth(band.overlap_edges(cells), at).first()[0]


@pytest.mark.parametrize("name", ["graph_bandwidth_all", "band_is_permutation_all", "row_overlap_degree_all", "overlap_pairs"])
def test_queries_without_pairs(spark, tiny, monkeypatch, name):
    monkeypatch.setattr(band, "overlap_edges", no_pairs)
    con = duckdb.connect()
    for f in glob.glob(f"{tiny}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    got = entry.queries()[name](spark, tiny)
    res = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in res.description]
    assert sorted(names) == sorted(got.columns)
    assert sorted(tuple(r[c] for c in names) for r in got.collect()) == sorted(res.fetchall())
