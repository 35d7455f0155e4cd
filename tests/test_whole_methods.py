"""The methods of the experiment over the whole planted table, with nothing cut."""

import glob
import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sparseanon.operators import measure, split
from sparseanon.plans import around, workloads


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for f in glob.glob(f"{tiny}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("method", ["nn_exact", "nn_lsh", "band"])
def test_invariants(spark, tiny, con, method):
    name = f"{method}_invariants"
    got = entry.queries()[name](spark, tiny).first().asDict()
    res = con.execute(entry.oracle_sql()[name])
    assert got == dict(zip([d[0] for d in res.description], res.fetchone(), strict=True))


def test_no_node_stays_unsplit(spark):
    """A chain: each split takes one basket off, so a limit of levels leaves a node that can still be split."""
    baskets = spark.createDataFrame([(t, [t], []) for t in range(9)], "tid long, qid array<int>, sens array<int>")
    groups = split.split_groups(baskets, 2)
    assert groups.select("group_id").distinct().count() == 9
    assert split.split_groups(baskets, 2, max_levels=6).select("group_id").distinct().count() < 9
    left = split.split_scores(groups.select("tid", F.col("group_id").alias("node")), baskets, 2)
    assert left.isEmpty()


def test_registered_workloads_take_all_methods_and_seeds(monkeypatch):
    seen = {}
    monkeypatch.setattr(workloads, "run_workload", lambda spark, d, name, methods=workloads.METHODS, seeds=range(3), draw="frequent": seen.update({name: (methods, list(seeds), draw)}))
    for name in ("workload_error_by_r", "workload_alpha", "workload_item_order"):
        around.ROWS_ONLY[name](None, "")
    assert seen == dict.fromkeys(("W7", "W13", "W14"), (("gray", "band", "nn_lsh", "nn_exact", "split_permute"), list(range(10)), "uniform"))


def test_hundred_queries_in_one_pass(spark):
    baskets = spark.createDataFrame([(1, [1, 2], [9]), (2, [2], []), (3, [1], [9]), (4, [], [])], "tid long, qid array<int>, sens array<int>")
    groups = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 2)], "tid long, group_id long")
    got = measure.pdfs(baskets, groups, [(q, 9, [1, 2]) for q in range(100)]).groupBy("cell").agg(F.sum("act").alias("act"), F.sum("est").alias("est")).collect()
    assert {r["cell"]: (r["act"], r["est"]) for r in got} == {0: (0.0, 25.0), 1: (50.0, 25.0), 2: (0.0, 25.0), 3: (50.0, 25.0)}
