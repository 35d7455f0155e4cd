"""The sweeps' methods run side by side, and their errors come from one pass; degrees by sketches without a sketch per cell."""

import random
import threading
from types import SimpleNamespace

from pyspark.sql import functions as F

from sparseanon.operators import band, measure
from sparseanon.plans import workloads


def test_one_pass_serves_all_assignments(spark):
    rng = random.Random(6)
    rows = [(t, sorted(rng.sample(range(1, 9), rng.randint(0, 4))), sorted(rng.sample([91, 92], rng.choice([0, 0, 1, 2])))) for t in range(80)]
    queries = [(q, rng.choice([None, 91, 92]), rng.sample(range(1, 9), 2)) for q in range(12)]
    baskets = spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>")
    groups = [baskets.selectExpr("tid", f"tid % {k} as group_id") for k in (3, 7)]
    got = sorted(map(tuple, measure.pdfs_by(baskets, groups, queries).collect()))
    each = sorted((i, *x) for i, g in enumerate(groups) for x in measure.pdfs(baskets, g, queries).collect())
    assert [x[:4] for x in got] == [x[:4] for x in each]
    assert all(abs(a - b) < 1e-9 for x, y in zip(got, each, strict=True) for a, b in zip(x[4:], y[4:], strict=True))


def test_methods_wait_for_each_other(spark, monkeypatch):
    bs = SimpleNamespace(items=spark.range(1), baskets=spark.range(1))
    met, passes = threading.Barrier(len(workloads.METHODS)), []

    def anonymize(bs, p, method, **options):
        met.wait(20)
        return SimpleNamespace(assignment=method, seconds={"group": 0.0}, work={})

    monkeypatch.setattr(workloads, "basket_set", lambda *a: bs)
    monkeypatch.setattr(workloads, "anonymize", anonymize)
    monkeypatch.setattr(workloads, "workload_errors", lambda bs, made, rs, *a, **k: passes.append(made) or [dict.fromkeys(rs, float(i)) for i, _ in enumerate(made)])
    rows = workloads.run_workload(spark, "", "W7").collect()
    assert passes == [list(workloads.METHODS)]
    assert {(r["method"], r["r"], r["re"]) for r in rows} == {(m, r, float(i)) for i, m in enumerate(workloads.METHODS) for r in workloads.R_GRID}


def test_sketched_degrees_are_near_and_stand_in_no_cell(spark):
    rng = random.Random(7)
    cells = spark.createDataFrame([(t, f"i{x}") for t in range(4000) for x in {int(40 * rng.random() ** 3), 40 + t % 900}], "tid long, item string").repartition(3)
    got = band.overlap_degree(cells, "sketch")
    assert "hll" not in got._jdf.queryExecution().toString()
    both = got.select("tid", F.col("degree").alias("about")).join(band.overlap_degree(cells), "tid")
    off = both.select(F.abs(F.col("about") - F.col("degree")) / (F.col("degree") + 1)).toPandas().iloc[:, 0]
    assert len(off) == 4000 and off.max() < 0.1 and off.mean() < 0.03
