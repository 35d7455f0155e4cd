from sparseanon.operators import extra, group, measure, order
from sparseanon.plans.workloads import run_workload
from sparseanon.sources import fixtures as X


def test_exhaustive_optimum(spark):
    bs = X.example(spark)
    assert sum(1 for _ in extra.set_partitions(5)) == 52
    a = group.group_window(order.order_gray(bs.baskets), 2, mode="single")
    rows = [(frozenset(r["qid"]), frozenset(r["sens"])) for r in bs.baskets.join(a, "tid").collect()]
    assert extra.best_error(rows, 2, [4, 3]) >= 0
    by_hand = measure.reconstruction_error(bs.baskets, a, [4, 3]).first()[0]
    assert extra.optimal_gap(bs.baskets, a, 2, [4, 3]) >= -1e-9
    assert abs(by_hand - (extra.optimal_gap(bs.baskets, a, 2, [4, 3]) + extra.best_error(rows, 2, [4, 3]))) < 1e-6


def test_degree_aggregate(spark):
    df = spark.createDataFrame([(1, 6, 2), (1, 6, 3), (2, 4, 0)], "g int, size long, freq long")
    got = dict(df.groupBy("g").agg(extra.degree_aggregate()("size", "freq").alias("d")).collect())
    assert got == {1: 2.0, 2: float("inf")}


def test_example_workload(spark):
    assert run_workload(spark, "", "W12").groupBy("method").count().count() == 5
