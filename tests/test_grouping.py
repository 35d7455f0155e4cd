import random

import numpy as np
import pytest

from sparseanon.facade import anonymize
from sparseanon.model import BasketSet, feasible
from sparseanon.operators import group, measure, nearest, order
from sparseanon.sources import fixtures as X
from tests import reference


def rows_of(n, d, m, seed, several=False):
    rng = random.Random(seed)
    out = []
    for t in range(n):
        q = sorted(rng.sample(range(1, d + 1), rng.randint(0, min(5, d))))
        k = (rng.random() < 0.25) + (several and rng.random() < 0.1)
        out.append((t, q, sorted(rng.sample(range(1001, 1001 + m), k))))
    return out


def frame(spark, rows):
    return spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>")


def sets(rows):
    return [(t, frozenset(q), frozenset(s)) for t, q, s in rows]


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("several", [False, True])
def test_window_equals_serial(seed, several):
    rows = rows_of(150, 12, 6, seed, several)
    for p, alpha in ((2, 1), (4, 1), (4, 2)):
        got, _ = group.window_groups([r[0] for r in rows], [np.array(r[1]) for r in rows], [tuple(r[2]) for r in rows], p, alpha)
        want = reference.window_groups(sets(rows), p, alpha)
        assert {t: g for (t, _, _), g in zip(rows, got.tolist(), strict=True)} == want


@pytest.mark.parametrize("batch", [1, 16])
def test_nearest_equals_serial(spark, batch):
    rows = rows_of(90, 10, 8, 5, True)
    want = reference.nearest_groups(sets(rows), 3)
    got = {r["tid"]: r["group_id"] for r in nearest.nn_exact(frame(spark, rows), 3, batch=batch)[0].collect()}
    assert got == want


def test_hash_tables_with_fallback(spark):
    rows = rows_of(60, 8, 6, 7)
    a, work = nearest.nn_lsh(frame(spark, rows), 3, 8, width=4, tables=3, batch=16)
    groups = a.collect()
    assert len({r["tid"] for r in groups}) == 60 and work["batches"] > 0


def check_partition(bs, made, p, n):
    rows = made.assignment.collect()
    assert len(rows) == n and len({r["tid"] for r in rows}) == n
    assert measure.breaches(made.pub_sens, p).count() == 0
    assert set(made.pub_qid.columns) == {"group_id", "row_no", "qid"}


@pytest.mark.parametrize("method", ["gray", "given", "band", "deal_permute", "split_permute", "single_group"])
def test_every_method_keeps_its_bound(spark, method):
    rows = rows_of(160, 10, 8, 11)
    baskets = frame(spark, rows)
    items = spark.createDataFrame([(str(i), 1, i > 1000, i, i if i < 1000 else None) for i in [*range(1, 11), *range(1001, 1009)]], "item string, support long, is_sensitive boolean, item_id int, rank int")
    assert feasible(baskets, 4)
    made = anonymize(BasketSet(items, baskets), 4, method)
    check_partition(None, made, 4, 160)


def test_blocks_keep_the_bound_everywhere(spark):
    rows = rows_of(400, 10, 8, 3)
    ordered = order.order_gray(frame(spark, rows))
    a = group.group_window(ordered, 4, block_rows=50)
    from sparseanon.operators.publish import publish

    assert measure.breaches(publish(frame(spark, rows), a)[1], 4).count() == 0


def test_infeasible_is_refused(spark):
    rows = [(t, [1], [1001]) for t in range(6)]
    with pytest.raises(ValueError):
        group.group_window(order.order_gray(frame(spark, rows)), 2).collect()
    with pytest.raises(ValueError):
        nearest.nn_exact(frame(spark, rows), 2)


def test_no_sensitive_basket_and_p_of_one(spark):
    plain = frame(spark, [(t, [1], []) for t in range(5)])
    a = group.group_window(order.order_gray(plain), 3).collect()
    assert {r["kind"] for r in a} == {"residual"}
    rows = frame(spark, rows_of(40, 6, 4, 2))
    a = group.group_window(order.order_gray(rows), 1)
    assert abs(measure.reconstruction_error(rows, a, [1, 2]).first()[0]) < 1e-9


def test_example(spark):
    bs = X.example(spark)
    a = spark.createDataFrame([(1, 1), (2, 1), (5, 1), (4, 2), (3, 2)], "tid long, group_id long")
    from sparseanon.operators.publish import publish

    _, pub_sens = publish(bs.baskets, a)
    assert sorted(r["degree"] for r in measure.group_degree(pub_sens).collect()) == [2.0, 3.0]
    kl = {r["item_id"]: r["kl"] for r in measure.kl(measure.pdfs(bs.baskets, a, [(0, None, [4, 3])])).collect()}
    assert abs(kl[101] - np.log(2)) < 1e-9 and abs(kl[102] - np.log(1.5)) < 1e-9
    conf = measure.rule_confidence(bs.baskets, a, 101, [4, 2]).first()
    assert conf["actual_forward"] == 1.0 and conf["estimate_forward"] == 0.5


def test_lsh_example(spark):
    b = X.example(spark).baskets
    keys = nearest.lsh_keys(b, nearest.projection_bits(spark, np.array([[1, 2], [2, 4]])), 2)
    n = {r["table_no"]: r["n"] for r in keys.groupBy("table_no").agg({"key": "count"}).withColumnRenamed("count(key)", "n").collect()}
    assert n == {0: 5, 1: 5}
    assert keys.where("table_no = 0").select("key").distinct().count() == 2
    assert [r["tid"] for r in nearest.near_neighbour(b, keys, 2, 1, 1.1).collect()] == [1, 5]
    assert nearest.near_neighbour(b, keys, 3, 1, 1.1).count() == 0


def test_result_does_not_depend_on_partitions(spark):
    rows = rows_of(200, 10, 8, 9)
    one = {(r["tid"], r["group_id"]) for r in group.group_window(order.order_gray(frame(spark, rows)), 4, mode="single").collect()}
    random.Random(1).shuffle(rows)
    two = {(r["tid"], r["group_id"]) for r in group.group_window(order.order_gray(frame(spark, rows).repartition(7)), 4, mode="single").collect()}
    assert one == two
