"""Every method of the facade, its options, counters and publication."""

import random

import pytest
from pyspark.sql import functions as F

from sparseanon.facade import METHODS, anonymize
from sparseanon.model import from_cells
from sparseanon.operators import measure, nearest
from tests import reference


@pytest.fixture(scope="module")
def bs(spark):
    rng = random.Random(3)
    rows = []
    for t in range(120):
        rows += [(t, f"i{x:02d}") for x in rng.sample(range(14), rng.randint(1, 5))]
        if rng.random() < 0.2:
            rows.append((t, f"!{rng.randrange(6)}"))
    made = from_cells(spark.createDataFrame(rows, "tid long, item string"), F.col("item").startswith("!"))
    return type(made)(made.items.cache(), made.baskets.cache())


@pytest.mark.parametrize("method", METHODS)
def test_every_method_keeps_the_degree(bs, method):
    made = anonymize(bs, 3, method)
    tids = [r["tid"] for r in made.assignment.collect()]
    assert sorted(tids) == list(range(120))
    assert measure.breaches(made.pub_sens, 3).count() == 0
    assert made.seconds["group"] > 0 and (("order" in made.seconds) == (method in ("gray", "band", "given", "random")))
    if method == "split_generalize":
        assert made.pub_qid.columns == ["group_id", "item", "state", "group_size"] and {r["state"] for r in made.pub_qid.collect()} <= {"1", "*"}
    else:
        assert made.pub_qid.columns == ["group_id", "row_no", "qid"] and made.pub_qid.count() == 120
    if method.startswith("nn_"):
        assert made.work["distances"] > 0 and made.work["batches"] > 0


@pytest.mark.parametrize("method", ["gray", "band", "given"])
def test_item_order_takes_a_seed(bs, method):
    made = anonymize(bs, 3, method, item_order="random", seed=3)
    assert made.assignment.count() == 120


def test_rejection_option_reaches_the_neighbours(spark):
    """One sensitive item in half of the baskets: with degree two, taking conflict-free pairs soon leaves the rest without."""
    rows = [(t, [1 + t % 3], [9] if t % 2 else []) for t in range(11)] + [(20 + t, [5], [8]) for t in range(2)]
    baskets = spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>")
    groups = {}
    for on_reject in ("continue", "stop"):
        made, work = nearest.nn_exact(baskets, 2, on_reject=on_reject)
        groups[on_reject] = (made.where("kind = 'seeded'").count(), work["rejected"])
    assert groups["stop"][0] <= groups["continue"][0] and groups["stop"][1] <= 1


def test_forced_lists_grow_until_enough(spark):
    """A seed whose nearest baskets all conflict with each other needs longer lists than the first."""
    rng = random.Random(1)
    rows = [(t, [1, 2, 3], [1000 + t % 2]) for t in range(60)] + [(100 + t, sorted(rng.sample(range(1, 9), 3)), []) for t in range(200)]
    baskets = spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>")
    want = reference.nearest_groups([(t, frozenset(q), frozenset(s)) for t, q, s in rows], 4)
    got = {r["tid"]: r["group_id"] for r in nearest.nn_exact(baskets, 4, batch=8)[0].collect()}
    assert got == want


def test_sampling_family_is_sensitive():
    """The chance of agreeing falls with the distance, and Monte-Carlo draws agree with it."""
    chance = [nearest.bit_sampling_p(40, d, 4, 8) for d in (0, 2, 6, 12)]
    assert chance[0] == (1.0, 1.0) and all(a > b for a, b in zip(chance, chance[1:], strict=False))
    rng = random.Random(0)
    draws = 4000
    hits = sum(not set(rng.sample(range(40), 4)) & set(range(6)) for _ in range(draws))
    assert abs(hits / draws - chance[2][0]) < 0.03


def test_clusters_of_originals_against_published(bs):
    width, ids = bs.items.where("not is_sensitive").count(), [r["item_id"] for r in bs.items.where("is_sensitive").collect()]
    raw = measure.cluster_accuracy(bs.baskets, None, width, ids, k=4).first()[0]
    made = anonymize(bs, 3, "gray")
    got = measure.cluster_accuracy(bs.baskets, made.assignment, width, ids, k=4).first()[0]
    assert 0 < got <= 1 and 0 < raw <= 1 and got / raw <= 1.1
