"""Re-identification against plain counting, with contents that list their subsets and with longer ones."""

import random
from collections import Counter
from hashlib import md5

import pytest

from sparseanon.operators import measure

RNG = random.Random(5)
BASKETS = {t: RNG.sample("abcdefghij", RNG.randint(1, 4)) for t in range(60)} | {t: RNG.sample("abcdefghijklmnop", RNG.randint(7, 9)) for t in range(60, 80)}
BASKETS |= {t + 100: x for t, x in list(BASKETS.items())[:10]}


def by_hand(ks, short):
    out = []
    for k in ks:
        c = Counter()
        for t, items in BASKETS.items():
            drawn = sorted(items, key=lambda x: (md5(f"1:{t}:{x}".encode()).hexdigest(), x))[:k]
            if len(drawn) == k or short == "use_all":
                c[sum(set(drawn) <= set(x) for x in BASKETS.values()) == 1] += 1
        out.append((k, c[True] + c[False], c[True]))
    return out


@pytest.mark.parametrize("short", ["exclude", "use_all"])
@pytest.mark.parametrize("most", [3000, 20, 0])
def test_by_plain_counting(spark, monkeypatch, most, short):
    monkeypatch.setattr(measure, "MOST_SUBSETS", most)
    cells = spark.createDataFrame([(t, x) for t, items in BASKETS.items() for x in items], "tid long, item string")
    got = measure.reidentified(cells, (1, 2, 3), short=short).select("k", "n_tested", "n_unique").collect()
    assert sorted(map(tuple, got)) == by_hand((1, 2, 3), short)


def test_repeated_pairs_and_items_of_two_words(spark, monkeypatch):
    # 17 bits an item: draws of four take two words; tasks sort what they gathered after few rows
    monkeypatch.setattr(measure, "GATHERED", 100)
    many = {t + 1000: [f"item{t}"] for t in range(1 << 16)}
    rows = [(t, x) for t, items in (BASKETS | many).items() for x in items]
    cells = spark.createDataFrame(rows + rows[:500], "tid long, item string")
    got = measure.reidentified(cells, (1, 2, 3, 4)).select("k", "n_tested", "n_unique").collect()
    (_, n, alone), *rest = by_hand((1, 2, 3, 4), "exclude")
    assert sorted(map(tuple, got)) == [(1, n + len(many), alone + len(many)), *rest]


def test_copies_are_not_listed(spark, monkeypatch):
    monkeypatch.setattr(measure, "_listed", None)
    cells = spark.createDataFrame([(t + n, x) for t, items in BASKETS.items() for x in items for n in (0, 1000)], "tid long, item string")
    got = measure.reidentified(cells, (1, 2)).collect()
    assert sorted(map(tuple, got)) == [(k, n * 2, 0, 0.0) for k, n, _ in by_hand((1, 2), "exclude")]
    assert [tuple(r) for r in measure.reidentified(cells.where("false"), (1,)).collect()] == [(1, 0, 0, None)]
