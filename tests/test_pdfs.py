"""Distributions of many queries against plain counting; no basket is set against queries that ask for none of its items."""

import random
from collections import Counter

import pytest

from sparseanon.operators import measure


@pytest.mark.parametrize("want_all", [False, True])
def test_by_plain_counting(spark, want_all):
    rng = random.Random(4)
    rows = [(t, sorted(rng.sample(range(1, 9), rng.randint(0, 4))), sorted(rng.sample([91, 92, 93], rng.choice([0, 0, 1, 2]))), rng.randint(1, 12)) for t in range(90)]
    rows += [(100, [1, 2], [91], 50), (101, [1, 2], [], 50)]
    queries = [(q, None if want_all else rng.choice([91, 92, 93]), rng.sample(range(1, 9), rng.randint(1, 3))) for q in range(20)]
    cell = lambda qid, items: sum(1 << k for k, i in enumerate(items) if i in qid)
    want = {}
    for q, s, items in queries:
        for x in [91, 92, 93] if s is None else [s]:
            total = sum(x in r[2] for r in rows)
            size, freq = Counter(r[3] for r in rows), Counter(r[3] for r in rows if x in r[2])
            est, act = Counter(), Counter(cell(r[1], items) for r in rows if x in r[2])
            for (g, c), b in Counter((r[3], cell(r[1], items)) for r in rows).items():
                if freq[g]:
                    est[c] += freq[g] * b / size[g]
            want |= {(q, x, c): (round(act[c] / total, 9), round(e / total, 9)) for c, e in est.items()}
    baskets = spark.createDataFrame([r[:3] for r in rows], "tid long, qid array<int>, sens array<int>")
    groups = spark.createDataFrame([(r[0], r[3]) for r in rows], "tid long, group_id long")
    got = measure.pdfs(baskets, groups, queries).collect()
    assert {(r["query_id"], r["item_id"], r["cell"]): (round(r["act"], 9), round(r["est"], 9)) for r in got} == want


def test_rows_are_not_multiplied_by_queries(spark, monkeypatch):
    sizes = []
    keep = measure.written
    monkeypatch.setattr(measure, "written", lambda df, what: sizes.append((what, (out := keep(df, what)).count())) or out)
    baskets = spark.createDataFrame([(t, [1 + t % 50], [91] if t % 10 == 0 else []) for t in range(500)], "tid long, qid array<int>, sens array<int>")
    groups = baskets.selectExpr("tid", "tid div 10 as group_id")
    measure.pdfs(baskets, groups, [(q, 91, [1 + q % 50]) for q in range(100)]).collect()
    assert max(n for _, n in sizes) <= 1000
