"""Seeds amid long runs of conflicting rows: the groups of a row-by-row scan, without the scan."""

import random
import time

import numpy as np
import pytest

from sparseanon.operators import group


def drawn(n: int, seed: int, dense: bool) -> tuple:
    rng = random.Random(seed)
    tids = rng.sample(range(10 * n), n)
    sens = [tuple(sorted(rng.sample([7, 8, 9], rng.choice([1, 1, 2])))) if (i % n < n // 5) == dense and rng.random() < 0.9 else () for i in range(n)]
    return tids, [np.array(rng.sample(range(6), rng.randint(0, 3))) for _ in range(n)], sens


@pytest.mark.parametrize("scan", ["outward", "back"])
@pytest.mark.parametrize("p", [2, 3, 5])
def test_same_groups_as_row_by_row(monkeypatch, p, scan):
    for seed in range(8):
        rows = drawn(240, seed, True)
        monkeypatch.setattr(group, "ONE_BY_ONE", 1 << 40)
        plain, _ = group.window_groups(*rows, p, scan=scan)
        for near in (0, 5):
            monkeypatch.setattr(group, "ONE_BY_ONE", near - 4 * p)
            told, _ = group.window_groups(*rows, p, scan=scan)
            assert plain.tolist() == told.tolist()
        assert (plain >= 0).any()


def test_a_long_run_is_not_scanned_by_every_seed():
    n, run = 60_000, 12_000
    sens = [(1 + i % 2,) if i < run else () for i in range(n)]
    began = time.process_time()
    found, seeded = group.window_groups(list(range(n)), [np.array([], np.int64)] * n, sens, 4)
    assert seeded[:run].all() and time.process_time() - began < 15


def test_publications_are_planned_by_size(spark, tiny, monkeypatch):
    from sparseanon.streaming import baskets as S

    told, plain = [], S.anonymize
    monkeypatch.setattr(S, "anonymize", lambda bs, *a, **k: told.append(bs.baskets.sparkSession.conf.get("spark.sql.adaptive.enabled")) or plain(bs, *a, **k))
    rows = S.anonymize_stream(spark, tiny, 4, ["1/0", "1/1"]).collect()
    assert told and set(told) == {"true"}
    assert sum(r["n"] for r in rows) + max(rows, key=lambda r: r["batch_id"])["waiting"] > 0


def test_negative_tids_are_grouped_alike():
    tids, qids, sens = drawn(240, 3, True)
    plain, seeded = group.window_groups(tids, qids, sens, 4)
    below, also = group.window_groups([t - 10_000 for t in tids], qids, sens, 4)
    assert seeded.tolist() == also.tolist() and (plain[seeded] - 10_000).tolist() == below[seeded].tolist()
