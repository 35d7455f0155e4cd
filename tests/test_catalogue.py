import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry

SOME = [
    "basket_arrays", "item_support_rank", "gray_order_f3", "succ_distance_gray", "lsh_keys_f3", "act_pdf", "kl_deal", "re_all_items_deal",
    "reidentified_f6", "split_level1_scores", "gray_invariants", "overlap_components_all", "reidentified_f1", "bit_sampling_chance", "within_hour", "stream_session_baskets",
]


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for f in glob.glob(f"{tiny}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, tiny, con, name):
    got = entry.queries()[name](spark, tiny)
    cols = sorted(got.columns)
    res = con.execute(entry.oracle_sql()[name])
    names = [d[0] for d in res.description]
    assert sorted(names) == cols
    norm = lambda x: round(float(x), 6) if isinstance(x, float) or type(x).__name__ == "Decimal" else x
    want = sorted(tuple(str(norm(r[names.index(c)])) for c in cols) for r in res.fetchall())
    have = sorted(tuple(str(norm(r[c])) for c in cols) for r in got.collect())
    assert have == want


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
