"""Queries over every row of their tables, against SQL on the smallest tables and brute force on small fixtures."""

import glob
import os
from collections import Counter

import duckdb
import pytest

import __spark_entry__ as entry
from sparseanon.operators import band, measure, order
from sparseanon.plans import catalogue

WHOLE = [
    "hamming_pairs_all", "row_overlap_degree_all", "overlap_components_all", "bfs_levels_all", "band_is_permutation_all", "graph_bandwidth_all",
    "bandwidth_trade_all", "band_square_trade_all",
]

#: tid to items; "hot" is in most, and 8 and 9 stand apart.
WORDS = {1: "hot a", 2: "hot b", 3: "hot c", 4: "hot d e", 5: "e f", 6: "f g", 8: "x y", 9: "y"}


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for f in glob.glob(f"{tiny}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.fixture(scope="module")
def cells(spark):
    return spark.createDataFrame([(t, w) for t, x in WORDS.items() for w in x.split()], "tid long, item string")


def linked():
    words = {t: set(x.split()) for t, x in WORDS.items()}
    return {t: {u for u in words if u != t and words[t] & words[u]} for t in words}


@pytest.mark.parametrize("name", WHOLE)
def test_query_equals_sql(spark, tiny, con, name):
    got = entry.queries()[name](spark, tiny)
    cols = sorted(got.columns)
    res = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in res.description]
    assert sorted(names) == cols
    want = sorted(tuple(str(r[names.index(c)]) for c in cols) for r in res.fetchall())
    assert sorted(tuple(str(r[c]) for c in cols) for r in got.collect()) == want


def test_every_conversation_is_used(spark, tiny):
    n = spark.read.parquet(f"{tiny}/conversations.parquet").where("text rlike '(?i)[a-z]'").select("conv_id").distinct().count()
    assert entry.queries()["row_overlap_degree_all"](spark, tiny).count() == n
    pairs = entry.queries()["hamming_pairs_all"](spark, tiny)
    asked = spark.read.parquet(f"{tiny}/conversations.parquet").where("text rlike '(?i)[a-z]' and conv_id % 20 = 0").select("conv_id").distinct().count()
    assert pairs.count() == asked * (n - 1) and pairs.select("a").union(pairs.select("b")).distinct().count() == n


def test_graph_with_frequent_word_by_brute_force(spark, cells):
    near = linked()
    assert dict(band.overlap_degree(cells).collect()) == {t: len(x) for t, x in near.items()}
    assert dict(band.components(cells.select("tid").distinct(), band.by_items(cells)).collect()) == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 1, 8: 8, 9: 8}
    want, front = {1: 0}, [1]
    while front:
        fresh = [u for t in front for u in near[t] if u not in want]
        for t in front:
            for u in near[t]:
                want.setdefault(u, want[t] + 1)
        front = sorted(set(fresh))
    assert dict(catalogue._levels_from_least(cells).collect()) == want
    pos = {t: i for i, t in enumerate(sorted(WORDS))}
    got = measure.graph_bandwidth(band.overlap_edges(cells), order.with_position(cells.select("tid").distinct(), ["tid"])).first()[0]
    assert got == max(abs(pos[t] - pos[u]) for t in near for u in near[t])
    assert catalogue._band_report(cells).first()["narrower"]


def test_candidates_of_every_seed_by_brute_force(spark, tiny):
    keys = catalogue._f3_keys(spark, tiny)
    held = Counter()
    buckets = {}
    for r in keys.where("key <> 0").collect():
        buckets.setdefault((r["table_no"], r["key"]), []).append(r["tid"])
    for members in buckets.values():
        held.update((a, b) for a in members for b in members if a != b)
    near = {}
    for a, b in held:
        near.setdefault(a, set()).add(b)
    low = {r["tid"]: r["tid"] for r in keys.select("tid").distinct().collect()}
    changed = True
    while changed:
        changed = False
        for t, x in near.items():
            least = min([low[t], *(low[u] for u in x)])
            changed |= least < low[t]
            low[t] = least
    got = [tuple(r) for r in entry.queries()["lsh_candidates_all"](spark, tiny).select("tid", "component_id", "n_links").collect()]
    assert sorted(got) == sorted((t, c, len(near.get(t, ()))) for t, c in low.items())
