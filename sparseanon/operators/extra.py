"""Exhaustive optimum for tiny tables, aggregate and table functions, format round trips, search by recursive SQL."""

from __future__ import annotations

from collections.abc import Iterator
from math import log

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

Row = tuple[frozenset, frozenset]


def set_partitions(n: int) -> Iterator[list[list[int]]]:
    """All ways to split 0..n-1 into groups."""
    if n == 0:
        yield []
        return
    for rest in set_partitions(n - 1):
        for i in range(len(rest)):
            yield [*rest[:i], [*rest[i], n - 1], *rest[i + 1 :]]
        yield [*rest, [n - 1]]


def error_of(rows: list[Row], groups: list[list[int]], items: list[int]) -> float:
    """Reconstruction error of a partitioning, by hand."""
    cell = [tuple(i in q for i in items) for q, _ in rows]
    total = 0.0
    for s in sorted({x for _, sens in rows for x in sens}):
        act: dict[tuple, float] = {}
        est: dict[tuple, float] = {}
        for g in groups:
            a = sum(s in rows[i][1] for i in g)
            for i in g:
                est[cell[i]] = est.get(cell[i], 0.0) + a / len(g)
                if s in rows[i][1]:
                    act[cell[i]] = act.get(cell[i], 0.0) + 1
        n = sum(act.values())
        total += sum(a / n * log(a / est[c]) for c, a in act.items())
    return total


def best_error(rows: list[Row], p: int, items: list[int]) -> float:
    """Least error of any partitioning of degree p. Exhaustive, so for up to 8 rows only."""
    if len(rows) > 8:
        raise ValueError("too many rows for an exhaustive search")

    def fits(g: list[int]) -> bool:
        held = [s for i in g for s in rows[i][1]]
        return all(held.count(s) * p <= len(g) for s in set(held))

    return min(error_of(rows, groups, items) for groups in set_partitions(len(rows)) if all(map(fits, groups)))


def optimal_gap(baskets: DataFrame, assignment: DataFrame, p: int, items: list[int]) -> float:
    """Error of an assignment less the least possible. For tables of up to 8 baskets."""
    table = baskets.join(assignment.select("tid", "group_id"), "tid").limit(9).collect()
    rows = [(frozenset(r["qid"]), frozenset(r["sens"])) for r in table]
    groups: dict[int, list[int]] = {}
    for i, r in enumerate(table):
        groups.setdefault(r["group_id"], []).append(i)
    return error_of(rows, list(groups.values()), items) - best_error(rows, p, items)


def degree_aggregate():
    """A grouped aggregate (size, freq) -> degree, for SQL users."""

    @F.pandas_udf(T.DoubleType())
    def degree(size: pd.Series, freq: pd.Series) -> float:
        held = freq > 0
        return float((size[held] / freq[held]).min()) if held.any() else float("inf")

    return degree


def lsh_probe(projections: list[list[int]]):
    """A table function qid -> (table_no, key) rows, one per hash table."""
    places = [{r: b for b, r in enumerate(row)} for row in projections]

    @udtf(returnType="table_no int, key long")
    class Probe:
        def eval(self, qid: list):
            for t, place in enumerate(places):
                yield t, sum(1 << place[r] for r in qid if r in place)

    return Probe


def round_trip(df: DataFrame, fmt: str, path: str) -> DataFrame:
    """``df`` written and read again as csv, json, orc or parquet, with its own schema."""
    writer = df.write.format(fmt)
    (writer.option("header", "true") if fmt == "csv" else writer).save(path)
    reader = df.sparkSession.read.format(fmt).schema(df.schema)
    return (reader.option("header", "true") if fmt == "csv" else reader).load(path)


def bfs_levels_sql(spark: SparkSession, edges: DataFrame, root: int, most: int = 30) -> DataFrame:
    """(tid, level) by a recursive query over edges (a, b) in both directions; for small graphs."""
    edges.createOrReplaceTempView("sa_edges")
    return spark.sql(
        f"WITH RECURSIVE r(tid, level) AS (SELECT CAST({root} AS BIGINT), 0 UNION ALL SELECT DISTINCT e.b, r.level + 1 FROM r JOIN sa_edges e ON e.a = r.tid WHERE r.level < {most}) "
        "SELECT tid, min(level) AS level FROM r GROUP BY tid"
    )
