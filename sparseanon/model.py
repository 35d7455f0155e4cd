"""Baskets, their items, and which of them are sensitive."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

BASKETS = "tid long, qid array<int>, sens array<int>"


@dataclass(frozen=True)
class BasketSet:
    """``items``: item, support, is_sensitive, item_id (dense from 1, by falling support over all items) and rank
    (the same among ordinary items; null for sensitive ones). ``baskets``: tid, qid (ranks of ordinary items,
    ascending) and sens (item_ids of sensitive items, ascending)."""

    items: DataFrame
    baskets: DataFrame


def pairs_of(df: DataFrame, tid: Column | str, item: Column | str) -> DataFrame:
    """(tid long, item string), as often as they come; rows with a null in either are dropped."""
    tid, item = (F.col(x) if isinstance(x, str) else x for x in (tid, item))
    return df.select(tid.cast("long").alias("tid"), item.cast("string").alias("item")).dropna()


def cells_of(df: DataFrame, tid: Column | str, item: Column | str) -> DataFrame:
    """(tid long, item string), distinct; rows with a null in either are dropped."""
    return pairs_of(df, tid, item).distinct()


def item_dictionary(cells: DataFrame, sensitive: Column) -> DataFrame:
    """One row per item. The windows run over the dictionary, whose size is the number of items, not of baskets."""
    counted = cells.groupBy("item").agg(F.count(F.lit(1)).alias("support")).withColumn("is_sensitive", sensitive)
    by_support = [F.desc("support"), "item"]
    item_id = F.row_number().over(Window.orderBy(*by_support))
    rank = F.row_number().over(Window.partitionBy("is_sensitive").orderBy(*by_support))
    return counted.withColumn("item_id", item_id).withColumn("rank", F.when(~F.col("is_sensitive"), rank))


def from_cells(cells: DataFrame, sensitive: Column) -> BasketSet:
    """``cells``: see ``cells_of``. ``sensitive``: a condition on the column item."""
    items = item_dictionary(cells, sensitive)
    numbered = cells.join(items, "item")
    baskets = numbered.groupBy("tid").agg(
        F.sort_array(F.collect_list("rank")).alias("qid"),
        F.sort_array(F.collect_list(F.when(F.col("is_sensitive"), F.col("item_id")))).alias("sens"),
    )
    return BasketSet(items, baskets)


def pick_sensitive(items: DataFrame, m: int, seed: int, n: int | None = None, p: int | None = None, least: int = 1) -> list[str]:
    """``m`` items by a seeded hash order, of those with at least ``least`` occurrences and, if n and p are given, at most n/p."""
    fits = F.col("support") >= least
    if n is not None and p is not None:
        fits = fits & (F.col("support") * p <= n)
    order = F.md5(F.concat(F.lit(f"{seed}:"), "item"))
    return [r["item"] for r in items.where(fits).orderBy(order).limit(m).select("item").collect()]


def feasible(baskets: DataFrame, p: int) -> bool:
    """Whether no sensitive item stands in over one of p baskets: then a partitioning of degree p exists."""
    n = baskets.count()
    most = baskets.select(F.explode("sens").alias("s")).groupBy("s").count().agg(F.max("count")).first()[0] or 0
    return most * p <= n


def profile(cells: DataFrame) -> DataFrame:
    """n, d, max_len and avg_len of a table of cells."""
    sizes = cells.groupBy("tid").agg(F.count(F.lit(1)).alias("len"))
    a = sizes.agg(F.count(F.lit(1)).alias("n"), F.max("len").alias("max_len"), F.round(F.avg("len"), 6).alias("avg_len"))
    b = cells.agg(F.count_distinct("item").alias("d"))
    return a.join(F.broadcast(b)).select("n", "d", "max_len", "avg_len")
