"""Orders of baskets in which neighbours are alike, and dense positions for them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.baskets import gray_key, hamming
from ..store import written


def with_position(df: DataFrame, keys: list[Column | str], name: str = "pos") -> DataFrame:
    """``df`` with its dense place from 0 in the order of ``keys``, which must be total.

    Rows are range-partitioned and sorted, and the numbers of rows in the ranges
    (one per range) give each range's first place; no task sees all rows. The
    ranges are written out first, so that a lost task can't draw them anew.
    """
    tagged = df.repartitionByRange(*keys).withColumn("_range", F.spark_partition_id())
    tagged = written(tagged, "ranges")
    sizes = tagged.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = sizes.select("_range", before.alias("_base"))
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*keys))
    placed = tagged.join(F.broadcast(base), "_range")
    return placed.withColumn(name, F.col("_base") + inside - 1).drop("_range", "_base")


def re_ranked(baskets: DataFrame, items: DataFrame, item_order: str, seed: int = 0) -> DataFrame:
    """Baskets whose qid holds ranks under another order of the items: support_desc (as given), support_asc or random."""
    if item_order in ("support_desc", "given"):
        return baskets
    keys = {"support_asc": ["support", "item"], "random": [F.md5(F.concat(F.lit(f"{seed}:"), "item")), "item"]}[item_order]
    ordinary = items.where("not is_sensitive").withColumn("new_rank", F.row_number().over(Window.orderBy(*keys)))
    moved = baskets.select("tid", F.explode("qid").alias("rank")).join(ordinary.select("rank", "new_rank"), "rank")
    moved = moved.groupBy("tid").agg(F.sort_array(F.collect_list("new_rank")).alias("new_qid"))
    out = baskets.join(moved, "tid", "left")
    return out.select("tid", F.coalesce("new_qid", F.array().cast("array<int>")).alias("qid"), "sens")


def order_gray(baskets: DataFrame) -> DataFrame:
    """Positions in the order of the words that the baskets' ordinary items are the Gray codes of."""
    return with_position(baskets.withColumn("_key", gray_key("qid")), ["_key", "tid"]).drop("_key")


def order_given(baskets: DataFrame) -> DataFrame:
    return with_position(baskets, ["tid"])


def order_random(baskets: DataFrame, seed: int = 0) -> DataFrame:
    return with_position(baskets.withColumn("_key", F.md5(F.concat(F.lit(f"{seed}:"), F.col("tid").cast("string")))), ["_key", "tid"]).drop("_key")


def successive_distance(ordered: DataFrame, block: int = 1 << 16) -> DataFrame:
    """Mean Hamming distance of neighbours in an order, over all positions.

    Windows run in blocks of positions; the first row of each block also stands
    at the end of the block before.
    """
    rows = ordered.select("pos", "qid")
    own = rows.withColumn("b", F.floor(F.col("pos") / block))
    edge = rows.where((F.col("pos") % block == 0) & (F.col("pos") > 0)).withColumn("b", F.floor(F.col("pos") / block) - 1)
    both = own.union(edge)
    last = F.lag("qid").over(Window.partitionBy("b").orderBy("pos"))
    return both.withColumn("last", last).where("last is not null").agg(F.round(F.avg(hamming("last", "qid")), 6).alias("mean_distance"), F.count(F.lit(1)).alias("n"))
