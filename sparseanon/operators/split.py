"""Recursive binary splits on single items: nodes too large for one task all of a level at a time, the others each in a task.

Each node is split on the item that leaves both sides groupable and has the best
score; with ``balanced``, the smallest sum over sensitive items of the
difference of their shares on the two sides, then the most even sizes; with
``cardinality``, the most even sizes alone. Ties go to the smallest item.
"""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..store import written
from . import serial


def split_scores(nodes: DataFrame, baskets: DataFrame, p: int) -> DataFrame:
    """(node, item, l, r, gap, uneven) of every split that leaves both sides groupable. ``nodes``: (tid, node)."""
    rows = nodes.join(baskets, "tid")
    size = rows.groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    freq = rows.select("node", F.explode("sens").alias("s")).groupBy("node", "s").agg(F.count(F.lit(1)).alias("f"))
    held = rows.select("node", "sens", F.explode("qid").alias("item"))
    left = held.groupBy("node", "item").agg(F.count(F.lit(1)).alias("l"))
    left_freq = held.select("node", "item", F.explode("sens").alias("s")).groupBy("node", "item", "s").agg(F.count(F.lit(1)).alias("fl"))
    sides = left.join(size, "node").where("l < n").withColumn("r", F.col("n") - F.col("l"))
    each = sides.join(freq, "node", "left").join(left_freq, ["node", "item", "s"], "left").withColumn("fl", F.coalesce("fl", F.lit(0))).withColumn("f", F.coalesce("f", F.lit(0)))
    fits = (F.col("fl") * p <= F.col("l")) & ((F.col("f") - F.col("fl")) * p <= F.col("r"))
    gap = F.abs(F.col("fl") / F.col("l") - (F.col("f") - F.col("fl")) / F.col("r"))
    scored = each.groupBy("node", "item", "l", "r").agg(F.min(fits.cast("int")).alias("fits"), F.round(F.sum(gap), 9).alias("gap"))
    return scored.where("fits = 1").select("node", "item", "l", "r", "gap", F.abs(F.col("l") - F.col("r")).alias("uneven"))


def best_splits(scores: DataFrame, score: str = "balanced") -> DataFrame:
    keys = ["gap", "uneven", "item"] if score == "balanced" else ["uneven", "item"]
    order = Window.partitionBy("node").orderBy(*keys)
    return scores.withColumn("k", F.row_number().over(order)).where("k = 1").drop("k")


def split_groups(baskets: DataFrame, p: int, score: str = "balanced", max_levels: int | None = None) -> DataFrame:
    """Assignment by recursive splits; a node that can't be split is a group. Nodes that are done leave the loop.

    With ``max_levels``, nodes that are left after so many levels are groups as they are.
    """
    rows = written(baskets.select("tid", "qid", "sens"), "split")
    live = written(rows.select("tid", F.lit(1).cast("long").alias("node")), "nodes")
    done: list[DataFrame] = []
    for _ in count() if max_levels is None else range(max_levels):
        if max_levels is None:
            cells = live.join(rows.select("tid", F.size("qid").alias("n")), "tid").groupBy("node").agg(F.sum(F.col("n") + 1).alias("n"))
            small = written(cells.where(F.col("n") <= serial.ONE_TASK).select("node"), "small")
            done.append(_finished(live.join(small, "node").join(rows, "tid"), p, score))
            live = live.join(small, "node", "left_anti")
            if live.isEmpty():
                break
        best = written(best_splits(split_scores(live, rows, p), score).select("node", "item"), "best")
        done.append(live.join(best.select("node"), "node", "left_anti").select("tid", "node"))
        if best.isEmpty():
            break
        held = live.join(best, "node").join(rows.select("tid", "qid"), "tid").withColumn("has", F.array_contains("qid", F.col("item")))
        live = written(held.select("tid", F.xxhash64("node", "has").alias("node")), "nodes")
    else:
        done.append(live)
    return reduce(DataFrame.unionByName, done).select("tid", F.col("node").alias("group_id"), F.lit("seeded").alias("kind"))


def _finished(rows: DataFrame, p: int, score: str) -> DataFrame:
    """(tid, node) of all splits of nodes that fit in a task. A task leaves small nodes to others, many to a task."""
    rows = rows.select("tid", "node", "qid", "sens")
    first = written(rows.groupBy("node").applyInArrow(serial.split_pass(p, score, serial.SMALL_NODE), serial.SPLIT), "split")
    left = first.where("not done").select("tid", "node").join(rows.drop("node"), "tid")
    bins = left.withColumn("bin", F.pmod(F.xxhash64("node"), F.lit(serial.SMALL_BINS)))
    rest = bins.groupBy("bin").applyInArrow(serial.split_pass(p, score, 0), serial.SPLIT)
    return written(first.where("done").unionByName(rest).select("tid", "node"), "split")
