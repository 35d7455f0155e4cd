"""Connected components of a graph of links, without collecting it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import written


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, for every node that has a link.

    ``edges`` has the columns a and b (long, not null). Each round hangs every
    node and its neighbours under the smallest of them and then shortens the
    chains, so the number of rounds grows with the logarithm of the longest
    chain. A node with very many links is only ever aggregated, never gathered.
    """
    links = written(edges.select("a", "b").where("a <> b").distinct(), "links")
    label = written(
        links.select(F.col("a").alias("node"), F.least("a", "b").alias("seen"))
        .union(links.select("b", F.least("a", "b")))
        .groupBy("node")
        .agg(F.min("seen").alias("component")),
        "labels",
    )
    while True:
        left = label.select(F.col("node").alias("a"), F.col("component").alias("la"))
        right = label.select(F.col("node").alias("b"), F.col("component").alias("lb"))
        across = links.join(left, "a").join(right, "b").where("la <> lb")
        low = F.least("la", "lb")
        moved = (
            across.select(F.greatest("la", "lb").alias("root"), low.alias("to"))
            .groupBy("root")
            .agg(F.min("to").alias("to"))
        )
        moved = written(moved, "moves")
        if moved.isEmpty():
            return label
        hooked = (
            label.join(moved, label.component == moved.root, "left")
            .select("node", F.coalesce("to", "component").alias("component"))
        )
        label = written(_shortened(written(hooked, "hooked")), "labels")


def _shortened(label: DataFrame) -> DataFrame:
    """Each label replaced by its label's label until nothing changes."""
    while True:
        up = label.where("node <> component").select(F.col("node").alias("mid"), F.col("component").alias("top"))
        pointed = label.select("component").distinct()
        jumps = written(pointed.join(up, F.col("component") == F.col("mid")).select("mid", "top"), "jumps")
        if jumps.isEmpty():
            return label
        label = written(
            label.join(jumps, label.component == jumps.mid, "left").select("node", F.coalesce("top", "component").alias("component")),
            "jumped",
        )
