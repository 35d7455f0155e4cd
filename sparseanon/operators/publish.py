"""The published form: exact ordinary items, and per group the frequencies of sensitive items."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def publish(baskets: DataFrame, assignment: DataFrame, salt: str = "") -> tuple[DataFrame, DataFrame]:
    """(pub_qid: group_id, row_no, qid; pub_sens: group_id, group_size, item_id, freq).

    A group's rows are numbered in the order of a salted hash of the tid, which
    isn't published. Groups without sensitive items have a row with a null item_id and freq 0.
    """
    joined = baskets.join(assignment.select("tid", "group_id"), "tid")
    order = Window.partitionBy("group_id").orderBy(F.md5(F.concat(F.lit(salt), F.col("tid").cast("string"))), "tid")
    pub_qid = joined.select("group_id", F.row_number().over(order).alias("row_no"), "qid")
    sizes = joined.groupBy("group_id").agg(F.count(F.lit(1)).alias("group_size"))
    freq = joined.select("group_id", F.explode("sens").alias("item_id")).groupBy("group_id", "item_id").agg(F.count(F.lit(1)).alias("freq"))
    pub_sens = sizes.join(freq, "group_id", "left").select("group_id", "group_size", "item_id", F.coalesce("freq", F.lit(0)).cast("long").alias("freq"))
    return pub_qid, pub_sens


def publish_generalized(baskets: DataFrame, assignment: DataFrame) -> DataFrame:
    """(group_id, item, state): 1 if all baskets of a group hold the item, * if only some do."""
    joined = baskets.join(assignment.select("tid", "group_id"), "tid")
    sizes = joined.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"))
    held = joined.select("group_id", F.explode("qid").alias("item")).groupBy("group_id", "item").agg(F.count(F.lit(1)).alias("c"))
    return held.join(sizes, "group_id").select("group_id", "item", F.when(F.col("c") == F.col("n"), "1").otherwise("*").alias("state"), "c", "n")


def write_publication(pub_qid: DataFrame, pub_sens: DataFrame, path: str, buckets: int = 64) -> None:
    """Both tables as Parquet, partitioned by a hash bucket of the group."""
    for name, df in (("qid", pub_qid), ("sens", pub_sens)):
        out = df.withColumn("group_bucket", F.pmod(F.xxhash64("group_id"), F.lit(buckets)))
        out.repartition("group_bucket").write.partitionBy("group_bucket").parquet(f"{path}/{name}")
