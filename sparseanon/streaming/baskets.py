"""Structured Streaming over the events table: baskets by window or session, supports, and grouping by micro-batch.

A publication covers the baskets of closed windows; late events are dropped by
the watermark and never reach a published group. The privacy bound holds within
each release, not across releases about the same people.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..facade import anonymize
from ..model import cells_of, from_cells
from ..operators import measure
from ..store import shared_folder, written

DELAY = "2 hours"


def event_stream(spark: SparkSession, sf_dir: str, copies: int = 1) -> DataFrame:
    """The events as a stream with ts as a timestamp. The table's file is read as one source file; ``copies`` repeats every event."""
    batch = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = f"{shared_folder(spark)}/events-{uuid.uuid4().hex}"
    rows = batch.withColumn("ts", F.col("ts").cast("timestamp"))
    for _ in range(copies):
        rows.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).parquet(path)


def with_lateness(events: DataFrame, delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay)


def tumbling_baskets(events: DataFrame, width: str) -> DataFrame:
    """(start, user_id, items) per user and window."""
    w = with_lateness(events).groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.sort_array(F.collect_set("event_type")).alias("items"))
    return w.select(F.col("w.start").alias("start"), "user_id", "items")


def sliding_support(events: DataFrame, width: str, slide: str) -> DataFrame:
    w = with_lateness(events).groupBy(F.window("ts", width, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("w.start").alias("start"), "event_type", "n")


def session_baskets(events: DataFrame, gap: str) -> DataFrame:
    w = with_lateness(events).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.sort_array(F.collect_set("event_type")).alias("items"), F.count(F.lit(1)).alias("n"))
    return w.select(F.col("w.start").alias("start"), "user_id", "items", "n")


def dedup_events(events: DataFrame) -> DataFrame:
    """Events once each by id, as far as copies are within the watermark's delay (30 days, the table's span)."""
    return with_lateness(events, "31 days").dropDuplicatesWithinWatermark(["event_id"])


def mark_sensitive(events: DataFrame, sensitive: list[str]) -> DataFrame:
    static = events.sparkSession.createDataFrame([(s, True) for s in sensitive], "event_type string, is_sensitive boolean")
    return events.join(F.broadcast(static), "event_type", "left").withColumn("is_sensitive", F.coalesce("is_sensitive", F.lit(False)))


def view_then_purchase(events: DataFrame, first: str = "view", then: str = "purchase") -> DataFrame:
    """Pairs of a first event and a second of the same user within an hour."""
    a = with_lateness(events).where(F.col("event_type") == first).select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = with_lateness(events).where(F.col("event_type") == then).select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    return a.join(b, F.expr("ua = ub AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR")).select("a", "b")


def drained(stream: DataFrame, name: str, stamps: list[str]) -> DataFrame:
    """What the stream gives once all its input is read, as a table; ``stamps`` are given back without time zone."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{name}-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    out = spark.read.schema(stream.schema).parquet(f"{base}/out")
    for c in stamps:
        out = out.withColumn(c, F.col(c).cast("timestamp_ntz"))
    return out


REPORT = "batch_id long, n long, degree double, waiting long"


def anonymize_stream(spark: SparkSession, sf_dir: str, p: int, sensitive: list[str], method: str = "gray") -> DataFrame:
    """Groups the closed user-hour baskets of each micro-batch; what a batch can't group waits for the next.

    A batch's publication, and what waits after it, are written under its id in the shared folder, so that
    a repeated batch overwrites itself and a restarted driver goes on. Returns (batch_id, n, degree, waiting)
    of each batch with rows: published baskets, their degree, and baskets that wait for more. What the last batch
    leaves waiting is not published.
    """
    k = F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")
    ev = with_lateness(event_stream(spark, sf_dir).withColumn("item", F.concat_ws("/", F.pmod("event_id", F.lit(7)).cast("string"), k)))
    w = ev.groupBy(F.window("ts", "1 hour").alias("w"), "user_id").agg(F.collect_set("item").alias("items"))
    cells = w.select(F.xxhash64("w.start", "user_id").alias("tid"), F.explode("items").alias("item"))
    base = f"{shared_folder(spark)}/publications-{uuid.uuid4().hex}"
    schema = "tid long, item string"

    def publish_batch(batch: DataFrame, batch_id: int) -> None:
        # a stream's own session plans without regard to sizes: it only puts the batch down, the caller's session takes it from there
        kept = lambda i: f"{base}/waiting/batch={i}"
        batch.write.mode("overwrite").parquet(f"{base}/arrived/batch={batch_id}")
        rows = cells_of(spark.read.schema(schema).parquet(f"{base}/arrived/batch={batch_id}"), "tid", "item")
        rows = written(rows.unionByName(spark.read.schema(schema).parquet(kept(batch_id - 1))) if batch_id else rows, "batch")
        bs = from_cells(rows, F.col("item").isin(sensitive))
        rest, report = rows, None
        if not rows.isEmpty():
            n = rows.select("tid").distinct().count()
            try:
                made = anonymize(bs, p, method)
            except ValueError:
                report = (batch_id, 0, 0.0, n)
            else:
                made.pub_sens.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id}")
                published = spark.read.schema(made.pub_sens.schema).parquet(f"{base}/out/batch={batch_id}")
                degree = measure.partition_degree(published).first()[0]
                rest, report = rows.limit(0), (batch_id, n, float(degree) if degree else 0.0, 0)
        rest.write.mode("overwrite").parquet(kept(batch_id))
        spark.createDataFrame([report] if report else [], REPORT).write.mode("overwrite").parquet(f"{base}/report/batch_{batch_id}")

    q = cells.writeStream.foreachBatch(publish_batch).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(REPORT).parquet(f"{base}/report/*")



def running_counts(events: DataFrame) -> DataFrame:
    """(event_type, pending) after each micro-batch: a count per item kept in state, as a ledger needs it."""
    from collections.abc import Iterator

    import pandas as pd

    def add(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"event_type": [key[0]], "pending": [n]})

    return events.groupBy("event_type").applyInPandasWithState(add, "event_type string, pending long", "n long", "append", "NoTimeout")
