"""Intermediate tables in the folder that all executors share, and sizes of plans."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only for a local master without one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = f"file://{tempfile.gettempdir()}/checkpoints"
        spark.sparkContext.setCheckpointDir(base)
    return str(base).rstrip("/")


def written(df: DataFrame, what: str, by: str | None = None) -> DataFrame:
    """``df`` written as a table in the shared folder, in subfolders by the column ``by``, and read again.

    It cuts the lineage, survives the loss of executors, and gives the planner
    the true size. The JVM deletes it when the application ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/llm-{what}-{uuid.uuid4().hex}"
    df.write.parquet(path, partitionBy=by)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    table = spark.read.schema(df.schema).parquet(path)
    table._written_at = path
    return table


def dropped(table: DataFrame) -> None:
    """Deletes a table that ``written`` made, once nothing that still has to run reads it."""
    spark = table.sparkSession
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(table._written_at)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def planned_bytes(df: DataFrame) -> int:
    """What the optimizer takes the size of ``df`` (with a column text) to be: the files' size for a plain scan.

    Where it knows nothing and takes the largest number, the texts are measured.
    """
    n = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return n if n < 1 << 60 else int(df.agg(F.sum(F.octet_length("text"))).first()[0] or 0)


def buckets_for(n_bytes: int, each: int = 16 << 20, least: int = 64, most: int = 1 << 20) -> int:
    """Power of two so that a bucket of ``n_bytes`` dealt evenly holds about ``each`` bytes."""
    n = least
    while n < most and n * each < n_bytes:
        n *= 2
    return n


def bounded_batches(df: DataFrame, n_bytes: int = 8 << 20) -> DataFrame:
    """``df``, after lowering the session's bound on the bytes of an Arrow batch, if it is higher.

    Python tasks hold a batch at a time: with the bound by rows alone, ten
    thousand long texts would be one batch.
    """
    key, conf = "spark.sql.execution.arrow.maxBytesPerBatch", df.sparkSession.conf
    now = conf.get(key).lower().removesuffix("b")
    if not now.isdigit() or int(now) > n_bytes:
        conf.set(key, str(n_bytes))
    return df


def giving_back(task: Callable) -> Callable:
    """``task`` over batches, after which the worker gives free memory back to the system.

    Workers are kept for later tasks; what the allocators hold counts against the executor until then.
    """

    def run(given: Iterator) -> Iterator:
        yield from task(given)
        import pyarrow

        pyarrow.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):  # another C library
            pass

    return run
