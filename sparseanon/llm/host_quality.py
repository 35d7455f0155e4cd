"""Host-level quality rules.

Every document is measured and put to base rules. The failures are counted by
host (site, source), each host's failure rate is shrunk towards that of all
hosts by a beta prior fitted to the hosts themselves, and a host whose shrunk
rate passes a limit is rejected with all its documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan
from .store import bounded_batches, written

SPACES = b" \t\n\v\f\r"
SYMBOLS = b"#*$%&|<>"
WINDOW = 8
MEASURED = "doc_id long, host string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


def _by_text(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sums of the values between successive starts."""
    run = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=run[1:])
    return run[starts[1:]] - run[starts[:-1]]


def measures(chunk: bytescan.Chunk, hasher: bytescan.Hasher, space: np.ndarray, symbol: np.ndarray) -> np.ndarray:
    """One row for each text: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    n = chunk.hi - chunk.lo
    out = np.zeros((n, 5), np.int64)
    data = chunk.data
    if not len(data):
        return out
    ink = ~space[data]
    hasher.load(data)
    begin, end = chunk.runs(ink)
    first = np.searchsorted(begin, chunk.starts)
    out[:, 0] = np.diff(first)
    out[:, 1] = _by_text(ink & ((data & 0xC0) != 0x80), chunk.starts)
    out[:, 2] = _by_text(symbol[data], chunk.starts)
    line_a, line_b = chunk.runs(data != 10)
    inked = np.zeros(len(data) + 1, np.int64)
    np.cumsum(ink, out=inked[1:])
    full = inked[line_b] > inked[line_a]
    line_a, line_b = line_a[full], line_b[full]
    owner, lines = chunk.owner(line_a), hasher.of(line_a, line_b)
    order = np.lexsort((lines, owner))
    again = (np.diff(owner[order], prepend=-1) == 0) & (np.diff(lines[order], prepend=np.uint64(0)) == 0)
    if len(again):
        again[0] = False
    out[:, 3] = np.bincount(owner[order][again], minlength=n)
    grams = bytescan.windows(hasher.of(begin, end), WINDOW)
    if len(grams):
        text = np.repeat(np.arange(n), np.diff(first))
        whole = np.flatnonzero(text[: len(grams)] == text[WINDOW - 1 :])
        keyed = bytescan.mix64(grams[whole] + text[whole].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        _, inverse, count = np.unique(keyed, return_inverse=True, return_counts=True)
        repeated = whole[count[inverse] > 1]
        cover = np.zeros(len(begin) + WINDOW, np.int64)
        np.add.at(cover, repeated, 1)
        np.add.at(cover, repeated + WINDOW, -1)
        out[:, 4] = _by_text(np.cumsum(cover)[: len(begin)] > 0, first)
    return out


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hasher, space, symbol = bytescan.Hasher(), bytescan.byte_class(SPACES), bytescan.byte_class(SYMBOLS)
    for batch in batches:
        found = np.zeros((len(batch), 5), np.int64)
        for chunk in bytescan.chunks(batch.column(1)):
            found[chunk.lo : chunk.hi] = measures(chunk, hasher, space, symbol)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0).cast(pa.int64()), batch.column(2), *(pa.array(found[:, i]) for i in range(5))],
            names=[x.split()[0] for x in MEASURED.split(", ")],
        )


def host_verdicts(measured: DataFrame, most: float) -> DataFrame:
    """host, n_docs, n_failed, rate (shrunk) and host_failed of each host; a null host gets none."""
    hosts = measured.where("host is not null").groupBy("host").agg(F.count(F.lit(1)).alias("n_docs"), F.sum(F.col("base_failed").cast("long")).alias("n_failed"))
    hosts = written(hosts, "hosts")
    seen = hosts.agg(
        F.avg(F.col("n_failed") / F.col("n_docs")).alias("mean"),
        F.coalesce(F.var_pop(F.col("n_failed") / F.col("n_docs")), F.lit(0.0)).alias("var"),
    ).first()
    mean = min(max(seen["mean"] or 0.0, 1e-6), 1 - 1e-6)
    strength = min(max(mean * (1 - mean) / max(seen["var"] or 0.0, 1e-9) - 1, 1.0), 1e4)
    rate = (F.col("n_failed") + mean * strength) / (F.col("n_docs") + strength)
    return hosts.withColumn("rate", rate).withColumn("host_failed", F.col("rate") > most)


def judged(docs: DataFrame, host: str = "source", most: float = 0.5) -> DataFrame:
    """Measures, base_failed, host_rate and kept of every row of ``docs`` (doc_id, text and the host's column).

    Base rule: a document fails with under 20 words, or with over 30 in a hundred
    words in 8-word windows that its text repeats. It is kept if it doesn't fail
    and its host's shrunk failure rate is at most ``most``; a null host has no
    verdict. A null text has no words and fails. Repeated rows each count and are
    all returned; other columns are ignored.
    """
    rows = bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col(host).cast("string").alias("host"))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    measured = written(rows.mapInArrow(_measure, MEASURED).withColumn("base_failed", failed), "measured")
    verdict = host_verdicts(measured, most).select("host", F.col("rate").alias("host_rate"), "host_failed")
    kept = ~F.col("base_failed") & ~F.coalesce("host_failed", F.lit(False))
    return measured.join(verdict, "host", "left").withColumn("kept", kept).drop("host_failed")
