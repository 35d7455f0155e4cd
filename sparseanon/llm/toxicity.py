"""Toxicity by a linear classifier on character n-grams scaled by naive Bayes ratios.

A text is the set of its n-grams of three to five characters (code points), lower-cased,
with everything in ASCII that isn't a letter as a blank; an n-gram is named by 22 bits of a
hash. For each n-gram the share of toxic and of other learning texts that hold it gives a
log ratio; n-grams whose ratio is no further from zero than chance makes likely are left
out. The ratios cover all learning texts. A logistic regression is then fitted on all the
remaining n-grams, each with its ratio as the feature's value.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan
from .store import bounded_batches, giving_back, written

GRAMS = (3, 4, 5)
BITS = 22
#: The regression is fitted on about this many labelled texts at most, taken by hash of doc_id.
MOST_FITTED = 8_000
#: Labels up to this number are broadcast to the texts (16 bytes each); more are joined by shuffle.
MOST_BROADCAST = 1_000_000
LEAST_Z = 3.0
ALPHA = 0.5
STEPS = 120
#: Texts whose gradient is worked out at once.
SLICE = 256
#: N-grams that a task counts before it hands its counts on.
HELD_CODES = 400_000


class Grams:
    """Codes of the n-grams of a chunk of texts."""

    def __init__(self) -> None:
        self.fold = np.full(128, 32, np.uint32)
        self.fold[97:123] = np.arange(97, 123)

    def codes(self, chunk: bytescan.Chunk) -> tuple[np.ndarray, list[tuple[int, np.ndarray]]]:
        """(where each text begins, and the end, in code points; (n, code of the n-gram that begins at each code point) for each n)."""
        points = np.frombuffer(chunk.data.tobytes().decode().encode("utf-32-le"), np.uint32)
        begins = np.zeros(len(chunk.data) + 1, np.int64)
        np.cumsum((chunk.data & 0xC0) != 0x80, out=begins[1:])
        folded = np.where(points < 128, self.fold[np.minimum(points, 127)], points).astype(np.uint64)
        out, packed = [], folded
        for n in range(2, max(GRAMS) + 1):
            if len(folded) < n:
                break
            packed = packed[:-1] * np.uint64(0x9E3779B97F4A7C15) + folded[n - 1 :]
            if n in GRAMS:
                salted = packed + np.uint64(n * 0xD6E8FEB86659FD93 % (1 << 64))
                out.append((n, (bytescan.mix64(salted) >> np.uint64(64 - BITS)).astype(np.int32)))
        return begins[chunk.starts], out

    def sets(self, texts: pa.Array, wanted: np.ndarray | None = None) -> Iterator[tuple[int, np.ndarray]]:
        """The distinct codes of each text; of those ``wanted`` (a bool for each code) only, if given."""
        for chunk in bytescan.chunks(pc.utf8_lower(texts)):
            starts, by_n = self.codes(chunk)
            if wanted is not None:
                by_n = [(n, codes, np.flatnonzero(wanted[codes])) for n, codes in by_n]
            for i in range(chunk.hi - chunk.lo):
                a, b = int(starts[i]), int(starts[i + 1])
                if wanted is None:
                    parts = [codes[a : max(a, b - n + 1)] for n, codes in by_n]
                else:
                    parts = [codes[at[np.searchsorted(at, a) : np.searchsorted(at, max(a, b - n + 1))]] for n, codes, at in by_n]
                yield chunk.lo + i, np.unique(np.concatenate(parts)) if parts else np.zeros(0, np.int32)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns text, label: how many texts of either label hold each code."""
    grams = Grams()
    held: list[list[np.ndarray]] = [[], []]

    def counted() -> pa.RecordBatch:
        parts = [np.unique(np.concatenate(x) if x else np.zeros(0, np.int32), return_counts=True) for x in held]
        code = np.concatenate([c for c, _ in parts])
        zero = [np.zeros(len(c), np.int64) for c, _ in parts]
        n0, n1 = np.concatenate([parts[0][1], zero[1]]), np.concatenate([zero[0], parts[1][1]])
        return pa.RecordBatch.from_arrays([pa.array(code.astype(np.int32)), pa.array(n0), pa.array(n1)], names=["code", "n0", "n1"])

    size = 0
    for batch in batches:
        label = batch.column(1).to_pylist()
        for i, codes in grams.sets(batch.column(0)):
            held[label[i]].append(codes)
            size += len(codes)
            if size > 8 * HELD_CODES:
                yield counted()
                held, size = [[], []], 0
    if size:
        yield counted()


def _featurizer(code: np.ndarray):
    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams = Grams()
        wanted = np.zeros(1 << BITS, dtype=bool)
        wanted[code] = True
        for batch in batches:
            found = [np.searchsorted(code, codes).astype(np.int32).tobytes() for _, codes in grams.sets(batch.column(0), wanted)]
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(found, pa.binary())], names=["label", "features"])

    return giving_back(features)


def fit(labels: np.ndarray, features: list[np.ndarray], ratio: np.ndarray, l2: float = 0.02, steps: int = STEPS, rate: float = 0.2) -> tuple[np.ndarray, float]:
    """Weights of features whose value is their ratio where present, and the intercept.

    Gradients are summed over slices of texts, so that memory is that of the features' numbers.
    """
    n = max(len(labels), 1)
    share = (labels.sum() + 0.5) / (n + 1.0)
    weight, bias = np.zeros(len(ratio)), float(np.log(share / (1 - share)))
    seen_w, seen_b = np.full(len(ratio), 1e-8), 1e-8
    slices = []
    for at in range(0, len(features), SLICE):
        part = features[at : at + SLICE]
        slices.append((labels[at : at + SLICE], np.concatenate(part), np.array([len(x) for x in part])))
    for _ in range(steps):
        grad, errors = np.zeros(len(ratio)), 0.0
        effect = weight * ratio
        for truth, col, sizes in slices:
            row = np.repeat(np.arange(len(sizes)), sizes)
            margin = bias + np.bincount(row, effect[col], minlength=len(sizes))
            error = 1 / (1 + np.exp(-margin)) - truth
            grad += np.bincount(col, error[row], minlength=len(ratio))
            errors += error.sum()
        grad = grad * ratio / n + l2 * weight / np.sqrt(n)
        grad_b = errors / n
        seen_w += grad * grad
        seen_b += grad_b * grad_b
        weight -= rate * grad / np.sqrt(seen_w)
        bias -= rate * grad_b / np.sqrt(seen_b)
    return weight, float(bias)


def learn(labelled: DataFrame) -> tuple[np.ndarray, np.ndarray, float]:
    """(codes of the features, ascending, weight of each, intercept) from doc_id, text and label (0 or 1).

    Counts are compared with chance where they are; what comes to the driver is the n-grams that
    differ, at most 2**BITS whatever the data, and the features of ``MOST_FITTED`` texts.
    """
    by_label = {r["label"]: r["count"] for r in labelled.groupBy("label").count().collect()}
    n0, n1 = by_label.get(0, 0), by_label.get(1, 0)
    none = np.zeros(0, np.int32)
    if not n0 or not n1:
        rate = (n1 + 0.5) / (n0 + n1 + 1.0) if n0 + n1 else 0.0
        return none, np.zeros(0), float(np.log(rate / (1 - rate))) if rate else -20.0
    texts = labelled.select(F.coalesce("text", F.lit("")).alias("text"), F.col("label").cast("int").alias("label"))
    counts = texts.mapInArrow(giving_back(_count), "code int, n0 long, n1 long").groupBy("code").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    p0, p1 = (F.col("n0") + ALPHA) / (n0 + 2 * ALPHA), (F.col("n1") + ALPHA) / (n1 + 2 * ALPHA)
    pooled = (F.col("n0") + F.col("n1") + 2 * ALPHA) / (n0 + n1 + 4 * ALPHA)
    z = F.abs(p1 - p0) / F.sqrt(pooled * (1 - pooled) * (1 / n0 + 1 / n1))
    told = written(counts.where(z >= LEAST_Z).select("code", F.log(p1 / p0).cast("float").alias("ratio")), "grams").toArrow()
    order = np.argsort(told["code"].to_numpy())
    code, ratio = told["code"].to_numpy()[order], told["ratio"].to_numpy()[order].astype(float)
    part = min(1.0, MOST_FITTED / (n0 + n1))
    sample = labelled.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(part * (1 << 30)))
    rows = (
        sample.select(F.coalesce("text", F.lit("")).alias("text"), F.col("label").cast("int").alias("label"))
        .mapInArrow(_featurizer(code), "label int, features binary")
        .toArrow()
    )
    features = [np.frombuffer(x, np.int32) for x in rows["features"].to_pylist()]
    labels = rows["label"].to_numpy().astype(float)
    order = sorted(range(len(features)), key=lambda i: (labels[i], features[i].tobytes()))
    weight, bias = fit(labels[order], [features[i] for i in order], ratio)
    return code, (weight * ratio).astype(np.float32), bias


def _scorer(code: np.ndarray, weight: np.ndarray, bias: float):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams = Grams()
        wanted, value = np.zeros(1 << BITS, dtype=bool), np.zeros(1 << BITS, np.float32)
        wanted[code], value[code] = True, weight
        for batch in batches:
            margin = np.full(len(batch), bias)
            for i, codes in grams.sets(batch.column(1), wanted) if len(code) else ():
                margin[i] += value[codes].sum(dtype=np.float64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), batch.column(2), pa.array(1 / (1 + np.exp(-margin)))], names=["doc_id", "held_out", "score"]
            )

    return giving_back(score)


def toxicity_scores(docs: DataFrame, labels: DataFrame, modulus: int = 4, held: int = 2, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted of every row of ``docs`` (doc_id, text).

    ``labels`` has doc_id and toxic; rows with a null in either or a toxic other
    than 0 and 1 are ignored, and of several labels of a document the largest
    counts. Rows whose crc32 of the doc_id as text leaves ``held`` on division by
    ``modulus`` are held out of learning. Null and empty texts get the
    intercept's score. Without labels of both kinds every score is the same.
    Repeated rows are all returned; other columns are ignored.
    """
    crc = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    rows = bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", (crc % modulus == held).alias("held_out"))
    known = (
        labels.where("doc_id is not null and toxic in (0, 1)")
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max("toxic").cast("int").alias("label"))
    )
    if labels.count() <= MOST_BROADCAST:
        known = F.broadcast(known)
    labelled = rows.where(~F.col("held_out")).join(known, "doc_id").select("doc_id", "text", "label")
    code, weight, bias = learn(labelled)
    return (
        rows.mapInArrow(_scorer(code, weight, bias), "doc_id long, held_out boolean, score double")
        .select("doc_id", "held_out", "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
    )
