"""Language ID by segmentation-marginalised unigrams over a fixed vocabulary.

Each language has a probability for every piece of a public vocabulary. The
probability of a word is summed over all its segmentations into pieces by a
forward pass over its bytes, whatever its length; a text takes the language under which the product
over its words (and the language's share of the learning texts) is largest.

Learning takes one expectation step: under a rank-based first guess that all
languages share, forward and backward passes spread each word of the learning
texts over the pieces that could make it up, and these expected counts,
gathered over all learning texts, give the languages' probabilities.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan, segments
from .store import bounded_batches, giving_back
from .words import Pieces, WordTable, sentence_pieces

COUNT_UNIT = 1000.0
PRIOR_WEIGHT = 1000.0
MOST_LANGUAGES = 1000
UNDETERMINED = "und"


def vocabulary(path: str) -> Pieces:
    """The ordinary pieces of the model file, in the file's order, and all bytes."""
    return Pieces(sentence_pieces(path))


def word_bytes() -> np.ndarray:
    """Bytes of words in lower-cased text: a to z, and all of letters beyond ASCII."""
    inside = bytescan.byte_class(bytes(range(97, 123)))
    inside[128:] = True
    return inside


def rank_guess(n: int) -> np.ndarray:
    p = 1.0 / (np.arange(n) + 10.0)
    return p / p.sum()


def marked(raw: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words with a blank before each, and their bounds."""
    n = len(bounds) - 1
    size = np.diff(bounds) + 1
    to = np.concatenate([[0], np.cumsum(size)])
    out = np.full(to[-1], 32, np.uint8)
    out[np.arange(len(raw)) + np.repeat(np.arange(1, n + 1), size - 1)] = raw
    return out, to


def forward(pieces: Pieces, prob: np.ndarray, raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Log probability of each word, over all its segmentations, under each column of ``prob`` (pieces x languages)."""
    return segments.log_sums(pieces, prob, *marked(raw, bounds))


def _learner(path: str, languages: list[str]):
    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = vocabulary(path)
        guess = rank_guess(len(pieces.pieces))
        raws: list[np.ndarray] = []
        sizes: list[np.ndarray] = []
        weights: list[np.ndarray] = []
        total = np.zeros((len(pieces.pieces), len(languages)))

        def keep(raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
            raws.append(raw)
            sizes.append(np.diff(bounds))
            return np.zeros((len(bounds) - 1, len(languages)))

        table = WordTable(word_bytes(), np.arange(256, dtype=np.uint8), keep, len(languages), most=1 << 62)

        def flush() -> None:
            if raws:
                bounds = np.concatenate([[0], np.cumsum(np.concatenate(sizes))])
                total[:] += segments.expected_counts(pieces, guess, *marked(np.concatenate(raws), bounds), table.rows)
            raws.clear()
            sizes.clear()
            weights.clear()
            table.clear()

        place = {x: i for i, x in enumerate(languages)}
        for batch in batches:
            codes = np.array([place[x] for x in batch.column(1).to_pylist()], dtype=np.int64)
            for chunk, first, which in table.scan(pc.utf8_lower(batch.column(0))):
                lang = np.repeat(codes[chunk.lo : chunk.hi], np.diff(first))
                table.rows += np.bincount(which * len(languages) + lang, minlength=table.rows.size).reshape(table.rows.shape)
                if len(table.rows) > 200_000:
                    flush()
        flush()
        piece, k = np.nonzero(total)
        yield pa.RecordBatch.from_arrays(
            [pa.array(piece, pa.int32()), pa.array(k, pa.int32()), pa.array(np.rint(total[piece, k] * COUNT_UNIT).astype(np.int64))],
            names=["piece", "k", "n"],
        )

    return giving_back(learn)


def learn(docs: DataFrame, path: str) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(languages, log share of each, pieces x languages probabilities), from all rows of text and lang.

    Rows without a text or a lang teach nothing. What comes to the driver is a
    count for each piece and language: bounded by the vocabulary, not the data.
    """
    rows = docs.select("text", "lang").where("text is not null and lang is not null")
    shares = rows.groupBy("lang").count().orderBy("lang").limit(MOST_LANGUAGES + 1).collect()
    if len(shares) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    languages = [r["lang"] for r in shares]
    n = len(vocabulary(path).pieces)
    counts = np.zeros((n, len(languages)))
    if languages:
        gathered = rows.mapInArrow(_learner(path, languages), "piece int, k int, n long").groupBy("piece", "k").agg(F.sum("n").alias("n"))
        for r in gathered.collect():
            counts[r["piece"], r["k"]] = r["n"] / COUNT_UNIT
    smooth = counts + PRIOR_WEIGHT * rank_guess(n)[:, None]
    share = np.array([r["count"] for r in shares], dtype=float)
    return languages, np.log(share / max(share.sum(), 1.0)), smooth / smooth.sum(axis=0)


PREDICTED = "lang_pred string, score double"


def _predictor(path: str, languages: list[str], log_share: np.ndarray, prob: np.ndarray, with_text: bool):
    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = vocabulary(path)
        table = WordTable(
            word_bytes(), np.arange(256, dtype=np.uint8), lambda raw, bounds: forward(pieces, prob, raw, bounds), len(languages)
        )
        letter = regex.compile(r"\p{L}")
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text"))
            known = [t is not None and letter.search(t) is not None for t in texts.to_pylist()]
            sums = np.zeros((len(texts), len(languages)))
            words = np.zeros(len(texts))
            for chunk, first, which in table.scan(pc.utf8_lower(texts)):
                run = np.zeros((len(which) + 1, len(languages)))
                np.cumsum(table.rows[which], axis=0, out=run[1:])
                sums[chunk.lo : chunk.hi] = run[first[1:]] - run[first[:-1]]
                words[chunk.lo : chunk.hi] = np.diff(first)
            total = sums + log_share
            best = total.argmax(axis=1) if languages else np.zeros(len(texts), int)
            odds = np.exp((total - total.max(axis=1, keepdims=True, initial=-np.inf)) / np.sqrt(np.maximum(words, 1))[:, None])
            score = 1.0 / odds.sum(axis=1) if languages else np.zeros(len(texts))
            pred = [languages[i] if ok and languages else UNDETERMINED for i, ok in zip(best, known, strict=True)]
            fair = [float(s) if ok else 0.0 for s, ok in zip(score, known, strict=True)]
            names = [c for c in batch.schema.names if with_text or c != "text"]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in names), pa.array(pred, pa.string()), pa.array(fair, pa.float64())], names=[*names, "lang_pred", "score"]
            )

    return giving_back(predict)


def predicted_languages(docs: DataFrame, path: str, modulus: int = 3, held: int = 1, carry: list[str] | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row of ``docs`` (doc_id, text, lang), and the columns of ``carry``.

    Rows whose crc32 of the doc_id as text leaves ``held`` on division by
    ``modulus`` are held out of learning; a null doc_id counts as empty text.
    A null text or one without a letter is ``und`` with score 0. The score is the
    language's share of the languages' probabilities, each raised to one over the
    root of the number of words. Without learning rows all are ``und``. Repeated
    rows are all returned; columns not in ``carry`` are dropped.
    """
    held_out = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % modulus == held
    names = [c for c in (carry or []) if c not in ("doc_id", "text")]
    rows = bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", *names, held_out.alias("held_out"))
    languages, log_share, prob = learn(docs.where(~held_out), path)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields if carry or f.name != "text")
    predicted = rows.mapInArrow(_predictor(path, languages, log_share, prob, bool(carry)), f"{fields}, {PREDICTED}")
    return predicted.select("doc_id", *(["text"] if carry else []), *names, "held_out", "lang_pred", "score")
