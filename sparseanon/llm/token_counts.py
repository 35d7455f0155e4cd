"""Token counts by a unigram segmentation that is worked out on a trie.

The pieces of a public vocabulary get probabilities by rank. A pre-token (a run
of characters other than white space, with a mark before it) is cut into the
pieces with the largest product; the number of them is its count, and a text's
count is the sum over its pre-tokens. The best score of a prefix depends on the
prefix alone, so the distinct pre-tokens of a task form a trie, each of whose
nodes is scored once for all pre-tokens below it; the counts at the nodes where
pre-tokens end are kept for the task's later texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan, segments
from .store import bounded_batches, giving_back
from .words import Pieces, WordTable, sentence_pieces

SPACES = b" \t\n\v\f\r"
BATCH = 1 << 15
#: Pre-tokens over so many bytes have few prefixes in common with others: each is cut by itself.
LONG_BYTES = 256
EPS = 1e-9


def log_ranks(n: int) -> np.ndarray:
    """Log probabilities that fall with the rank; single bytes that had to be added are the last."""
    p = 1.0 / (np.arange(n) + 10.0)
    return np.log(p / p.sum())


def terminal_counts(pieces: Pieces, score: np.ndarray, raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(pieces of the best cut, its log probability) for each pre-token.

    Pre-tokens are taken in order of their bytes' lengths in batches. At each
    depth those that agree so far share a node: the node takes, over the pieces
    that end there, the best score of the ancestor where the piece starts plus
    the piece's; equal scores go to fewer pieces.
    """
    n = len(bounds) - 1
    out = np.zeros((n, 2))
    size = np.diff(bounds)
    order = np.argsort(size, kind="stable")
    n_short = int(np.searchsorted(size[order], LONG_BYTES, side="right"))
    for i in order[n_short:].tolist():
        word = np.concatenate([np.full(1, 32, np.uint8), raw[bounds[i] : bounds[i + 1]]])
        out[i] = segments.best_cuts(pieces, score, word, np.array([0, len(word)]))[0]
    for at in range(0, n_short, BATCH):
        part = order[at : min(at + BATCH, n_short)]
        length = size[part]
        longest = int(length[-1])
        marked = np.full(int((length + 1).sum()), 32, np.uint8)
        to = np.concatenate([[0], np.cumsum(length + 1)])
        for_word = np.repeat(np.arange(len(part)), length)
        inner = np.arange(len(for_word)) - np.repeat(np.cumsum(length) - length, length)
        marked[to[for_word] + 1 + inner] = raw[bounds[part][for_word] + inner]
        pieces.load(marked)
        begin, end = to[:-1], to[1:]
        keep = pieces.longest + 1
        node = np.zeros((keep, len(part)), np.int64)  # of the last depths: each pre-token's node
        best: list[np.ndarray] = [np.zeros(1)] + [np.zeros(0)] * (keep - 1)
        used: list[np.ndarray] = [np.zeros(1)] + [np.zeros(0)] * (keep - 1)
        for depth in range(1, longest + 2):
            live = int(np.searchsorted(length + 1, depth))
            hashes = pieces.hasher.of(begin[live:], begin[live:] + depth)
            _, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
            top, count = np.full(len(first), -np.inf), np.zeros(len(first))
            b = begin[live + first]
            for k in range(1, min(depth, pieces.longest) + 1):
                piece = pieces.find(b + (depth - k), b + depth)
                hit = np.flatnonzero(piece >= 0)
                if not len(hit):
                    continue
                slot = (depth - k) % keep
                above = node[slot, live + first[hit]]
                s, c = best[slot][above] + score[piece[hit]], used[slot][above] + 1
                better = (s > top[hit] + EPS) | (s > top[hit] - EPS) & (c < count[hit])
                top[hit[better]], count[hit[better]] = s[better], c[better]
            slot = depth % keep
            node[slot, live:] = inverse
            best[slot], used[slot] = top, count
            done = np.flatnonzero(end[live:] - begin[live:] == depth)
            out[part[live + done], 0] = count[inverse[done]]
            out[part[live + done], 1] = top[inverse[done]]
    return out


COUNTED = "doc_id long, n_pretokens long, n_tokens long, log_prob double"


def _counter(path: str):
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = Pieces(sentence_pieces(path))
        score = log_ranks(len(pieces.pieces))
        table = WordTable(
            ~bytescan.byte_class(SPACES), np.arange(256, dtype=np.uint8), lambda raw, bounds: terminal_counts(pieces, score, raw, bounds), 2
        )
        for batch in batches:
            found = np.zeros((len(batch), 3))
            for chunk, first, which in table.scan(batch.column(1)):
                run = np.zeros((len(which) + 1, 2))
                np.cumsum(table.rows[which], axis=0, out=run[1:])
                found[chunk.lo : chunk.hi, 0] = np.diff(first)
                found[chunk.lo : chunk.hi, 1:] = run[first[1:]] - run[first[:-1]]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), *(pa.array(np.rint(found[:, i]).astype(np.int64)) for i in (0, 1)), pa.array(np.round(found[:, 2], 3))],
                names=["doc_id", "n_pretokens", "n_tokens", "log_prob"],
            )

    return giving_back(count)


def token_counts(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_pretokens, n_tokens and log_prob of every row of ``docs`` (doc_id, text).

    Null, empty and blank texts have no tokens. Repeated rows and null doc_ids
    are returned as they are; other columns are ignored.
    """
    return bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_counter(path), COUNTED)
