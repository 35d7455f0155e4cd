"""Distinct words of chunks of text, and what a task remembers of them."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from . import bytescan


class WordTable:
    """Words of chunks with their values; each word that is new to a task is valued once.

    ``value`` gets the bytes of the new words (concatenated) and their bounds,
    and returns one row of numbers for each. The table forgets everything when
    it passes ``most`` words: then words are valued again, with the same result.
    """

    def __init__(self, inside: np.ndarray, fold: np.ndarray, value: Callable, width: int, most: int = 300_000) -> None:
        self.inside, self.fold, self.value, self.width, self.most = inside, fold, value, width, most
        self.hasher = bytescan.Hasher()
        self.clear()

    def clear(self) -> None:
        self.known: dict[int, int] = {}
        self.rows = np.zeros((0, self.width))

    def scan(self, texts: pa.Array) -> Iterator[tuple[bytescan.Chunk, np.ndarray, np.ndarray]]:
        """For each chunk: the chunk, the first word of each text (and the end), the table's row of each word."""
        for chunk in bytescan.chunks(texts):
            data = self.fold[chunk.data]
            begin, end = chunk.runs(self.inside[data])
            hashes = self.hasher.load(data).of(begin, end)
            unique, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
            if len(self.known) > self.most:
                self.clear()
            keys = unique.tolist()
            places = list(map(self.known.get, keys))
            new = [i for i, place in enumerate(places) if place is None]
            if new:
                base = len(self.rows)
                for j, i in enumerate(new):
                    places[i] = self.known[keys[i]] = base + j
                f = first[new]
                raw, bounds = cut(data, begin[f], end[f])
                self.rows = np.concatenate([self.rows, self.value(raw, bounds)])
            which = np.array(places, dtype=np.int64)[inverse] if keys else np.zeros(0, np.int64)
            yield chunk, np.searchsorted(begin, chunk.starts), which


def cut(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of the spans in a row, and the bounds of each."""
    bounds = np.zeros(len(begin) + 1, dtype=np.int64)
    np.cumsum(end - begin, out=bounds[1:])
    at = np.repeat(begin - bounds[:-1], end - begin) + np.arange(bounds[-1])
    return data[at], bounds


class Pieces:
    """A fixed vocabulary of byte strings, found by hash."""

    def __init__(self, pieces: list[bytes]) -> None:
        """``pieces``: distinct; a piece's place in the list is its number. Single bytes
        that are missing are appended, so that every string can be segmented."""
        have = set(pieces)
        self.pieces = list(pieces) + [bytes([b]) for b in range(256) if bytes([b]) not in have]
        self.longest = max(map(len, self.pieces))
        self.hasher = bytescan.Hasher()
        raw = np.frombuffer(b"".join(self.pieces), np.uint8)
        bounds = np.zeros(len(self.pieces) + 1, np.int64)
        np.cumsum([len(p) for p in self.pieces], out=bounds[1:])
        hashes = self.hasher.load(raw).of(bounds[:-1], bounds[1:])
        self.bits = 20
        self.slot_hash = np.zeros(1 << self.bits, np.uint64)
        self.slot_piece = np.full(1 << self.bits, -1, np.int32)
        for h, i in zip(hashes.tolist(), range(len(hashes)), strict=True):
            at = h >> (64 - self.bits)
            while self.slot_piece[at] >= 0:
                at = (at + 1) & ((1 << self.bits) - 1)
            self.slot_hash[at], self.slot_piece[at] = h, i
        taken = self.slot_piece >= 0
        edge = np.flatnonzero(np.diff(np.concatenate([[False], taken, [False]]).astype(np.int8)))
        self.probes = int((edge[1::2] - edge[::2]).max()) if len(edge) else 1

    def load(self, raw: np.ndarray) -> None:
        self.hasher.load(raw)

    def find(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Number of the piece that stands at each span of the loaded bytes; -1: none."""
        h = self.hasher.of(begin, end)
        at = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        out = np.full(len(h), -1, np.int32)
        for _ in range(self.probes):
            hit = self.slot_hash[at] == h
            out[hit] = self.slot_piece[at[hit]]
            live = ~hit & (self.slot_piece[at] >= 0)
            if not live.any():
                break
            at = np.where(live, (at + 1) & ((1 << self.bits) - 1), at)
        return out


def sentence_pieces(path: str) -> list[bytes]:
    """The ordinary pieces of a sentencepiece model as bytes, with a blank for the mark of a word's start."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    out: dict[bytes, None] = {}
    for i in range(model.get_piece_size()):
        if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i)):
            out[model.id_to_piece(i).replace("▁", " ").encode()] = None
    return list(out)
