"""Whole-batch scanning of UTF-8 text with numpy.

A Python task gets an Arrow batch of texts. The functions here look at the
bytes of many texts at once (a *chunk*), so that no Python statement runs per
word. A chunk is bounded in bytes, never in the text it looks at: a text longer
than the bound is a chunk of its own.

Hashes are 64-bit sums of ``table[byte] * base**position`` modulo 2**64, taken
from running sums, so that the hash of any substring costs one subtraction and
one multiplication. They depend on the bytes alone and are equal on every
executor.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of unsigned 64-bit numbers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def byte_table() -> np.ndarray:
    return mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(_BASE))


def ascii_lower_table() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def byte_class(members: bytes) -> np.ndarray:
    """Boolean table of the bytes named."""
    table = np.zeros(256, dtype=bool)
    table[list(members)] = True
    return table


class Powers:
    """Powers of the base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = np.ones(1, dtype=np.uint64)
        self.down = np.ones(1, dtype=np.uint64)

    def upto(self, n: int) -> None:
        if len(self.up) >= n:
            return
        n = max(n, CHUNK_BYTES + 1)
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            steps = np.full(n, base, dtype=np.uint64)
            steps[0] = 1
            setattr(self, name, np.multiply.accumulate(steps))


class Chunk:
    """Texts ``lo`` to ``hi`` of a batch: their bytes and where each begins."""

    def __init__(self, lo: int, hi: int, data: np.ndarray, starts: np.ndarray) -> None:
        self.lo, self.hi, self.data, self.starts = lo, hi, data, starts

    def runs(self, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and ends of maximal runs of ``inside``, cut at text borders."""
        n = len(inside)
        if not n:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        before = np.empty(n, dtype=bool)
        before[0] = False
        before[1:] = inside[:-1]
        border = self.starts[:-1]
        border = border[border < n]
        before[border] = False
        begin = np.flatnonzero(inside & ~before)
        after = np.empty(n, dtype=bool)
        after[-1] = False
        after[:-1] = inside[1:]
        after[border[border > 0] - 1] = False
        return begin, np.flatnonzero(inside & ~after) + 1

    def owner(self, at: np.ndarray) -> np.ndarray:
        """Index within the chunk of the text that holds each byte position."""
        return np.searchsorted(self.starts, at, side="right") - 1


def chunks(texts: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """The texts of an Arrow array in chunks of about ``limit`` bytes; a null is an empty text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
        if isinstance(texts, pa.ChunkedArray):
            texts = pa.concat_arrays(texts.chunks) if texts.num_chunks else pa.array([], pa.string())
    n = len(texts)
    if not n:
        return
    texts = texts.cast(pa.large_binary())
    if texts.null_count:
        texts = texts.fill_null(b"")
    _, offsets, data = texts.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[texts.offset : texts.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + limit, side="right")) - 1)
        yield Chunk(lo, hi, raw[at[lo] : at[hi]], at[lo : hi + 1] - at[lo])
        lo = hi


class Hasher:
    """Running sums over the bytes of a chunk, for hashes of substrings."""

    def __init__(self) -> None:
        self.table, self.powers = byte_table(), Powers()
        self.sums = np.zeros(1, np.uint64)

    def load(self, data: np.ndarray) -> Hasher:
        self.powers.upto(len(data) + 1)
        sums = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum(self.table[data] * self.powers.up[: len(data)], out=sums[1:])
        self.sums = sums
        return self

    def of(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.sums[end] - self.sums[begin]) * self.powers.down[begin])


def windows(values: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` successive values; empty if there are fewer."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.zeros(n, dtype=np.uint64)
    factor = 1
    for k in range(width):
        factor = factor * 0xD6E8FEB86659FD93 % (1 << 64)
        total += values[k : k + n] * np.uint64(factor)
    return mix64(total)
