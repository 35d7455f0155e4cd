"""Byte-level BPE ids of many texts at once.

Pre-tokens are found for a whole chunk of texts by comparing the classes of
neighbouring code points, and only pre-tokens that a task hasn't met are given
to the tokenizer. The ids equal those of encoding each text by itself.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import numpy as np
import regex
import tiktoken
from tokenizers import Tokenizer

from . import bytescan

OTHER, LETTER, NUMBER, SPACE = range(4)
#: Characters looked at together: the arrays over them take several times their bytes.
CHUNK_CHARS = 1 << 19
KEPT_PRETOKENS = 1_000_000
#: Fixed values of the vocabulary's rule for cutting text into pre-tokens.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
ENDINGS = ("s", "t", "m", "d", "re", "ve", "ll")
SPECIAL = "<|endoftext|>"


def code_point_classes(n: int) -> np.ndarray:
    """Class of each code point below ``n``."""
    text = "".join(chr(c) if not 0xD800 <= c < 0xE000 else "\x00" for c in range(n))
    table = np.zeros(n, dtype=np.uint8)
    for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\s+")):
        for m in regex.finditer(pattern, text):
            table[m.start() : m.end()] = kind
    return table


def token_starts(points: np.ndarray, starts: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Positions where pre-tokens begin. ``starts``: of the texts, with the end as the last."""
    n = len(points)
    if not n:
        return np.zeros(0, np.int64)
    kind = table[points]
    change = np.empty(n, dtype=bool)
    change[0] = True
    change[1:] = kind[1:] != kind[:-1]
    border = np.zeros(n + 1, dtype=bool)
    border[starts] = True
    run = np.flatnonzero(change | border[:n])
    end = np.append(run[1:], n)
    of = kind[run]
    space = of == SPACE
    last_of_text = border[end]
    follows = np.empty(len(run), dtype=bool)  # a run of the same text comes next, and isn't space
    follows[-1] = False
    follows[:-1] = ~last_of_text[:-1]
    gives = space & follows & (points[end - 1] == 32)  # its last blank goes to the next token
    attached = np.zeros(len(run), dtype=bool)
    attached[1:] = gives[:-1]
    mark = np.zeros(n + 1, dtype=bool)
    mark[run[~space] - attached[~space]] = True
    long_or_own = space & ((end - run > 1) | ~gives)
    mark[run[long_or_own]] = True
    cut = space & follows & ~gives & (end - run > 1)
    mark[end[cut] - 1] = True
    quote = np.flatnonzero((points[run] == 39) & (end - run == 1) & ~attached & ~last_of_text)
    quote = quote[quote + 1 < len(run)]
    quote = quote[of[quote + 1] == LETTER]
    for q in quote.tolist():
        a, b = int(run[q + 1]), int(end[q + 1])
        head = "".join(map(chr, points[a : min(a + 2, b)].tolist()))
        for ending in ENDINGS:
            if head.startswith(ending):
                mark[a] = False
                if a + len(ending) < b:
                    mark[a + len(ending)] = True
                break
    return np.flatnonzero(mark[:n])


class Encoder:
    """Ids of texts under a byte-level BPE vocabulary, for one task."""

    def __init__(self, ranks_path: str, json_path: str) -> None:
        with open(ranks_path, "rb") as file:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
        self.bpe = tiktoken.Encoding("byte_bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.widths = np.zeros(max(ranks.values()) + 1, dtype=np.int64)
        for piece, i in ranks.items():
            self.widths[i] = len(piece)
        self.json_path = json_path
        self.whole: Tokenizer | None = None
        self.table = code_point_classes(1 << 16)
        self.powers = bytescan.Powers()
        self.forget()

    def forget(self) -> None:
        self.known: dict[int, int] = {}
        self.flat = np.zeros(0, dtype=np.uint32)
        self.offset = np.zeros(1, dtype=np.int64)

    def _learn(self, pretokens: list[str]) -> None:
        """Appends the ids of new pre-tokens.

        Those of a blank and letters fall apart in the same way when they stand
        in a row, so they are encoded together and cut again by their bytes.
        """
        in_row = [i for i, t in enumerate(pretokens) if t[0] == " " and t[1:].isalpha()]
        together = np.array(self.bpe.encode_ordinary("".join([pretokens[i] for i in in_row])), dtype=np.uint32)
        ends = np.cumsum([len(pretokens[i].encode()) for i in in_row])
        cuts = np.searchsorted(np.cumsum(self.widths[together]), ends, side="left") + 1
        sizes = np.zeros(len(pretokens), dtype=np.int64)
        sizes[in_row] = np.diff(cuts, prepend=0)
        alone = {i: self.bpe.encode_ordinary(pretokens[i]) for i in set(range(len(pretokens))) - set(in_row)}
        for i, ids in alone.items():
            sizes[i] = len(ids)
        offset = np.zeros(len(pretokens) + 1, dtype=np.int64)
        np.cumsum(sizes, out=offset[1:])
        flat = np.zeros(offset[-1], dtype=np.uint32)
        chained = np.zeros(len(flat), dtype=bool)
        chained[: len(flat)] = np.repeat(np.isin(np.arange(len(pretokens)), in_row), sizes)
        flat[chained] = together
        for i, ids in alone.items():
            flat[offset[i] : offset[i + 1]] = ids
        self.offset = np.concatenate([self.offset, offset[1:] + self.offset[-1]])
        self.flat = np.concatenate([self.flat, flat])

    def ids(self, texts: list[str | None]) -> Iterator[np.ndarray]:
        """The ids of each text; none for a null."""
        at = 0
        while at < len(texts):
            held, size = [], 0
            while at < len(texts) and (not held or size + len(texts[at] or "") <= CHUNK_CHARS):
                held.append(texts[at] or "")
                size += len(held[-1])
                at += 1
            yield from self._chunk(held)

    def _chunk(self, texts: list[str]) -> Iterator[np.ndarray]:
        special = {i for i, t in enumerate(texts) if SPECIAL in t}
        plain = ["" if i in special else t for i, t in enumerate(texts)]
        joined = "".join(plain)
        points = np.frombuffer(joined.encode("utf-32-le"), dtype="<u4")
        starts = np.zeros(len(texts) + 1, dtype=np.int64)
        np.cumsum([len(t) for t in plain], out=starts[1:])
        if len(points) and int(points.max()) >= len(self.table):
            self.table = code_point_classes(0x110000)
        begin = token_starts(points, starts, self.table)
        end = np.append(begin[1:], len(points))[: len(begin)]
        self.powers.upto(len(points) + 1)
        sums = np.zeros(len(points) + 1, dtype=np.uint64)
        np.cumsum(bytescan.mix64(points.astype(np.uint64) + np.uint64(1)) * self.powers.up[: len(points)], out=sums[1:])
        hashes = bytescan.mix64((sums[end] - sums[begin]) * self.powers.down[begin])
        unique, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        if len(self.known) > KEPT_PRETOKENS:
            self.forget()
        keys = unique.tolist()
        places = list(map(self.known.get, keys))
        new = [i for i, place in enumerate(places) if place is None]
        if new:
            base = len(self.offset) - 1
            for j, i in enumerate(new):
                places[i] = self.known[keys[i]] = base + j
            f = first[new]
            self._learn([joined[a:b] for a, b in zip(begin[f].tolist(), end[f].tolist(), strict=True)])
        offset = self.offset
        which = np.array(places, dtype=np.int64)[inverse] if len(places) else np.zeros(0, np.int64)
        count = offset[which + 1] - offset[which]
        done = np.zeros(len(which) + 1, dtype=np.int64)
        np.cumsum(count, out=done[1:])
        flat = self.flat[np.repeat(offset[which] - done[:-1], count) + np.arange(done[-1])]
        token_of = np.searchsorted(begin, starts)
        for i in range(len(texts)):
            if i in special:
                if self.whole is None:
                    self.whole = Tokenizer.from_file(self.json_path)
                yield np.array(self.whole.encode(texts[i], add_special_tokens=False).ids, dtype=np.uint32)
            else:
                yield flat[done[token_of[i]] : done[token_of[i + 1]]]
