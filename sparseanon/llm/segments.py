"""All ways to cut byte strings into pieces of a vocabulary.

The places where pieces occur are found for many strings at once. Where no
piece of two or more bytes crosses a border between bytes, every way to cut the
string cuts there too: the string falls into *spans* that can be treated apart
without loss. Spans are short in text with blanks; a span is bounded by nothing
else, and one too long for plain products of probabilities is worked out with
logarithms.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from .words import Pieces

#: Bytes of strings that are looked at together.
BATCH_BYTES = 1 << 19
#: The same where both passes and every occurrence's share are held.
COUNTED_BYTES = 1 << 17
#: Spans up to this length are worked out side by side, a place at a time.
STEPPED_BYTES = 256
EPS = 1e-9


class Occurrences:
    """Where pieces occur in ``raw``, cut by ``bounds`` into strings.

    ``begin`` and ``end`` of each span, ``owner``: its string; ``start``, ``stop``,
    ``piece`` and ``span`` of each occurrence, by place of the end within its span, then by length.
    """

    def __init__(self, pieces: Pieces, raw: np.ndarray, bounds: np.ndarray) -> None:
        n = len(raw)
        pieces.load(raw)
        at = np.arange(n)
        room = np.repeat(bounds[1:], np.diff(bounds)) - at
        starts, lengths, found = [], [], []
        crossed = np.zeros(n + 1, np.int64)
        for size in range(1, pieces.longest + 1):
            at = at[room[at] >= size]
            if not len(at):
                break
            piece = pieces.find(at, at + size)
            hit = np.flatnonzero(piece >= 0)
            starts.append(at[hit])
            lengths.append(np.full(len(hit), size, np.int32))
            found.append(piece[hit])
            if size > 1:
                crossed += np.bincount(at[hit] + 1, minlength=n + 1)
                crossed -= np.bincount(at[hit] + size, minlength=n + 1)
        border = np.cumsum(crossed) == 0
        border[0] = border[n] = True
        edge = np.unique(np.concatenate([np.flatnonzero(border[:n]), bounds[:-1], bounds[-1:]])) if n else np.zeros(1, np.int64)
        self.begin, self.end = edge[:-1], edge[1:]
        self.owner = np.searchsorted(bounds, self.begin, side="right") - 1
        start = np.concatenate(starts) if starts else np.zeros(0, np.int64)
        length = np.concatenate(lengths) if lengths else np.zeros(0, np.int32)
        piece = np.concatenate(found) if found else np.zeros(0, np.int32)
        span = np.searchsorted(self.begin, start, side="right") - 1
        place = start + length - self.begin[span]
        order = np.lexsort((length, place))
        self.start, self.piece, self.span, self.place = start[order], piece[order], span[order], place[order]
        self.stop = self.start + length[order]
        self.length = length[order]

    def steps(self, keep: np.ndarray) -> Iterator[np.ndarray]:
        """Of the occurrences of the spans to keep, those with the same place of their end and length."""
        at = np.flatnonzero(keep[self.span])
        key = self.place[at] * (int(self.length.max(initial=0)) + 1) + self.length[at]
        cut = np.flatnonzero(np.diff(key, prepend=-1, append=-1))
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            yield at[a:b]

    def of_span(self, span: int) -> Iterator[np.ndarray]:
        """Occurrences of one span, for each end in turn."""
        if not hasattr(self, "_by_span"):
            self._by_span = np.argsort(self.span, kind="stable")
            self._cut = np.searchsorted(self.span[self._by_span], np.arange(len(self.begin) + 1))
        mine = self._by_span[self._cut[span] : self._cut[span + 1]]
        cut = np.flatnonzero(np.diff(self.place[mine], prepend=-1, append=-1))
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            yield mine[a:b]


def batches(raw: np.ndarray, bounds: np.ndarray, limit: int = BATCH_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Strings a to b with their bytes and bounds, of about ``limit`` bytes or one longer string."""
    a, n = 0, len(bounds) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(bounds, bounds[a] + limit, side="right")) - 1)
        yield a, b, raw[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a]
        a = b


def plain_length(prob: np.ndarray) -> int:
    """The longest span whose probability is certainly a normal number."""
    return max(1, int(290 / -np.log10(prob.min())))


def log_sums(pieces: Pieces, prob: np.ndarray, raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Log probability of each string, summed over all its segmentations, under each column of ``prob`` (pieces x columns)."""
    out = np.zeros((len(bounds) - 1, prob.shape[1]))
    for a, _, part, cut in batches(raw, bounds):
        found = Occurrences(pieces, part, cut)
        size = found.end - found.begin
        plain = size <= plain_length(prob)
        node = np.arange(len(size))  # a span has a node for each of its bytes and one for its end
        alpha = np.zeros((len(part) + len(size), prob.shape[1]))
        alpha[found.begin + node] = 1.0
        for at in found.steps(plain):
            shift = found.span[at]
            alpha[found.stop[at] + shift] += alpha[found.start[at] + shift] * prob[found.piece[at]]
        total = np.zeros((len(size), prob.shape[1]))
        total[plain] = np.log(alpha[found.end[plain] + node[plain]])
        del alpha
        for s in np.flatnonzero(~plain):
            total[s] = _long_sum(found, int(s), prob, pieces.longest)
        np.add.at(out, found.owner + a, total)
    return out


def _long_sum(found: Occurrences, span: int, prob: np.ndarray, longest: int) -> np.ndarray:
    ring = np.full((longest + 1, prob.shape[1]), -np.inf)
    ring[0] = 0.0
    log_prob, begin = np.log(prob), int(found.begin[span])
    for at in found.of_span(span):
        sums = ring[(found.start[at] - begin) % (longest + 1)] + log_prob[found.piece[at]]
        top = sums.max(axis=0)
        ring[int(found.place[at[0]]) % (longest + 1)] = top + np.log(np.exp(sums - top).sum(axis=0))
    return ring[int(found.end[span] - begin) % (longest + 1)]


def expected_counts(pieces: Pieces, guess: np.ndarray, raw: np.ndarray, bounds: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Expected occurrences of each piece over all segmentations, for each column of ``weight`` (strings x columns)."""
    out = np.zeros((len(pieces.pieces), weight.shape[1]))
    for a, _, part, cut in batches(raw, bounds, COUNTED_BYTES):
        found = Occurrences(pieces, part, cut)
        size = found.end - found.begin
        plain = size <= plain_length(guess)
        node = np.arange(len(size))
        alpha, beta = np.zeros(len(part) + len(size)), np.zeros(len(part) + len(size))
        alpha[found.begin + node] = 1.0
        beta[found.end + node] = 1.0
        steps = list(found.steps(plain))
        for at in steps:
            shift = found.span[at]
            alpha[found.stop[at] + shift] += alpha[found.start[at] + shift] * guess[found.piece[at]]
        for at in reversed(steps):
            shift = found.span[at]
            beta[found.start[at] + shift] += beta[found.stop[at] + shift] * guess[found.piece[at]]
        at = np.flatnonzero(plain[found.span])
        span, piece = found.span[at], found.piece[at]
        share = alpha[found.start[at] + span] * guess[piece] * beta[found.stop[at] + span] / alpha[found.end[span] + span]
        spans, pieces_of, shares = [span], [piece], [share]
        for s in np.flatnonzero(~plain):
            occurrence, value = _long_shares(found, int(s), guess)
            spans.append(np.full(len(occurrence), s))
            pieces_of.append(found.piece[occurrence])
            shares.append(value)
        span, piece, share = map(np.concatenate, (spans, pieces_of, shares))
        given = weight[found.owner[span] + a]
        for k in range(weight.shape[1]):
            out[:, k] += np.bincount(piece, share * given[:, k], minlength=len(out))
    return out


def _long_shares(found: Occurrences, span: int, guess: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Occurrences of a span and the probability that a segmentation uses them."""
    begin, size = int(found.begin[span]), int(found.end[span] - found.begin[span])
    by_end = list(found.of_span(span))
    log_guess = np.log(guess)
    alpha, beta = np.full(size + 1, -np.inf), np.full(size + 1, -np.inf)
    alpha[0] = beta[size] = 0.0
    for at in by_end:
        alpha[found.place[at[0]]] = np.logaddexp.reduce(alpha[found.start[at] - begin] + log_guess[found.piece[at]])
    for at in reversed(by_end):
        j = found.place[at[0]]
        i = found.start[at] - begin  # distinct: one piece for each length
        beta[i] = np.logaddexp(beta[i], beta[j] + log_guess[found.piece[at]])
    every = np.concatenate(by_end)
    i, j = found.start[every] - begin, found.place[every]
    return every, np.exp(alpha[i] + log_guess[found.piece[every]] + beta[j] - alpha[size])


def best_cuts(pieces: Pieces, score: np.ndarray, raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(pieces of the segmentation with the largest sum of scores, that sum) for each string; equal sums go to fewer pieces."""
    out = np.zeros((len(bounds) - 1, 2))
    for a, _, part, cut in batches(raw, bounds):
        found = Occurrences(pieces, part, cut)
        size = found.end - found.begin
        plain = size <= STEPPED_BYTES
        node = np.arange(len(size))
        top, used = np.full(len(part) + len(size), -np.inf), np.zeros(len(part) + len(size))
        top[found.begin + node] = 0.0
        for at in found.steps(plain):
            shift = found.span[at]
            to, start = found.stop[at] + shift, found.start[at] + shift
            total, n = top[start] + score[found.piece[at]], used[start] + 1
            better = (total > top[to] + EPS) | (total > top[to] - EPS) & (n < used[to])
            top[to[better]], used[to[better]] = total[better], n[better]
        pair = np.stack([used[found.end + node], top[found.end + node]], axis=1)
        for s in np.flatnonzero(~plain):
            pair[s] = _long_cut(found, int(s), score, pieces.longest)
        np.add.at(out, found.owner + a, pair)
    return out


def _long_cut(found: Occurrences, span: int, score: np.ndarray, longest: int) -> tuple[float, float]:
    begin = int(found.begin[span])
    best: dict[int, tuple[float, int]] = {0: (0.0, 0)}
    for at in found.of_span(span):
        sums = []
        for i, x in zip((found.start[at] - begin).tolist(), score[found.piece[at]].tolist(), strict=True):
            top, n = best[i]
            sums.append((top + x, n + 1))
        high = max(sums)[0] - EPS
        n, top = min((n, -x) for x, n in sums if x >= high)
        place = int(found.place[at[0]])
        best[place] = (-top, n)
        best.pop(place - longest - 1, None)
    top, n = best[int(found.end[span]) - begin]
    return n, top
