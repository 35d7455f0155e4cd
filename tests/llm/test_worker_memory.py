"""What a Python worker holds at once: two of them share an executor with the JVM."""

import tracemalloc

import numpy as np
from sparseanon import _tokenizer_assets

from sparseanon.llm import language_id, segments
from sparseanon.llm.pretokens import Encoder


def peak_of(work) -> float:
    tracemalloc.start()
    work()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak / 1e6


def test_encoding_many_texts_holds_few_at_a_time():
    rng = np.random.default_rng(1)
    words = ["".join(map(chr, rng.integers(97, 123, rng.integers(2, 9)))) for _ in range(3000)]
    texts = [" ".join(words[i] for i in rng.integers(0, len(words), 400)) for _ in range(1500)]
    tool = Encoder(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json"))
    assert peak_of(lambda: [len(x) for x in tool.ids(texts)]) < 80


def test_expected_counts_hold_few_words_at_a_time():
    pieces = language_id.vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    rng = np.random.default_rng(1)
    raw = rng.choice(np.frombuffer(b"etaoinshrdlu", np.uint8), 600_000)
    bounds = np.arange(0, len(raw) + 1, 8)
    guess, weight = language_id.rank_guess(len(pieces.pieces)), np.ones((len(bounds) - 1, 4))
    assert peak_of(lambda: segments.expected_counts(pieces, guess, *language_id.marked(raw, bounds), weight)) < 150
