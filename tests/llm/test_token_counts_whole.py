from sparseanon import _tokenizer_assets

from sparseanon.llm import token_counts
from sparseanon.llm.words import sentence_pieces

PIECES = _tokenizer_assets.path("piece_bpe_32k.model")


def test_long_pieces_are_one_token(docs_of):
    long = [p.decode() for p in sentence_pieces(PIECES) if len(p) > 16 and p.startswith(b" ") and b" " not in p[1:]]
    assert long
    got = token_counts.token_counts(docs_of([(i, p[1:], "ru", "a") for i, p in enumerate(long)]), PIECES).collect()
    assert {r["n_tokens"] for r in got} == {1}
