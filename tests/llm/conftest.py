import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    """Rows of (doc_id, text, lang, source) as documents, with n_chars."""

    def make(rows):
        full = [(i, t, lang, source, None if t is None else len(t)) for i, t, lang, source in rows]
        return spark.createDataFrame(full, "doc_id long, text string, lang string, source string, n_chars long")

    return make


@pytest.fixture(scope="session")
def odd_rows():
    """Null and empty texts, nulls in every column, repeated rows, ties, long words and a long text."""
    long_text = " ".join(f"w{i % 700}x" for i in range(20_000))
    return [
        (1, None, "en", "a"),
        (2, "", "en", "a"),
        (3, " \n\t ", None, None),
        (4, "one two three", "en", None),
        (4, "one two three", "en", None),
        (None, "under the MIT license and more words here", "en", "b"),
        (5, "x" * 5000, "de", "b"),
        (6, long_text, "fr", "c"),
        (7, "Straße … ½ 中文 😀 <|endoftext|> it's we'll  x", "de", "c"),
    ]
