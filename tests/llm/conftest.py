import pytest

WORDS = "the quick brown fox jumps over a lazy dog while seven bright birds sing in the old green garden near our small white house".split()


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, repeated rows, ties, and columns named like the operators' own."""
    base = " ".join(WORDS)
    long = " ".join(f"{w}{i % 97}" for i in range(4000) for w in WORDS[:3])
    rows = [
        (1, base, "en", "a"), (2, base, "en", "a"), (2, base, "en", "a"), (3, base.replace(" ", "\n\t "), None, "b"),
        (4, None, "en", None), (5, "", None, None), (6, "   ", "en", "a"), (7, "one", "fr", "c"), (None, base, "en", "a"),
        (8, long, "en", "a"), (9, long + " end", "en", "a"), (10, "!!! 123 ???", "en", "a"), (11, base + " x", "en", "a"), (12, "é漢😀 \x00 z", "fr", "c"), (13, long, None, None),
    ]
    kinds = "doc_id long, text string, lang string, source string, n_chars long, count long, k1 string, run string, node string, size string, cell string, word string, lang_pred string, contaminated string, _contaminated string, kept string, keep_id string, component_id string, n_hit string"
    return spark.createDataFrame([(*r, None, 1, "x", "x", "x", "x", "x", "x", *["y"] * 7) for r in rows], kinds)


@pytest.fixture(scope="session")
def rows_of():
    return lambda df: sorted(map(tuple, df.collect()), key=str)
