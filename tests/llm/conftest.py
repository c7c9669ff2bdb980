import pytest

TEXTS = [
    None, "", "   \n\t ", "a", "A b C", "same text here\nline two", "same text here\nline two", "naïve café — 東京 ☕ 12345",
    "The quick brown fox jumps over the lazy dog. " * 40, "The quick brown fox jumps over the lazy dog. " * 40 + "tail", "x" * 30_000,
    "one\n\n\ntwo\nONE \n\x0bone\x0b", "ÀÉÎ İstanbul Σας", "<|endoftext|> inside", "write to a.b@c.d.org or +1 (234) 555-6789 at 10.0.0.1",
]


@pytest.fixture(scope="session")
def odd(spark):
    """Null, empty, blank, repeated, very long texts; null and repeated ids; columns with names the operators use inside."""
    rows = [(i, t, "en", i) for i, t in enumerate(TEXTS)] + [(None, "null id", None, 0), (5, TEXTS[5], "en", 5), (5, TEXTS[5], "en", 5)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, size bigint").selectExpr("*", "size as shard", "size as __text", "size as key", "size as n", "size as fp", "size as span")


@pytest.fixture(scope="session")
def none(odd):
    return odd.limit(0)
