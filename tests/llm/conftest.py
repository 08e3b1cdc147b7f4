import pytest


@pytest.fixture(scope="session")
def docs(spark):
    """Edge cases: nulls, empty, very long, ties and repeated rows, clashing extra columns."""
    passage = " ".join(f"shared{i} passage word" for i in range(30))
    long = " ".join(f"w{i % 977}x{i}" for i in range(40_000))
    rows = [
        (1, None, "en", "a"), (2, "", "en", None), (3, "one", None, "a"), (4, "one two", "en", "b"),
        (5, long, "en", "a"), (6, "tail of it. " + passage + " end one", "en", "a"), (7, "other start " + passage, "fr", "b"),
        (8, "the same text again and again for everyone here", "en", "a"), (9, "the same text again and again for everyone here", "en", "a"),
        (9, "the same text again and again for everyone here", "en", "a"), (None, "no id here at all", "en", None), (10, "é日本😀 ab" * 30, "fr", "b"),
        (11, "x" * 500, "en", "a"), (12, passage + " ending differs", "en", "c"),
    ]
    out = [(i, t, lang, s, len(t or ""), "clash", 1) for i, t, lang, s in rows]
    return spark.createDataFrame(out, "doc_id bigint, text string, lang string, source string, n_chars bigint, size string, bucket int")
