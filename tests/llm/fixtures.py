"""Small documents with the awkward cases: nulls, empty and long texts, ties, repeated rows, clashing extra columns."""

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rep long, token string, cell int, n int, size int"
LONG = " ".join(f"word{i % 700}x{i}" for i in range(20_000))


def documents(spark):
    base = "the quick brown fox jumps over the lazy dog while seven wise owls watch from the old oak tree near the river "
    rows = [
        (1, base * 3 + "end one", "en", "a"),
        (2, base * 3 + "end one", "en", "a"),
        (3, base * 3 + "end two", "en", "b"),
        (4, None, "en", "b"),
        (5, "", None, None),
        (6, " \t\n ", "fr", "a"),
        (7, LONG, "en", "a"),
        (8, "Two words", "en", "c"),
        (8, "Two words", "en", "c"),
        (9, "two WORDS", "en", "c"),
        (None, "no id here at all", "en", "c"),
        (10, "É é naïve café\u00a0x Straße", None, "c"),
        (11, "solo", "en", None),
    ]
    return spark.createDataFrame([(i, t, lang, s, len(t or ""), 1, "t", 2, 3, 4) for i, t, lang, s in rows], SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
