"""Awkward documents that every operator must take."""

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, seed long, key string, ids string"
LONG = "alpha beta gamma delta. " * 9000


def rows():
    t = [
        (1, "The quick brown fox jumps over the lazy dog near the old river bank today."),
        (2, "The quick brown fox jumps over the lazy dog near the old river bank today."),
        (3, None),
        (4, ""),
        (5, "   \n\t "),
        (6, "é ñ ü ß — 漢字 emoji 😀 end"),
        (7, LONG),
        (7, "same id, another text"),
        (7, "same id, another text"),
        (None, "a row without an id"),
        (8, "x"),
        (9, "a\x00b nul and \x1c odd spaces"),
        (10, "K İ Σ σ ς dotted"),
    ]
    return [(i, x, None if k % 4 == 0 else "en", None if k % 3 == 0 else f"s{k % 5}", None, 3, "clash", "clash") for k, (i, x) in enumerate(t)]


def awkward(spark):
    return spark.createDataFrame(rows(), SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
