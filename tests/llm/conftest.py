import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns of other tables and of the operators' own results, to clash with.
CLASH = "key string, size long, score string, shard string, fp string, id long, n long, count long, group_id string, whole string"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls everywhere, empty and long texts, repeated rows, ties and clashing columns."""
    long = "very long words go on and on " * 60_000
    rows = [(1, "a b c d e f g", "en", "s1", 7), (1, "a b c d e f g", "en", "s1", 7), (2, None, None, None, None), (3, "", "en", "s1", 0), (4, long, "en", "s2", len(long)),
            (None, "no id here at all", "de", None, 3), (None, "no id here at all", "de", None, 3), (5, " \n\t ", "fr", "s2", 4), (6, "Ünïcode 中文 😀 <|endoftext|> x", "zh", "", 20), (7, "a b c d e f g", "en", "s3", 7)]
    full = [(*r, "k", 9, "x", "y", "z", 4, 5, 6, "g", "w") for r in rows]
    return spark.createDataFrame(full, f"{DOC}, {CLASH}")


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], DOC)
