"""Awkward rows that every operator must take."""

import pytest

LONG = "word salad and the of in " * 60000  # 1.5 MB, longer than a block


@pytest.fixture(scope="session")
def awkward(spark):
    """Nulls in every column, empty and very long texts, repeated rows, and columns named like the operators' own."""
    rows = [
        (1, None, None, 0.5, "x", None),
        (None, "The null id keeps its words here.", "en", None, None, 1),
        (2, "", "en", 0.1, "y", 2),
        (3, LONG, "en", 0.2, "z", 3),
        (4, "Same row twice.\nAnd a second line here.", "en", 0.3, "q", 4),
        (4, "Same row twice.\nAnd a second line here.", "en", 0.3, "q", 4),
        (5, " \n\n.,;!\t", None, 0.4, "r", 5),
        (6, "Größe über 日本語 Ünïcödé 😀 ñandú", "de", 0.4, "r", 5),
    ]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, score double, h1 string, __id bigint")


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint")
