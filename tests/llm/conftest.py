import pytest

LONG = "word%d " * 40


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and extra columns with the operators' own names."""
    long = " ".join(f"w{i % 977}x{i}" for i in range(30_000))
    passage = " ".join(f"shared{i}" for i in range(60))
    rows = [
        (1, None, "en", 1, "a"), (2, "", "en", 2, "b"), (3, "   \n\t ", None, 3, None), (None, "a text without an id, long enough to be read as such.", "en", None, "c"),
        (4, long, "en", 4, "d"), (5, passage + " tail one", "en", 5, "e"), (6, "head two " + passage, "de", 6, "f"), (6, "head two " + passage, "de", 6, "f"),
        (7, "Released under the MIT License. Licensed under the Apache License, Version 2.0.", "en", 7, "g"),
        (8, "été für Größe ñandú " * 12, "fr", 8, "h"), (9, "Ä" * 300, None, 9, "i"), (10, "1234 5678", "es", 10, "j"),
    ]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, w bigint, h string")


@pytest.fixture(scope="session")
def empty(odd):
    return odd.limit(0)
