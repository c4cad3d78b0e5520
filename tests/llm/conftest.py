import pytest

#: Texts with every odd case: null, empty, blank, one word, copies, long, odd white space, no letters.
LONG = " ".join(f"w{k % 977}" for k in range(30_000))
TEXTS = [
    (1, "The quick brown fox jumps over the lazy dog near the river bank on a sunny day in may with friends and more words here today", "en", "a"),
    (2, "The quick brown fox jumps over the lazy dog near the river bank on a sunny day in may with friends and more words here today", "en", "a"),
    (3, None, "en", "a"), (4, "", None, "b"), (5, " \t\n ", "fr", None), (6, "un", "fr", "b"), (7, "12345 !!! ###", "en", "b"),
    (8, LONG, "de", "c"), (9, "a\x0bb\x0cc\rd e", "de", "c"), (None, "no id at all but some words that make a text", "en", None),
    (1, "The quick brown fox jumps over the lazy dog near the river bank on a sunny day in may with friends and more words here today", "en", "a"),
    (10, "Der schnelle braune Fuchs springt über den faulen Hund am Ufer des Flusses an einem sonnigen Tag im Mai mit Freunden", "de", "c"),
    (9, "another text under an id that stands twice, with words of its own", "en", "b"),
    (11, "Le renard brun rapide saute par-dessus le chien paresseux près de la rivière un jour ensoleillé de mai avec des amis", "fr", None),
]
SCHEMA = "doc_id bigint, text string, lang string, source string"


@pytest.fixture(scope="session")
def odd(spark):
    """Odd documents with extra columns whose names clash with internal ones."""
    return spark.createDataFrame([(*r, 5, 7, "x", 1) for r in TEXTS], SCHEMA + ", size int, bucket int, told string, _k int")


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
