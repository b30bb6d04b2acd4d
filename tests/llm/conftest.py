import pytest

WORDS = "the of and to in a is that for it on was as with be by at this from or have an they which one you were all her she there would their we him been has when who will no more if out so said what up its about into than them can only other new some could time these two may then do first any my now such like our over man me even most made after also did many before must through back years where much your way well down should because each just those people".split()


def text(seed, n):
    import random

    rng = random.Random(seed)
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "", ".", ","]) for _ in range(n))


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in any column, empty and very long texts, repeated rows, a clashing extra column."""
    long_text = text(99, 30_000)
    rows = [
        (1, text(1, 50) + "\nA shared line of words here", "en", "a", 10, "x"),
        (2, text(2, 40) + "\n  a SHARED line of words here ", "en", "a", 10, "x"),
        (2, text(2, 40) + "\n  a SHARED line of words here ", "en", "a", 10, "x"),
        (3, None, "en", "a", None, None),
        (4, "", None, None, 0, "x"),
        (5, "12 34 !!", "de", "b", 8, "x"),
        (6, long_text, "en", "b", 100, "x"),
        (7, long_text + " tail", "en", "b", 100, "x"),
        (None, text(1, 50) + "\nA shared line of words here", "en", "b", 10, "x"),
        (8, "éñ ß \x1c odd <|endoftext|> Ab́c  \n\n", "fr", "c", 5, "x"),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, drops string")


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
