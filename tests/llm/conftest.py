import pytest

from graphschema.llm.common import new_folder

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(seed: int, n: int) -> str:
    import random

    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + str(r.randint(0, 60)) for _ in range(n))


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and extra columns whose names clash with inner ones."""
    base = prose(1, 300)
    near = " ".join(base.split(" ")[:150] + ["changed"] + base.split(" ")[151:])
    rows = [
        (1, base, "en", "a", 10, "x", 1, "q"),
        (2, base, "en", "a", 10, "x", 1, "q"),
        (2, base, "en", "a", 10, "x", 1, "q"),
        (3, near, "en", None, None, "x", 1, "q"),
        (4, "", "de", "b", 0, None, None, None),
        (5, None, None, "b", None, "x", 2, "q"),
        (None, "some words here and there", "en", "b", 5, "x", 2, "q"),
        (6, " \t\n\x0b\x0c\r ", "en", "\U0001f600", 3, "x", 2, "q"),
        (7, "one", "en", "", 3, "x", 2, "q"),
        (8, prose(8, 6000), "en", "b", 3, "x", 2, "q"),
        (9, "x" * 50_000, "en", "b", 3, "x", 2, "q"),
        (10, "first line of words\nsecond line of words\n\nfirst line of words\nthird one", "en", "b", 3, "x", 2, "q"),
        (11, "première ligne é è ü   <|endoftext|> 's don't", "fr", "c", 3, "x", 2, "q"),
    ]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, h string, pos int, sequence string")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.limit(0)


@pytest.fixture
def folder(spark):
    return new_folder(spark, "test")
