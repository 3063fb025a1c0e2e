import random

import pytest

WORDS = "the of and stone river light bird house ship green under over long way time cold fire deep salt wind".split()


def text(rng: random.Random, n: int) -> str:
    return " ".join(rng.choice(WORDS) + str(rng.randrange(60)) for _ in range(n))


@pytest.fixture(scope="session")
def odd_docs():
    """Documents with nulls, empties, ties, repeats, near copies, shared passages, odd characters and a long text."""
    rng = random.Random(4)
    base = text(rng, 120)
    passage = text(rng, 30)
    near = base.split()
    near[60] = "changed"
    rows = [
        (1, base), (2, base), (3, " ".join(near)), (4, None), (5, ""), (6, "  \n\t "), (7, "one two"), (8, "Ünïcödé ſtraße 漢字 😀 text with spaces inside"),
        (9, text(rng, 50) + "\n" + passage), (10, passage + " " + text(rng, 40)), (11, "a" * 300), (12, "a" * 260), (13, "same line\n" * 30), (14, text(rng, 4000)),
        (15, "x y z " * 60), (16, text(rng, 80)), (16, None), (17, text(rng, 9)), (None, base), (18, "� bad \x00 zero"), (7, "one two"),
    ]
    return rows


@pytest.fixture(scope="session")
def docs(spark, odd_docs):
    """The documents with further columns whose names clash with what operators add."""
    rows = [(i, t, "en", "src", None if t is None else len(t), i, "x") for i, t in odd_docs]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, row long, spans string")


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long, row long, spans string")
