import random

import pytest

TEXTS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def words():
    rng = random.Random(5)
    return ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(2, 8))) for _ in range(400)]


@pytest.fixture(scope="session")
def odd_rows(words):
    """Documents with nulls in every column, empty, very long and repeated texts, ties, and copies."""
    rng = random.Random(6)
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    base = prose(120)
    near = base.split()
    near[60] = "changed"
    rows = [(1, base), (2, base), (3, " ".join(near)), (4, None), (5, ""), (6, "   \n\t"), (7, prose(30_000)), (8, "x" * 50_000), (9, "é À 漢字 \u0000 😀 <|endoftext|> \x1c"), (10, "a.b@mail1.example.com 4111111111111111 +1 (017) 555-7713 10.0.0.1 2001-02-03"), (10, "same id"), (11, base), (11, base), (None, "no id here at all"), (None, None)]
    rows += [(20 + i, prose(rng.randint(1, 200))) for i in range(40)]
    return [(i, t, "en" if k % 3 else None, None if k % 5 else "src", len(t) if t else None) for k, (i, t) in enumerate(rows)]


@pytest.fixture(scope="session")
def odd_docs(spark, odd_rows):
    return spark.createDataFrame(odd_rows, TEXTS)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], TEXTS)
