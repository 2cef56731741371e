import random

import pytest

FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def odd_texts():
    rng = random.Random(5)
    words = ["alpha", "Beta", "γάμμα", "the", "of", "x1", "naïve", "two"]
    prose = lambda n: " ".join(rng.choice(words) + str(rng.randrange(50)) for _ in range(n))
    long, passage = prose(20_000), prose(60)
    return [None, "", " \t\n ", "one", "one two", "one two three", passage, passage, f"{prose(30)} {passage} {prose(30)}", f"{passage}\n{passage}",
            long, long + " end", "a " * 3000, "\n".join(["same line here"] * 40), " nbsp em\x1fsep", prose(80).upper(), "x" * 50_000, f"Released under the MIT License. {prose(60)} cc by-nc 4.0"]


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, repeated rows, ties, very long texts and columns whose names clash with working ones."""
    rows = [(i, t, "en", f"src{i % 3}", len(t or ""), i, "w", 1) for i, t in enumerate(odd_texts())]
    rows += [(None, "lone text without an id", None, None, None, None, None, None), (3, "one", "en", "src0", 3, 3, "w", 1), (6, odd_texts()[6], None, None, 1, 6, "w", 1)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, size long, words string, _cell int")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.filter("false")
