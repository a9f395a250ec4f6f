import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def prose(seed, words=120):
    rng = random.Random(seed)
    parts = ["th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha", "at", "en", "es", "of", "or"]
    out, line = [], []
    for k in range(words):
        line.append("".join(rng.choice(parts) for _ in range(rng.randint(1, 4))))
        if rng.random() < 0.1 or k == words - 1:
            out.append(" ".join(line).capitalize() + rng.choice([".", ".\n"]))
            line = []
    return " ".join(out)


@pytest.fixture(scope="session")
def odd_rows():
    """Nulls in every column, empty and long texts, ties, repeated rows, near copies."""
    base = prose(1)
    rows = [(k, prose(k), "en", f"s{k % 3}", 1) for k in range(30)]
    rows += [(100, base, "en", "s0", 1), (101, base + " extra", "en", "s0", 1), (102, base, None, None, None), (102, base, None, None, None)]
    rows += [(200, None, None, None, None), (201, "", "en", "s1", 0), (202, " \n\t ", "en", "s1", 3), (None, "no id here", None, None, None), (None, None, None, None, None)]
    rows += [(300, prose(7, 6000), "en", "s2", 1), (301, "one", "en", "s2", 3), (302, "é ü <|endoftext|> 漢字", "de", "s2", 5), (303, "a b", "en", "s2", 3)]
    return rows


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    return spark.createDataFrame(odd_rows, SCHEMA)


@pytest.fixture(scope="session")
def odd_wide(odd):
    """The same with columns whose names clash with the operators' own."""
    from pyspark.sql import functions as F

    names = ("m", "row", "key", "found", "size", "hash", "task", "cell", "n_words", "_text", "fp", "copies", "edge", "_source")
    return odd.withColumns({n: F.lit("clash") for n in names})


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)
