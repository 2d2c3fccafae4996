import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, salt int, rank long"


@pytest.fixture
def docs(spark):
    """Nulls, empty and long texts, copies, repeated rows, and columns whose names the operators use themselves."""
    r = random.Random(3)
    words = [f"w{i}" for i in range(300)]
    long = " ".join(r.choice(words) for _ in range(6000))
    rows = [(i, " ".join(r.choice(words) for _ in range(r.randint(1, 60))), "en", f"s{i % 4}", 0, "x", 1, 2) for i in range(60)]
    rows += [(100, None, None, None, None, None, None, None), (101, "", "en", "s0", 0, "", 0, 0), (102, "  \n\t ", "en", "s1", 4, "", 0, 0), (103, long, "en", "s1", 0, "", 0, 0)]
    rows += [(200 + i, "the same text of some words here", "en", "s2", 0, "", 0, 0) for i in range(30)]
    rows += [(300, "repeated row of words", "de", None, 0, "", 0, 0)] * 3
    rows += [(None, "a text without id", "en", "s3", 0, "", 0, 0)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
