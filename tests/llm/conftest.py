"""Fixtures of the training-data operators' tests (the session comes from tests/conftest.py)."""

import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node long, chunk string, text_ string"
WORDS = [a + b for a in ("ba", "ke", "li", "mo", "nu", "pra", "sto", "tri") for b in ("n", "r", "sal", "tek", "vim", "do", "gle")]


def sentence(rnd, n):
    return " ".join(rnd.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="session")
def texts():
    """Copies, near copies, shared passages, nulls, empties, blanks, one long text."""
    rnd = random.Random(11)
    shared = sentence(rnd, 30)
    rows = []
    for i in range(60):
        rows.append(sentence(rnd, rnd.randint(1, 90)) if i % 7 else sentence(rnd, 20) + "\n" + shared + "\n" + sentence(rnd, 15))
    base = sentence(rnd, 120)
    for i in range(12):  # near copies of each other
        w = base.split()
        w[(i * 9) % 120] = f"x{i}"
        rows.append(" ".join(w))
    rows += [rows[3], rows[3].upper(), base, None, "", " \n\t ", "one", "one two", sentence(rnd, 4000), "é ü\x0b日本 😀", "one two"]
    return rows


@pytest.fixture(scope="session")
def docs(spark, texts):
    rows = [(i, t, ["en", "fr", None][i % 3], ["a", "b", "a", None][i % 4], None if t is None else len(t), i, "x", "y") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)
