"""Pairs measured together have the edit distances that they have one by one; long runs write links, not pairs."""

import random

import numpy as np
import pyarrow as pa
import pytest

from focal.llm import line_dedup
from focal.llm.edits import Lines


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def changed(rnd, text, alphabet, times):
    w = list(text)
    for _ in range(times):
        i = rnd.randrange(len(w) + 1)
        w[i : i + 1] = rnd.choice(["", rnd.choice(alphabet), rnd.choice(alphabet) * 2])
    return "".join(w)


@pytest.mark.parametrize("alphabet", ["ab ", "abcdefgh ", "aé日x𝄞 "])
def test_pairs_within_a_distance(alphabet):
    rnd = random.Random(5)
    texts = ["", "a"] + ["".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 70))) for _ in range(60)]
    texts += [changed(rnd, t, alphabet, rnd.randint(0, 9)) for t in texts]
    a = np.array([*range(62), *(rnd.randrange(len(texts)) for _ in range(150))])
    b = np.array([*range(62, 124), *(rnd.randrange(len(texts)) for _ in range(150))])
    far, lines = np.array([edit(texts[i], texts[j]) for i, j in zip(a, b)]), Lines(texts)
    for most in (0, 1, 4, 12):
        assert (lines.within(a, b, np.full(len(a), most)) == (far <= most)).all()
    less = np.maximum(far - 1, 0)
    assert (lines.within(a, b, less) == (far <= less)).all() and lines.within(a, b, far).all()


def test_long_lines_within_a_distance():
    rnd = random.Random(7)
    one = "".join(rnd.choice("abcdef ") for _ in range(1200))
    texts = [one, changed(rnd, one, "xyz", 60), changed(rnd, one, "xyz", 160), "".join(rnd.choice("abcdef ") for _ in range(1200))]
    a, b, lines = np.array([0, 0, 0]), np.array([1, 2, 3]), Lines(texts)
    far = np.array([edit(one, t) for t in texts[1:]])
    for most in (far, far - 1, np.full(3, 120)):
        assert lines.within(a, b, most).tolist() == (far <= most).tolist()


def test_a_long_run_writes_links_and_not_pairs():
    rnd = random.Random(3)
    base = "".join(rnd.choice("abcdefgh ") for _ in range(100))
    texts = [base[:i] + "z" + base[i + 1 :] for i in range(80)] + ["".join(rnd.choice("ijklmnop ") for _ in range(100)) for _ in range(20)]
    rows = [(8, 0, i, i, 100, t) for i, t in enumerate(texts)]  # one key, each a component of its own
    cols = [pa.array([r[k] for r in rows]) for k in range(6)]
    batch = pa.RecordBatch.from_arrays(cols, names=["key", "sim", "node", "comp", "chars", "line_text"])
    links = [(r["a"], r["b"]) for out in line_dedup._cross([batch]) for r in out.to_pylist()]
    assert len(links) == 79 and {x for link in links for x in link} == set(range(80))
    assert all(10 * edit(texts[x], texts[y]) <= 100 for x, y in links)
