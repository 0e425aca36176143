"""What a Python worker holds at once, and what stays the same where texts are taken apart in parts."""

import tracemalloc

import numpy as np
import pyarrow as pa

from focal.llm import line_dedup, ngram_join
from focal.llm import vectext as V


def texts(n: int, lines: int) -> pa.Array:
    r = np.random.default_rng(3)
    words = np.array(["".join(map(chr, 97 + r.integers(0, 26, k))) for k in r.integers(2, 10, 4000)])
    return pa.array(["\n".join(" ".join(words[r.integers(0, 4000, 40)]) for _ in range(lines)) for _ in range(n)])


def peak(f) -> float:
    tracemalloc.start()
    try:
        f()
        return tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def test_shingles_of_four_megabytes():
    raw, offsets = V.text_bytes(texts(1200, 13))
    assert 3_000_000 < len(raw) < 5_000_000
    assert peak(lambda: ngram_join.shingles(raw, offsets, 5)) < 40
    one = [s for i in range(len(offsets) - 1) for s in ngram_join.shingles(raw[offsets[i] : offsets[i + 1]], np.array([0, offsets[i + 1] - offsets[i]]), 5)]
    assert all((x == y).all() for x, y in zip(ngram_join.shingles(raw, offsets, 5), one, strict=True))


def test_lines_of_four_megabytes():
    some = texts(1200, 13)
    ids = pa.array(np.arange(len(some)))
    batch = pa.RecordBatch.from_arrays([ids, ids, some], names=["id", "rid", "text"])
    assert peak(lambda: [None for _ in line_dedup._lines(iter([batch]))]) < 60
