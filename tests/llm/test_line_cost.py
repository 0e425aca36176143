"""What op10 measures and reads: votes of words, ends of texts, one reading of the candidates' documents."""

import numpy as np

from focal.llm import line_dedup
from focal.llm.edits import Lines


def test_sim_hash_counts_votes_of_runs_of_any_length():
    r = np.random.default_rng(5)
    count = np.array([1, 2, 5, 127, 128, 129, 300, 32767, 32768, 40000, 4])
    h = r.integers(0, 2**64, int(count.sum()), np.uint64)
    h[300:] |= np.uint64(0b1010)
    first = np.cumsum(count) - count
    for got, a, n in zip(line_dedup._sim_hash(h, first).tolist(), first.tolist(), count.tolist()):
        for k in range(64):
            assert got >> k & 1 == (int((h[a : a + n] >> np.uint64(k) & np.uint64(1)).sum()) > n // 2)


def test_lines_that_end_alike_or_hold_any_character():
    some = ["", "\0", "a\0", "a\0\0", "a\1", "aa", "ab" * 40, "ab" * 39, "\U0001f600" * 9, "\U0001f600" * 8, "".join(map(chr, range(300))), "".join(map(chr, range(1, 300)))]
    lines, n = Lines(some), len(some)
    a, b = np.divmod(np.arange(n * n), n)
    far = [[max(len(x), len(y))] * n for x in some for y in some]
    for i, x in enumerate(some):
        for j, y in enumerate(some):
            row = list(range(len(y) + 1))
            for p, c in enumerate(x, 1):
                row, up = [p], row
                for q, d in enumerate(y, 1):
                    row.append(min(up[q] + 1, row[-1] + 1, up[q - 1] + (c != d)))
            far[i * n + j] = row[-1]
    for most in (0, 1, 2, 4):
        assert lines.within(a, b, np.full(n * n, most)).tolist() == [x <= most for x in far]


def test_texts_of_candidates_are_fetched_once(spark, monkeypatch):
    calls = []
    fetch = line_dedup._texts
    monkeypatch.setattr(line_dedup, "_texts", lambda *x: calls.append(1) or fetch(*x))
    # a long run: forty lines of two kinds that share their blocks of words, none similar across kinds
    r = np.random.default_rng(1)
    words = ["".join(map(chr, 97 + r.integers(0, 26, 8))) for _ in range(400)]
    base = words[:12]
    rows = [(i, " ".join([*base, *words[20 + 3 * i : 23 + 3 * i]])) for i in range(60)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    line_dedup.removals(line_dedup.identified(frame, "doc_id", "text"))
    assert len(calls) == 1
