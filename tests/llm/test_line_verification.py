"""Every candidate pair of lines that reaches the edit similarity is linked, whatever its length and its words."""

import random
import string

from focal.llm import line_dedup


def _middle(w, rnd):
    k = len(w) // 2
    return w[:k] + rnd.choice("qxz") + w[k + 1 :]


def _ends(w, rnd):
    return rnd.choice("qxz") + w[1:-1] + rnd.choice("qxz")


def test_candidates_are_decided_by_the_edit_distance_alone(spark):
    rnd = random.Random(4)
    word = lambda n: "".join(rnd.choice("abcdefghijklmnop") for _ in range(n))
    cases = []
    for size, count, change, alike in ((11, 10, _middle, True), (24, 10, _ends, True), (30, 45, _ends, True), (30, 120, _ends, True), (12, 10, _ends, False), (14, 90, _ends, False)):
        line = [word(size) for _ in range(count)]
        cases.append((" ".join(line), " ".join(change(w, rnd) for w in line), alike))
    texts = [t for x, y, _ in cases for t in (x, y)]
    assert max(map(len, texts)) > 3 * line_dedup.LONG and all(c in string.ascii_lowercase + " " for t in texts for c in t)
    rows = line_dedup.identified(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "doc_id", "text")
    nodes = rows.selectExpr("id as node", "struct(id as doc_id, rid, 0 as line) as first")
    pairs = spark.createDataFrame([(2 * i, 2 * i + 1) for i in range(len(cases))], "a long, b long")
    found = {r["a"] // 2 for r in line_dedup._verified(pairs, nodes, rows).collect()}
    assert found == {i for i, (_, _, alike) in enumerate(cases) if alike}
