"""Edit distances of blocks: right on every number of machine words, no join of texts by a few large cells."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from focal.functions.metrics import get
from focal.operators import blocks, coords, edit_blocks, foci, scan
from focal.plans import queries
from focal.sources import datasets as D


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_distances_over_several_machine_words():
    rnd = random.Random(3)
    word = lambda sizes: "".join(rnd.choice("abcé漢😀") for _ in range(rnd.choice(sizes)))
    texts = [word((0, 1, 3, 15, 16, 17, 31, 32, 33, 63, 64, 65, 128, 129)) for _ in range(40)] + ["zz", "x" * 40]
    asked = [word((0, 1, 4, 16, 17, 32, 33, 64, 65, 127, 128, 129, 200)) for _ in range(30)]
    r = np.array([rnd.choice((0, 3, 50, 400)) for _ in asked], float)
    want = {(i, j): edits(t, q) for i, t in enumerate(texts) for j, q in enumerate(asked) if edits(t, q) <= r[j]}
    got = [(i, j, d) for part in edit_blocks.near(texts, asked, r) for i, j, d in zip(*(x.tolist() for x in part))]
    assert len(got) == len(want) and {(i, j): d for i, j, d in got} == want


@pytest.mark.parametrize("kind", ["string", "long"])
def test_words_are_scanned_in_blocks(spark, monkeypatch, kind):
    monkeypatch.setattr(blocks, "FEW_PAIRS", 0)
    rnd = random.Random(5)
    texts = list({"".join(rnd.choice("abcd") for _ in range(rnd.randint(0, 24))) for _ in range(150)}) + ["ab" * 140, "ab" * 140 + "c", "b" + "ab" * 127]
    rows = [(t if kind == "string" else i, t) for i, t in enumerate(texts)] + [("none" if kind == "string" else -1, None)]
    os = D.ObjectSet(spark.createDataFrame(rows, f"oid {kind}, payload string").localCheckpoint(), get("edit"))
    q = os.df.where(F.pmod(F.length("payload"), F.lit(5)) == 0).select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    # words of up to 24 characters made their axis long enough for cells, of which one or two held nearly all of them
    c = coords.compute(os, foci.hull(os, 3)).stored()
    want = {(rows[i][0], rows[j][0], edits(x, y)) for i, x in enumerate(texts) if len(x) % 5 == 0 for j, y in enumerate(texts) if abs(len(x) - len(y)) <= 3 and edits(x, y) <= 3}
    for found in (scan.focal_range(c, q, 3.0), scan.plain_range(os, q, 3.0)):
        assert {tuple(r) for r in found.rows.select("qid", "oid", "dist").collect()} == want
        plan = found.rows._jdf.queryExecution().toString()
        assert "MapInArrow" in plan and "cell1" not in plan


def test_urls_with_a_wide_radius_are_measured_in_blocks(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(blocks, "FEW_PAIRS", 0)
    rnd = random.Random(6)
    urls = [(i, "https://" + "".join(rnd.choice("abcdef-/") for _ in range(rnd.randint(20, 70)))) for i in range(120)] + [(120, None)]
    spark.createDataFrame(urls, "page_id long, url string").coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    found = queries.queries()["range_url"](spark, str(tmp_path))
    assert "MapInArrow" in found._jdf.queryExecution().toString()
    want = {(a, b, float(edits(x, y))) for a, x in urls if x and a % 50 == 0 for b, y in urls if y and edits(x, y) <= 25}
    assert 0 < len(want) < 3 * 120 and {tuple(r) for r in found.collect()} == want
