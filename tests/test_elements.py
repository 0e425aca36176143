"""Sets within a Jaccard distance of a query meet by rare elements, and no pair is lost."""

import random

import pytest
from pyspark.sql import functions as F

from focal.functions.metrics import get
from focal.operators import blocks, coords, foci, scan
from focal.sources import datasets as D


@pytest.mark.parametrize("most", [0, 1_000_000])
@pytest.mark.parametrize("r", [0.0, 0.3, 0.5, 0.9, 1.0])
def test_sets_meet_by_elements(spark, monkeypatch, most, r):
    monkeypatch.setattr(blocks, "BROADCAST_PAIRS", most)
    rnd = random.Random(7)
    base = [[f"w{rnd.randint(0, 40)}" for _ in range(rnd.randint(1, 12))] for _ in range(12)]
    rows = [(i, [x for x in base[i % 12] if rnd.random() < 0.8] + ["common"] + [f"w{rnd.randint(0, 40)}"] * rnd.randint(0, 2)) for i in range(150)]
    rows += [(160, []), (161, []), (162, None), (180, ["a", None]), (181, [None, "a"]), (182, [None])]
    os = D.ObjectSet(spark.createDataFrame(rows, "oid long, payload array<string>").localCheckpoint(), get("jaccard"))
    q = os.df.where("oid % 10 = 0").select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    c = coords.compute(os, foci.hull(os.where(F.col("oid") < 150), 2), ("payload",))
    want = {tuple(x) for x in scan._all_pairs(os, q).where(F.col("dist") <= r).select("qid", "oid", "dist").collect()}
    for found in (scan.focal_range(c, q, r).rows, scan.plain_range(os, q, r).rows):
        got = [tuple(x) for x in found.select("qid", "oid", "dist").collect()]
        assert len(got) == len(want) and set(got) == want
        text = found._jdf.queryExecution().optimizedPlan().toString()
        assert r == 1.0 or "array_intersect" in text and text.count("Join Inner") == 2  # pairs found by elements, then the queries
