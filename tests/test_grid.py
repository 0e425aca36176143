"""Scans of vectors of few dimensions: cells of the vectors' own coordinates, payloads at hand instead of joined."""

import math
import random

import pytest
from pyspark.sql import functions as F

from focal.functions.metrics import get
from focal.operators import blocks, coords, foci, scan
from focal.plans import queries
from focal.sources import datasets as D


@pytest.mark.parametrize("metric", ["l1", "l2", "l3"])
@pytest.mark.parametrize("few", [0, 1000])
def test_cells_of_attributes_lose_no_pair(spark, monkeypatch, metric, few):
    monkeypatch.setattr(blocks, "BROADCAST_CELLS", few)
    rnd = random.Random(4)
    rows = [(i, [rnd.choice((0.0, 0.1, 0.2, 0.9, -0.4)), rnd.random(), round(rnd.random() * 50) / 50, rnd.gauss(0, 0.3), 0.001 * rnd.random()]) for i in range(400)]
    rows += [(400 + i, [0.1, 0.5, 0.5, 0.1, 0.0]) for i in range(4)] + [(410, [0.1, None, 0.5, 0.1, 0.0]), (411, [0.1, 0.5, 0.5]), (412, None), (420, [0.0, 0.5, 0.5, 0.1, 0.0])]
    os = D.inline(spark, rows, metric, 5)
    q = os.df.where("oid % 20 = 0").select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    c = coords.compute(os, foci.hull(os.where(F.col("oid") < 400), 3), ("payload",))
    found = scan.focal_range(c, q, 0.1).rows
    want = {(r["qid"], r["oid"]) for r in scan._all_pairs(os, q).where("dist <= 0.1").collect()}
    got = [(r["qid"], r["oid"]) for r in found.collect()]
    assert len(q.collect()) < len(want) and len(got) == len(want) and set(got) == want
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Join Inner") == 1


def test_no_axis_is_long_enough_or_finite(spark):
    rows = [(i, [float(i % 3), math.inf if i == 5 else math.nan if i == 6 else 1.0]) for i in range(40)]
    os = D.inline(spark, rows, "l2", 2)
    q = os.df.where("oid % 20 = 0").select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    found = scan.plain_range(os, q, 1.0).rows
    assert {(r["qid"], r["oid"]) for r in found.collect()} == {(a, b) for a in (0, 20) for b in range(40) if b not in (5, 6) and abs(a % 3 - b % 3) <= 1}


@pytest.mark.parametrize("name", ["insert_then_query", "rebase_then_query"])
def test_items_are_not_joined_with_their_coordinates(spark, name):
    found = queries.queries()[name](spark, "/root/testdata/sf0.001")
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 1 and "cell4" in plan
