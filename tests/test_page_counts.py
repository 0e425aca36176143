import random
from dataclasses import replace

import pytest
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from focal.operators import box_index, coords, costs, foci, page_counts
from focal.sources import datasets as D
from focal.sources.store import saved


def _objects(spark, n=700, none=()):
    rnd = random.Random(5)
    rows = [(i, None if i in none else [rnd.choice([0.0, 0.5, 1.0]), rnd.random(), rnd.random()]) for i in range(n)]
    os = D.inline(spark, rows, "l2", 3)
    return D.ObjectSet(saved(os.df), os.metric, 3)


def _index(os, cap=32):
    return box_index.build(coords.compute(os, foci.hull(os, 4), ("payload",)), cap=cap)


def _by_pairs(search, page_of):
    joined = search.refined.join(page_of.select("oid", "page"), "oid").groupBy("qid").agg(F.count_distinct("page").alias("object_pages"))
    return sorted(map(tuple, joined.collect()))


@pytest.mark.parametrize("order", ["leaf", "arrival"])
@pytest.mark.parametrize("size", [12, 32, 50])
def test_pages_are_counted_without_a_row_for_every_candidate(spark, monkeypatch, order, size):
    os = _objects(spark, none=(3, 200))
    index = _index(os)
    asked = D.asked(os, of=9)
    twice = asked.unionByName(asked.limit(5).withColumn("q", F.transform("q", lambda x: x / 2)))
    search = index.range(twice, 0.3)
    page_of = index.pages(order, size)
    want = _by_pairs(search, page_of)
    assert len(want) > 50 and max(n for _, n in want) > 5
    for rows, block, marks in ((page_counts.ROWS, page_counts.BLOCK, page_counts.MARKS), (130, 16, 200)):
        for name, value in (("ROWS", rows), ("BLOCK", block), ("MARKS", marks)):
            monkeypatch.setattr(page_counts, name, value)
        found = costs.pages(replace(search, refined=None), page_of)
        assert sorted(map(tuple, found.collect())) == want


def test_stored_pages_are_counted_and_those_of_other_foci_are_joined(spark):
    os = _objects(spark)
    index, queries = _index(os), D.asked(os, of=9)
    search = index.range(queries, 0.3)
    stored = saved(index.pages("arrival", 20))
    want = _by_pairs(search, stored)
    assert sorted(map(tuple, costs.pages(replace(search, refined=None), stored).collect())) == want
    other = box_index.build(coords.compute(os, foci.random(os, 4), ("payload",)), cap=32).pages("arrival", 20)
    assert page_counts.counts(search, other) is None
    assert sorted(map(tuple, costs.pages(search, other).collect())) == want
    assert costs.pages(index.range(queries.where("qid < 0"), 0.3), stored).count() == 0


def test_pages_are_global_ranks(spark):
    os = _objects(spark)
    index = _index(os)
    for order, keys in (("leaf", ("leaf", "oid")), ("arrival", ("oid",))):
        rank = F.row_number().over(Window.orderBy(*keys)) - 1
        want = {r["oid"]: r["n"] // 20 for r in index.entries.withColumn("n", rank).collect()}
        assert {r["oid"]: r["page"] for r in index.pages(order, 20).collect()} == want
    assert index.entries.groupBy("leaf").count().where("count > 32").isEmpty()


def test_foci_of_stored_vectors_keep_no_copy_of_the_objects(spark, monkeypatch):
    os = _objects(spark)
    kept = D.ObjectSet(os.df.distinct(), os.metric, 3)  # computed, not read: kept between the rounds
    want = {score: foci.hull(kept, 5, score=score) for score in ("edge", "maxmin")}
    monkeypatch.setattr(DataFrame, "persist", lambda *_: pytest.fail("a copy of all objects"))
    for score, base in want.items():
        assert foci.hull(os, 5, score=score) == base
    same = D.ObjectSet(saved(os.df.withColumn("payload", F.array(*(F.lit(1.0),) * 3))), os.metric, 3)
    assert foci.hull(same, 3).degenerate
