"""Range search in blocks: right rows on every path, no row per candidate, nothing of a batch's size on the driver."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from focal.functions.metrics import get
from focal.operators import blocks, box_index, coords, foci, metric_tree, scan, sorted_index
from focal.sources import datasets as D

R = 1.5


@pytest.fixture(scope="module")
def vectors(spark):
    rnd = random.Random(8)
    at = [[rnd.gauss(0, 1) for _ in range(40)] for _ in range(6)]
    rows = [(i, [x + rnd.gauss(0, 0.18) for x in at[i % 6]]) for i in range(240)] + [(240 + i, list(at[0])) for i in range(3)]
    stored = spark.createDataFrame(rows, "oid long, payload array<double>").localCheckpoint()
    os = D.ObjectSet(stored, get("l2"), 40)
    x = np.array([p for _, p in rows])
    q = os.df.where("oid % 20 = 0").select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    d = {i: np.sqrt(((x - x[i]) ** 2).sum(1)) for i in range(0, len(rows), 20)}
    want = {(i, j) for i in d for j in np.flatnonzero(d[i] <= R).tolist()}
    assert len(d) < len(want) < len(d) * 41
    return os, q, want, d


def plan(frame):
    return frame._jdf.queryExecution().toString()


def answers(rows):
    return {(r["qid"], r["oid"]) for r in rows.collect()}


def test_vectors_of_many_dimensions_meet_in_blocks(vectors):
    os, q, want, d = vectors
    c = coords.compute(os, foci.hull(os, 3)).stored()
    index, raw, tree = sorted_index.build(c), box_index.build_raw(os, cap=32), metric_tree.build(os, cap=32, fanout=4)
    searches = [scan.plain_range(os, q, R), scan.focal_range(c, q, R), *(index.range(q, R, mode) for mode in ("intersect", "residual"))]
    searches += [box_index.build(c, cap=32).range(q, R), box_index.build(c, cap=32, order="zorder").range(q, R), raw.range(q, R), tree.range(q, R), tree.with_foci(c).range(q, R), metric_tree.FocalAccess(raw, c).range(q, R)]
    for s in searches:
        assert "MapInArrow" in plan(s.rows)
        assert answers(s.rows) == want
    assert all(abs(r["dist"] - d[r["qid"]][r["oid"]]) < 1e-9 for r in searches[0].rows.collect())


def test_nearest_vectors_of_many_dimensions(vectors):
    os, q, _, d = vectors
    want = {(i, k + 1, j) for i in d for k, j in enumerate(sorted(range(len(d[i])), key=lambda j: (d[i][j], j))[:5])}
    c = coords.compute(os, foci.hull(os, 3)).stored()
    tree = metric_tree.build(os, cap=32, fanout=4)
    for s in (tree.knn(q, 5), tree.with_foci(c).knn(q, 5), box_index.build(c, cap=32).knn(q, 5)):
        assert {(r["qid"], r["rank"], r["oid"]) for r in s.rows.collect()} == want


@pytest.fixture(scope="module")
def words(spark):
    rnd = random.Random(3)
    return D.inline(spark, list(enumerate(sorted({"".join(rnd.choice("abc") for _ in range(rnd.randint(2, 8))) for _ in range(200)}))), "edit")


def test_only_queries_are_broadcast(words):
    """A batch's frontier has a row per query and leaf: no hint sends it to the driver."""
    q = D.centers(words, 9)
    c = coords.compute(words, foci.hull(words, 3)).stored()
    want = answers(scan._all_pairs(words, q).where("dist <= 2"))
    box, tree = box_index.build(c, cap=16), metric_tree.build(words, cap=16, fanout=4)
    for s, most in ((box.range(q, 2.0), 2), (tree.range(q, 2.0), 1), (tree.with_foci(c).range(q, 2.0), 1), (scan.focal_range(c, q, 2.0), 1)):
        assert s.rows._jdf.queryExecution().analyzed().toString().count("strategy=broadcast") <= most
        assert answers(s.rows) == want


def test_focal_scan_moves_no_row_per_candidate(words):
    q = D.centers(words, 9)
    rows = scan.focal_range(coords.compute(words, foci.hull(words, 3)).stored(), q, 2.0).rows
    text = rows._jdf.queryExecution().optimizedPlan().toString()
    assert text.count("Join Inner") == 2  # coordinates with words, and these with the queries: none on (query, word) pairs
    assert "levenshtein" in text


def test_items_meet_by_cells_of_their_coordinates(spark):
    rnd = random.Random(2)
    rows = [(i, [rnd.random() for _ in range(4)]) for i in range(800)] + [(800 + i, [0.5] * 4) for i in range(4)]
    os = D.inline(spark, rows, "l2", 4)
    q = os.df.where("oid % 20 = 0").select(F.col("oid").alias("qid"), F.col("payload").alias("q"))
    c = coords.compute(os, foci.hull(os, 3)).stored()
    s = scan.focal_range(c, q, 0.1)
    assert "cell1" in plan(s.rows)
    assert answers(s.rows) == answers(scan._all_pairs(os, q).where("dist <= 0.1"))
    assert blocks._by_cells(c.df, coords.of_query(os, c.base, scan.with_radius(q, 5.0)), 5.0, 3, F.lit(True)) is None


def test_nearest_words_are_counted_not_sorted(words):
    q = D.centers(words, 9)
    s = scan.plain_knn(words, q, 4)
    assert {tuple(r) for r in s.rows.select("qid", "rank", "oid").collect()} == {tuple(r) for r in scan.ranked(scan._all_pairs(words, q), 4).select("qid", "rank", "oid").collect()}
    assert s.rows._jdf.queryExecution().optimizedPlan().toString().count("levenshtein") >= 2  # the bound comes before the distance
    assert scan.plain_knn(words, q, 10_000).rows.count() == 9 * words.df.count()
