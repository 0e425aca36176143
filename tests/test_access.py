"""All access methods equal brute force, on sets with ties, copies and edge cases."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from focal.functions.metrics import get
from focal.operators import box_index, coords, costs, dimension, foci, metric_tree, scan, sorted_index
from focal.sources import datasets as D


def brute(points, queries, d, r=None, k=None):
    out = set()
    for qid, q in queries:
        near = sorted((d(p, q), o) for o, p in points)
        if r is not None:
            out |= {(qid, o) for x, o in near if x <= r}
        else:
            out |= {(qid, i + 1, o) for i, (_, o) in enumerate(near[:k])}
    return out


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def l1(a, b):
    return sum(abs(x - y) for x, y in zip(a, b))


@pytest.fixture(scope="module")
def sets(spark):
    rnd = random.Random(5)
    words = sorted({"".join(rnd.choice("abcd") for _ in range(rnd.randint(2, 7))) for _ in range(150)})
    grid = [[float(i), float(j), float((i * j) % 3)] for i in range(8) for j in range(8)] + [[2.0, 2.0, 1.0]] * 4
    return {
        "words": (D.inline(spark, list(enumerate(words)), "edit"), list(enumerate(words)), edit, (0, 2)),
        "grid": (D.inline(spark, list(enumerate(grid)), "l1", 3), list(enumerate(grid)), l1, (1.0, 30.0)),
    }


@pytest.mark.parametrize("name", ["words", "grid"])
def test_range_methods(spark, sets, name):
    os, points, d, radii = sets[name]
    q = D.centers(os, 6)
    asked = [(r["qid"], r["q"]) for r in q.collect()]
    c = coords.compute(os, foci.hull(os, 3)).stored()
    box, tree, index = box_index.build(c, cap=16), metric_tree.build(os, cap=16, fanout=4), sorted_index.build(c)
    zbox, far = box_index.build(c, cap=16, order="zorder"), metric_tree.build(os, cap=16, fanout=4, split="far")
    both = tree.with_foci(c)
    for r in radii:
        want = brute(points, asked, d, r=r)
        found = {"plain": scan.plain_range(os, q, r), "focal": scan.focal_range(c, q, r), "box": box.range(q, r), "z": zbox.range(q, r), "tree": tree.range(q, r), "far": far.range(q, r), "focaltree": both.range(q, r)}
        found |= {f"sorted_{m}": index.range(q, r, m) for m in ("count", "semi", "residual", "intersect")}
        found["wrapped"] = metric_tree.FocalAccess(index, c).range(q, r)
        if name == "grid":
            found["raw"] = box_index.build_raw(os, cap=16).range(q, r)
        for method, search in found.items():
            got = [(x["qid"], x["oid"]) for x in search.rows.collect()]
            assert len(got) == len(set(got)) and set(got) == want, (method, r)
        counts = {m: dict(costs.distances(found[m], q).collect()) for m in ("plain", "focal", "box", "tree")}
        assert set(counts["plain"].values()) == {len(points)}
        assert counts["focal"] == counts["box"]


@pytest.mark.parametrize("name", ["words", "grid"])
def test_knn_methods(spark, sets, name):
    os, points, d, _ = sets[name]
    q = D.centers(os, 5)
    asked = [(r["qid"], r["q"]) for r in q.collect()]
    c = coords.compute(os, foci.hull(os, 3)).stored()
    box, tree, index = box_index.build(c, cap=16), metric_tree.build(os, cap=16, fanout=4), sorted_index.build(c)
    fit = dimension.pairs(os, 80)
    for k in (4, 500) if name == "grid" else (4,):
        want = brute(points, asked, d, k=k)
        found = {"plain": scan.plain_knn(os, q, k), "focal": scan.focal_knn(c, q, k), "box": box.knn(q, k), "tree": tree.knn(q, k), "focaltree": tree.with_foci(c).knn(q, k)}
        if k == 4:
            found |= {"sorted": index.knn(q, k, fit, len(points)), "box_radius": box.knn(q, k, "radius", fit, len(points))}
        for method, search in found.items():
            assert {(x["qid"], x["rank"], x["oid"]) for x in search.rows.collect()} == want, (method, k)
    assert scan.plain_knn(os, q, 0).rows.count() == 0


def test_box_neighbour_bound_is_unsafe_on_coordinates(spark):
    """Coordinates closer than the true distance: an upper bound taken from them would lose neighbours."""
    os = D.inline(spark, [(0, [0.0, 0.0]), (1, [1.0, 5.0]), (2, [1.0, -5.0]), (3, [2.5, 5.0])], "l2", 2)
    base = foci.FociBase([0], [[0.0, 0.0]], "l2", 2)
    got = coords.compute(os, base).df.where("oid in (1, 2)").collect()
    assert got[0]["c1"] == pytest.approx(got[1]["c1"]) and math.dist([1, 5], [1, -5]) == 10


def test_updates(spark, sets):
    os, points, d, _ = sets["grid"]
    q = D.centers(os, 4)
    asked = [(r["qid"], r["q"]) for r in q.collect()]
    lower, upper = os.where(F.col("oid") % 2 == 0), os.where(F.col("oid") % 2 == 1)
    c = coords.compute(lower, foci.hull(lower, 3))
    grown = coords.insert(c, upper)
    assert {(x["qid"], x["oid"]) for x in scan.focal_range(grown, q, 2.0).rows.collect()} == brute(points, asked, d, r=2.0)
    gone = spark.createDataFrame([(c.base.oids[0],), (7,)], "oid long")  # a focus is deleted too
    less = coords.delete(grown, gone)
    left = [(o, p) for o, p in points if o not in (c.base.oids[0], 7)]
    assert {(x["qid"], x["oid"]) for x in scan.focal_range(less, q, 2.0).rows.collect()} == brute(left, asked, d, r=2.0)
    index = box_index.build(c, cap=8).insert(upper)
    assert index.delta_share() == pytest.approx(0.5)
    for one in (index, index.compact()):
        assert {(x["qid"], x["oid"]) for x in one.range(q, 2.0).rows.collect()} == brute(points, asked, d, r=2.0)
    moved = coords.rebase(grown, foci.random(os, 2))
    assert {(x["qid"], x["oid"]) for x in scan.focal_range(moved, q, 1.0).rows.collect()} == brute(points, asked, d, r=1.0)
    assert index.reorder_objects().count() == len(points) and box_index.build(c, cap=4).levels().where("level = 0").count() > 1


def test_empty_and_single(spark):
    for rows in ([], [(1, [1.0, 1.0])]):
        os = D.inline(spark, rows, "l2", 2)
        q = spark.createDataFrame([(9, [1.0, 1.0])], "qid long, q array<double>")
        base = foci.hull(os, 3)
        assert base.degenerate
        if rows:
            c = coords.compute(os, base)
            assert scan.focal_range(c, q, 0.5).rows.count() == 1 and scan.focal_knn(c, q, 3).rows.count() == 1
        assert scan.plain_range(os, q, 0.5).rows.count() == len(rows)


def test_sequential_trace_and_measures(spark, sets):
    os, points, d, _ = sets["words"]
    q = D.centers(os, 3)
    c = coords.compute(os, foci.hull(os, 3)).stored()
    plain = dict(scan.sequential_knn_trace(os, None, q, 3).collect())
    focal = dict(scan.sequential_knn_trace(os, c, q, 3).collect())
    assert set(plain.values()) == {len(points)} and all(focal[x] <= plain[x] + 3 for x in plain)
    search = scan.focal_range(c, q, 2.0)
    exact = scan.plain_range(os, q, 2.0)
    assert costs.audit("focal", search.rows, exact.rows).first()[1:] == (0, 0)
    alarms = costs.false_alarms(search, q).collect()
    assert all(a["false_alarms"] >= 0 for a in alarms)
    sizes = {m: n for m, n in coords.shrinkage(c, q, 2.0).groupBy("m").agg(F.sum("candidates")).collect()}
    assert sizes[1] >= sizes[2] >= sizes[3]
    one = coords.single_query(c, q.first()["q"], 2.0)
    assert {r["oid"] for r in one.collect()} == {r["oid"] for r in exact.rows.where(F.col("qid") == q.first()["qid"]).collect()}


def test_plans(spark, sets):
    os, *_ = sets["grid"]
    c = coords.compute(os, foci.hull(os, 2))
    plan = c.df._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan
    stored = c.stored()
    scan_plan = coords.single_query(stored, [2.0, 2.0, 1.0], 1.0)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(c1" in scan_plan
    q = D.centers(os, 3)
    knn = scan.plain_knn(os, q, 2).rows._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in knn
    assert itertools and get("l1").kind == "vector"


def test_tree_overlap_reduction(spark, sets):
    os, points, d, _ = sets["grid"]
    q = D.centers(os, 4)
    asked = [(r["qid"], r["q"]) for r in q.collect()]
    tree = metric_tree.build(os, cap=8, fanout=4)
    less = tree.without_overlap()
    assert less.entries.count() == len(points)
    total = lambda t: t.nodes.join(t.entries.select("node").distinct(), "node", "left_semi").agg(F.sum("radius")).first()[0]
    assert total(less) <= total(tree) and tree.sibling_overlap().count() == tree.depth
    assert {(x["qid"], x["oid"]) for x in less.range(q, 2.0).rows.collect()} == brute(points, asked, d, r=2.0)
    assert {(x["qid"], x["rank"], x["oid"]) for x in less.knn(q, 3).rows.collect()} == brute(points, asked, d, k=3)
