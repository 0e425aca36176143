import math

import pytest

from focal.operators import coords, costs, dimension, foci
from focal.plans import planner, sqlapi
from focal.sources import datasets as D


def test_third_focus_is_the_most_equidistant(spark):
    rows = [(1, [0.0, 0.0]), (2, [10.0, 0.0]), (3, [5.0, 8.66]), (4, [5.0, 1.0]), (5, [2.0, 3.0]), (6, [9.0, 2.0])]
    base = foci.hull(D.inline(spark, rows, "l2", 2), 3)
    assert set(base.oids[:2]) <= {1, 2, 3} and set(base.oids) == {1, 2, 3}
    assert base.edge == pytest.approx(10.0, abs=1e-3)
    assert base.distances == 3 * len(rows) and costs.build_distances(base, len(rows)) == 4 * len(rows)


def test_special_cases(spark):
    same = D.inline(spark, [(i, [1.0, 1.0]) for i in range(5)], "l2", 2)
    assert foci.hull(same, 3).m == 1 and foci.hull(same, 3).degenerate
    two = D.inline(spark, [(1, [0.0]), (2, [4.0]), (3, [4.0])], "l2", 1)
    assert foci.hull(two, 5).m == 2 and foci.farthest_pair(two).edge == 4.0
    line = D.inline(spark, [(i, [float(i)]) for i in range(12)], "l2", 1)
    best = foci.exhaustive(line, 1, D.centers(line, 4), 1.0)
    assert best.m == 1 and best.extra["subsets"] == 12
    assert foci.maxmin(line, 2).m == 2 and foci.random(line, 3).m == 3
    with pytest.raises(ValueError):
        foci.exhaustive(line, 4, D.centers(line, 2), 1.0)


def test_save_and_load(spark, tmp_path):
    base = foci.hull(D.inline(spark, [(i, [float(i % 4), float(i // 4)]) for i in range(16)], "l2", 2), 3)
    foci.save(base, spark, str(tmp_path / "base"))
    assert foci.load(spark, str(tmp_path / "base")) == base


def test_count_rule():
    assert [dimension.foci_min(x) for x in (0.9, 1.0, 2.0, 3.0, 4.67, 4.75)] == [2, 2, 3, 4, 6, 6]
    assert dimension.foci_max(4.67) == 11


def test_dimension_of_lines_and_planes(spark):
    for dim in (2, 5):
        fit = dimension.pairs(D.inline(spark, [(i, [i / 10 * (j + 1) for j in range(dim)]) for i in range(100)], "l2", dim), 100)
        assert fit.d2 == pytest.approx(1.0, abs=0.15)
    plane = D.inline(spark, [(i, [math.sin(i * 12.9898) * 43758.5453 % 1, math.sin(i * 78.233) * 12543.123 % 1]) for i in range(600)], "l2", 2)
    assert dimension.pairs(plane, 300).d2 == pytest.approx(2.0, abs=0.35)
    assert 1.2 < dimension.boxes(*dimension.vector_columns(plane), levels=4).d2 < 2.4
    fit = dimension.pairs(plane, 300)
    r = dimension.radius_for_k(fit, 600, 10)
    assert dimension.expected_count(fit, 600, r) == pytest.approx(10.0, rel=0.01)
    assert dimension.report(plane, 200).first()["m_min"] in (3, 4)
    assert dimension.cumulative_curve(plane, 40).agg({"pairs_within": "max"}).first()[0] == 780


def test_quality_and_region(spark):
    os = D.inline(spark, [(i, [float(i % 5), float(i // 5)]) for i in range(25)], "l2", 2)
    c = coords.compute(os, foci.hull(os, 3))
    row = foci.quality(c.base, c.df).first()
    assert row["mean_distance"] > 3
    box = coords.of_collection(c, []).first()
    assert all(box[f"lo{j}"] == 0.0 for j in (1, 2, 3))


def test_planner():
    fit = dimension.FractalFit(2.0, 0.0, 0.01, 1.0, 0.0)
    assert planner.choose(fit, 1_000_000, 0.01, 3) == "box_index"
    assert planner.choose(fit, 1_000_000, 0.9, 3) == "plain"
    assert planner.choose(fit, 1_000, 0.1, 3) == "focal_scan"


def test_sql_surface(spark):
    sqlapi.register_functions(spark)
    assert spark.sql("select l2_distance(array(0D, 3D), array(4D, 0D))").first()[0] == 5.0
    assert spark.sql("select focal_region(array(1D, 2D), array(1.5D, 2D), 0.4D)").first()[0] is False
    os = D.inline(spark, list(enumerate(["abc", "abd", "xyz"])), "edit")
    c = coords.compute(os, foci.hull(os, 2))
    sqlapi.register_views(c)
    sqlapi.register_table_functions(spark)
    assert spark.sql("select count(*) from focal_coordinates").first()[0] == 3
    assert {r["oid"] for r in sqlapi.similar_to(c, "abc", 1).collect()} == {0, 1}
    assert sqlapi.nearest_to(c, "xyy", 1).first()["oid"] == 2
    rows = spark.sql("select * from k_smallest(array('a', 'b'), array(2D, 1D), 1)").collect()
    assert rows[0]["oid"] == "b"


def test_as_of_base(spark):
    ins = spark.createDataFrame([(1, 5), (2, 15), (3, 1)], "oid long, at long")
    bases = spark.createDataFrame([("a", 2), ("b", 10)], "base_id string, valid_from long")
    assert {r["oid"]: r["base_id"] for r in sqlapi.latest_base(ins, bases).collect()} == {1: "a", 2: "b", 3: None}


def test_data_source(spark):
    from focal.operators import box_index
    from focal.sources import datasource

    os = D.inline(spark, [(i, [float(i % 5), float(i // 5)]) for i in range(25)], "l2", 2)
    index = box_index.build(coords.compute(os, foci.hull(os, 2)), cap=5)
    frame = datasource.open_index(spark, index)
    assert frame.count() == 25
    assert frame.where("c1 <= 1.0").count() == index.entries.where("c1 <= 1.0").count()
