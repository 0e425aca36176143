"""Reports against DuckDB on the smallest tables, and the measures that no query uses."""

import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from focal import workloads
from focal.operators import coords, costs, dimension, foci, metric_tree, scan
from focal.plans import reports
from focal.sources import datasets as D

SF = "/root/testdata/sf0.001"
CHEAP = ("lateral_knn_l2", "kth_distance_aggregate", "json_attribute_filter", "series_analytic_windows", "approx_distinct_words", "radius_for_k_estimate", "workload_updates", "cost_by_grouping_sets")


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(tuple("" if r[i] is None else f"{r[i]:.6g}" if isinstance(r[i], float) else str(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("name", CHEAP)
def test_report_equals_sql(spark, name):
    got = reports.QUERIES[name](spark, SF)
    with duckdb.connect() as con:
        for f in os.listdir(SF):
            if f.endswith(".parquet"):
                con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{SF}/{f}'")
        want = con.execute(reports.oracle_sql()[name])
        columns = [c[0] for c in want.description]
        assert sorted(columns) == sorted(got.columns)
        assert rows_of(got.columns, got.collect()) == rows_of(columns, want.fetchall())


def test_every_report_has_sql():
    assert set(reports.QUERIES) == set(reports.oracle_sql())


def test_measures(spark):
    points = [(i, [i / 10, (i * 7 % 10) / 10]) for i in range(40)]
    os_ = D.inline(spark, points, "l2", 2)
    base = foci.hull(os_, 2)
    c = coords.compute(os_, base).stored()
    q = D.centers(os_, 4)
    asked = {r["qid"]: r["q"] for r in q.collect()}
    near = {k: sorted(math.dist(v, p) for _, p in points) for k, v in asked.items()}
    share = dict(costs.selectivity(scan.plain_range(os_, q, 1.0), 40).collect())
    assert share == {k: sum(d <= 1.0 for d in v) / 40 for k, v in near.items()}
    for r in costs.radius_error(2.0, scan.plain_knn(os_, q, 3), 3).collect():
        assert r["true_radius"] == pytest.approx(near[r["qid"]][2]) and r["ratio"] == pytest.approx(2.0 / near[r["qid"]][2])
    y = coords.of_query(os_, base, q.withColumn("r", F.lit(0.5)))
    to = {f: [math.dist(p, dict(points)[f]) for _, p in points] for f in [r["oid"] for r in base.table(spark).orderBy("focus_no").collect()]}
    f1 = list(to.values())[0]
    tested = {k: sum(1 if abs(d - math.dist(v, points[list(to)[0]][1])) > 0.5 else 2 for d in f1) for k, v in asked.items()}
    assert dict(costs.triangle_compares(c, y).collect()) == tested
    assert tuple(costs.storage(c).first()) == (16.0, 16.0)
    assert costs.build_distances(base, 40) >= 2 * 40
    grown = spark.createDataFrame([(n, 3.0 * n**0.5) for n in (10, 100, 1000)], "n int, cost double")
    assert costs.growth(grown).first()["exponent"] == pytest.approx(0.5)


def test_farthest_split_takes_the_farthest(spark):
    os_ = D.inline(spark, [(i, [float(i)]) for i in range(30)], "l2", 1)
    far = metric_tree.build(os_, cap=4, fanout=2, split="far")
    reps = [r["rep"][0] for r in far.nodes.where("level = 1").collect()]
    assert 0.0 in reps or 29.0 in reps


def test_large_answers_report(spark):
    got = workloads.large_answers(spark, SF, names=("vec64",), shares=(0.31,), n_queries=5).collect()
    assert {r["method"] for r in got} == {"plain_scan", "focal_scan"}
    assert len({r["answers"] for r in got}) == 1 and all(r["distances"] <= 500 + 5 for r in got)
    assert dimension.foci_min(4.67) == 6
