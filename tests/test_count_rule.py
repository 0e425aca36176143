"""The rule for the number of foci is applied to dimensions measured on a given table."""

import math

from focal.plans import queries


def test_count_rule_reads_the_items(spark):
    found = queries.queries()["foci_count_rule"](spark, "/root/testdata/sf0.001")
    assert any("lineitem.parquet" in f for f in found.inputFiles())
    rows = found.collect()
    assert sorted(r["l_returnflag"] for r in rows) == ["A", "N", "R"]
    assert all(0 < r["d2"] <= 4 and r["m_min"] == math.ceil(r["d2"]) + 1 and r["m_max"] == 2 * math.ceil(r["d2"]) + 1 for r in rows)
