import math

import pandas as pd
import pytest
from pyspark.sql import functions as F

from focal.functions import metrics


def value(spark, column):
    return spark.range(1).select(column.alias("x")).first()[0]


def test_vector_metrics(spark):
    a, b = [0.0, 3.0, 1.0], [4.0, 0.0, 1.0]
    for dim in (3, None):
        assert value(spark, metrics.get("l2")(a, b, dim)) == pytest.approx(5.0)
        assert value(spark, metrics.get("l1")(a, b, dim)) == pytest.approx(7.0)
        assert value(spark, metrics.get("linf")(a, b, dim)) == pytest.approx(4.0)
        assert value(spark, metrics.get("l3")(a, b, dim)) == pytest.approx((64 + 27) ** (1 / 3))
    assert value(spark, metrics.get("angular")([1.0, 0.0], [0.0, 1.0], 2)) == pytest.approx(0.5)


def test_string_and_set_metrics(spark):
    assert value(spark, metrics.get("edit")("kitten", "sitting")) == 3
    assert value(spark, metrics.get("hamming")("abc", "axcd")) == 2
    assert value(spark, metrics.get("discrete")("a", "b")) == 1
    sets = spark.createDataFrame([(["a", "b"], ["b", "c"]), ([], [])], "a array<string>, b array<string>")
    got = [r[0] for r in sets.select(metrics.get("jaccard")(F.col("a"), F.col("b"))).collect()]
    assert got == [pytest.approx(2 / 3), 0.0]
    assert value(spark, metrics.edit_within("kitten", "sitting", 2)) is None


def test_pseudo_metrics_are_refused():
    for name in ("squared_l2", "cosine"):
        with pytest.raises(ValueError):
            metrics.get(name)
        assert metrics.get(name, allow_pseudo=True).is_metric is False
    with pytest.raises(ValueError):
        metrics.lp(0.5)


def test_axioms(spark):
    rows = spark.createDataFrame([(i, [math.sin(i), math.cos(3 * i)]) for i in range(12)], "oid long, payload array<double>")
    good = metrics.axiom_violations(rows, metrics.get("l2"), 2).first()
    assert (good["asymmetric"], good["not_identical"], good["negative"], good["triangle"]) == (0, 0, 0, 0) and good["triples"] == 12**3
    assert metrics.axiom_violations(rows, metrics.get("squared_l2", True), 2).first()["triangle"] > 0


def test_user_metric(spark):
    m = metrics.register_udf("length_gap", lambda a, b: (a.str.len() - b.str.len()).abs())
    rows = spark.createDataFrame([("ab", "abcd")], "a string, b string")
    assert rows.select(m(F.col("a"), F.col("b"))).first()[0] == 2.0
    assert isinstance(pd.Series([1]), pd.Series)
