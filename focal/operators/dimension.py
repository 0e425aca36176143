"""Intrinsic dimension, number of foci, radius and selectivity estimates."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet


@dataclass(frozen=True)
class FractalFit:
    """share of pairs within r is about exp(intercept) * r ** d2, for r between r_lo and r_hi."""

    d2: float
    intercept: float
    r_lo: float
    r_hi: float
    residual: float

    def share(self, r: float) -> float:
        return min(1.0, math.exp(self.intercept) * r**self.d2)


def pair_distances(os: ObjectSet, sample: int) -> DataFrame:
    """Positive distances, to 9 digits, of all pairs of a bounded sample (least md5('d' || oid))."""
    few = os.df.select("oid", "payload").orderBy(F.md5(F.concat(F.lit("d"), F.col("oid").cast("string"))), "oid").limit(sample)
    a = F.broadcast(few.select(F.col("oid").alias("a"), F.col("payload").alias("p")))  # at most `sample` rows
    b = few.select(F.col("oid").alias("b"), F.col("payload").alias("q")).repartition(max(1, sample // 64))
    return b.join(a, F.col("a") < F.col("b")).select(F.round(os.distance(F.col("p"), F.col("q")), 9).alias("d")).where("d > 0")


def _fit(points: DataFrame) -> FractalFit:
    """points (x: log radius, y: log share, r)."""
    row = points.agg(F.regr_slope("y", "x").alias("s"), F.regr_intercept("y", "x").alias("i"), F.min("r").alias("lo"), F.max("r").alias("hi"), F.regr_sxx("y", "x").alias("sxx"), F.regr_syy("y", "x").alias("syy"), F.regr_sxy("y", "x").alias("sxy"), F.count(F.lit(1)).alias("n")).first()
    if row["s"] is None:
        return FractalFit(0.0, 0.0, 0.0, 0.0, 0.0)
    left = max(0.0, row["syy"] - row["sxy"] ** 2 / row["sxx"]) if row["sxx"] else 0.0
    return FractalFit(row["s"], row["i"], row["lo"], row["hi"], math.sqrt(left / row["n"]))


def pair_curve(os: ObjectSet, sample: int = 2000, q_lo: float = 0.002, q_hi: float = 0.2, steps: int = 12) -> DataFrame:
    """(r, share, x, y): share of pairs within r, at log-spaced radii between two quantiles (integers for integer metrics)."""
    d = pair_distances(os, sample).persist()
    try:
        lo, hi = d.select(F.percentile("d", [q_lo, q_hi])).first()[0] or (0.0, 0.0)
        if os.metric.integer:
            first = d.agg(F.min("d")).first()[0] or 1.0
            radii = [float(r) for r in range(int(min(first, lo)), max(int(hi), int(first) + 1) + 1)]
        else:
            radii = [lo * (hi / lo) ** (i / (steps - 1)) for i in range(steps)] if lo > 0 else []
        counts = d.agg(F.count(F.lit(1)).alias("n"), *(f(F.when(F.col("d") <= r, F.col("d"))).alias(f"{n}{i}") for i, r in enumerate(radii) for f, n in ((F.count, "n"), (F.max, "r")))).first()
    finally:
        d.unpersist()
    # shares belong to the greatest attained distance within each radius: lattices would bend the curve otherwise
    rows = sorted({(counts[f"r{i}"], counts[f"n{i}"] / counts["n"]) for i in range(len(radii)) if counts[f"n{i}"]})
    curve = os.df.sparkSession.createDataFrame(rows, "r double, share double")
    return curve.withColumn("x", F.log("r")).withColumn("y", F.log("share"))


def pairs(os: ObjectSet, sample: int = 2000, q_lo: float = 0.002, q_hi: float = 0.2) -> FractalFit:
    """Correlation dimension by pair counting: any metric, quadratic in a bounded sample."""
    return _fit(pair_curve(os, sample, q_lo, q_hi))


def box_curve(points: DataFrame, names: list[str], levels: int = 8) -> DataFrame:
    """points with numeric columns names -> (level, side, cells, s2, x, y): sums of squared shares per grid level; one scan, one shuffle of cells."""
    span = points.agg(*(F.min(c).alias(f"lo_{c}") for c in names), *(F.max(c).alias(f"hi_{c}") for c in names), F.count(F.lit(1)).alias("n")).first()
    if not span["n"]:
        return points.sparkSession.createDataFrame([], "level int, side double, cells long, s2 double, x double, y double")
    wide = max(span[f"hi_{c}"] - span[f"lo_{c}"] for c in names) or 1.0
    level = points.select(*names, F.explode(F.array(*(F.lit(k) for k in range(1, levels + 1)))).alias("level"))
    side = F.lit(float(wide)) / F.pow(F.lit(2.0), F.col("level"))
    cell = [F.floor((F.col(c) - F.lit(float(span[f"lo_{c}"]))) / side).alias(f"g{i}") for i, c in enumerate(names)]
    cells = level.select("level", *cell).groupBy("level", *(f"g{i}" for i in range(len(names)))).agg(F.count(F.lit(1)).alias("n"))
    per = cells.groupBy("level").agg(F.count(F.lit(1)).alias("cells"), F.sum(F.pow(F.col("n") / F.lit(float(span["n"])), F.lit(2.0))).alias("s2"))
    fine = per.where(F.col("cells") < F.lit(span["n"] / 2.0))  # finer grids hold mostly single objects
    return fine.select("level", side.alias("side"), "cells", "s2", F.log(side).alias("x"), F.log("s2").alias("y"))


def vector_columns(os: ObjectSet, *keep: str) -> tuple[DataFrame, list[str]]:
    names = [f"v{i}" for i in range(os.dim)]
    return os.df.select(*keep, *(F.get("payload", F.lit(i)).alias(n) for i, n in enumerate(names))), names


def boxes(points: DataFrame, names: list[str], levels: int = 8) -> FractalFit:
    """Correlation dimension by box counting: linear; points may be attributes or focal coordinates."""
    return _fit(box_curve(points, names, levels).withColumn("r", F.col("side")))


def foci_min(d2: float) -> int:
    """One more than the next integer of the intrinsic dimension."""
    return math.ceil(d2) + 1


def foci_max(d2: float) -> int:
    """Beyond twice the intrinsic dimension, foci hardly shrink the region."""
    return 2 * math.ceil(d2) + 1


def expected_count(fit: FractalFit, n: int, r) -> float | Column:
    if isinstance(r, Column):
        return F.least(F.lit(float(n)), (n - 1) * F.exp(F.lit(fit.intercept)) * F.pow(r, F.lit(fit.d2)))
    return min(float(n), (n - 1) * fit.share(r))


def radius_for_k(fit: FractalFit, n: int, k: int) -> float:
    """Radius expected to hold k neighbours."""
    if n < 2 or fit.d2 <= 0:
        return 0.0
    return ((k / (n - 1)) / math.exp(fit.intercept)) ** (1 / fit.d2)


def report(os: ObjectSet, sample: int = 1000) -> DataFrame:
    """Embedding dimension beside the intrinsic one, and the range of foci counts that follows."""
    fit = pairs(os, sample)
    row = (os.dim, fit.d2, fit.intercept, fit.r_lo, fit.r_hi, fit.residual, foci_min(fit.d2), foci_max(fit.d2))
    return os.df.sparkSession.createDataFrame([row], "embedding int, d2 double, intercept double, r_lo double, r_hi double, residual double, m_min int, m_max int")


def cumulative_curve(os: ObjectSet, sample: int = 500) -> DataFrame:
    """(d, pairs_within): the same counts as a running sum over distances rounded to 2 digits (window form)."""
    d = pair_distances(os, sample).groupBy(F.round("d", 2).alias("d")).agg(F.count(F.lit(1)).alias("n"))
    return d.withColumn("pairs_within", F.sum("n").over(Window.orderBy("d").rowsBetween(Window.unboundedPreceding, 0)))  # a row per distinct distance
