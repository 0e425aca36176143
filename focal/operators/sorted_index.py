"""One ordered index per focus.

Rows (focus_no, cell, c, oid) clustered by (focus_no, c); a cell is a fixed-width piece
of the focus's axis, so an interval becomes an equi-join on its cells plus the bounds.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import saved
from . import blocks
from .coords import Coordinates, in_ball, of_query, slack_of, upper_bound
from .dimension import FractalFit, radius_for_k
from .scan import Search, kth, ranked, refine, with_radius

CELLS = 128


@dataclass
class SortedIndex:
    coords: Coordinates
    rows: DataFrame  # focus_no, cell, c, oid
    widths: list[float]
    histogram: DataFrame  # focus_no, cell, n

    def _intervals(self, asked: DataFrame) -> DataFrame:
        """(qid, r, focus_no, lo, hi, cell): the cells of each query's interval on each focus."""
        base = self.coords.base
        s = F.col("r") + slack_of(self.coords.os, F.col("r"))
        parts = F.array(*(F.struct(F.lit(j + 1).alias("focus_no"), (F.col(f"y{j + 1}") - s).alias("lo"), (F.col(f"y{j + 1}") + s).alias("hi"), F.lit(w).alias("w")) for j, w in enumerate(self.widths)))
        flat = of_query(self.coords.os, base, asked).select("qid", F.inline(parts))
        cells = F.sequence(F.greatest(F.lit(0), F.floor(F.col("lo") / F.col("w"))).cast("int"), F.least(F.lit(CELLS + 1), F.greatest(F.lit(0), F.floor(F.col("hi") / F.col("w")))).cast("int"))
        return flat.select("qid", "focus_no", "lo", "hi", F.explode(cells).alias("cell"))

    def _hits(self, intervals: DataFrame) -> DataFrame:
        return self.rows.join(F.broadcast(intervals), ["focus_no", "cell"]).where((F.col("c") >= F.col("lo")) & (F.col("c") <= F.col("hi")))

    def candidates(self, asked: DataFrame, mode: str = "count") -> DataFrame:
        """(qid, oid): the intersection of the intervals."""
        spans, m = self._intervals(asked), self.coords.base.m
        if mode == "count":
            return self._hits(spans).groupBy("qid", "oid").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == m).select("qid", "oid")
        if mode == "semi":
            found = None
            for j in range(1, m + 1):
                one = self._hits(spans.where(F.col("focus_no") == j)).select("qid", "oid")
                found = one if found is None else found.join(one, ["qid", "oid"], "left_semi")
            return found
        if mode == "intersect":
            found = None
            for j in range(1, m + 1):
                one = self._hits(spans.where(F.col("focus_no") == j)).select("qid", "oid")
                found = one if found is None else found.intersect(one)
            return found
        if mode == "residual":
            # the focus with the shortest interval is read, the others are checked on the wide coordinates
            size = spans.join(F.broadcast(self.histogram), ["focus_no", "cell"], "left").groupBy("qid", "focus_no").agg(F.sum(F.coalesce("n", F.lit(0))).alias("size"))
            best = size.withColumn("k", F.row_number().over(Window.partitionBy("qid").orderBy("size", "focus_no"))).where("k = 1").select("qid", "focus_no")
            short = self._hits(spans.join(best, ["qid", "focus_no"], "left_semi")).select("qid", "oid")
            y = of_query(self.coords.os, self.coords.base, asked).drop("q")
            return short.join(self.coords.df, "oid").join(F.broadcast(y), "qid").where(in_ball(self.coords.base, F.col("r"), slack_of(self.coords.os, F.col("r")))).select("qid", "oid")
        raise ValueError(mode)

    def range(self, queries: DataFrame, r: float | None = None, mode: str = "count") -> Search:
        asked = with_radius(queries, r)
        pairs = self.candidates(asked, mode)
        if blocks.suits(self.coords.os):
            return Search(self._in_shares(asked, mode), pairs, self.coords.base.m)
        rows = refine(self.coords.os, pairs, asked).where(F.col("dist") <= F.col("r")).select("qid", "oid", "dist")
        return Search(rows, pairs, self.coords.base.m)

    def _in_shares(self, asked: DataFrame, mode: str) -> DataFrame:
        """(qid, oid, dist) within r: every share of the objects intersects the intervals of its own part of the index."""
        c = self.coords
        return blocks.search(c.os, of_query(c.os, c.base, asked), None, c.df.select("oid", *c.names), m=c.base.m, mode="residual" if mode == "residual" else "intersect")

    def knn(self, queries: DataFrame, k: int, fit: FractalFit, n: int, mode: str = "count", rounds: int = 5) -> Search:
        near = (lambda asked: self._in_shares(asked, mode)) if blocks.suits(self.coords.os) else None
        return knn_by_radius(self.coords, lambda asked: self.candidates(asked, mode), queries, k, fit, n, rounds, near)


def knn_by_radius(coords: Coordinates, candidates, queries: DataFrame, k: int, fit: FractalFit, n: int, rounds: int = 5, search=None) -> Search:
    """Estimated radius, doubled in expected count until k true neighbours lie within; then the greatest safe bound.

    search (asked) gives the rows within r, where a method finds them without a row per candidate.
    """
    grow = 2 ** (1 / fit.d2) if fit.d2 > 0 else 2.0
    start = radius_for_k(fit, n, k) or 1.0
    if coords.os.metric.integer:
        start = max(1.0, round(start))
    asked = saved(queries.withColumn("r", F.lit(float(start))))
    rows, refined = None, None
    for turn in range(rounds + 1):
        pairs = candidates(asked)
        met = search(asked) if search else refine(coords.os, pairs, asked).where(F.col("dist") <= F.col("r"))
        near = saved(met.select("qid", "oid", "dist"))
        full = near.groupBy("qid").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= (k if turn < rounds else 0)).select("qid")
        done = near.join(full, "qid", "left_semi")
        rows = done if rows is None else rows.unionByName(done)
        refined = pairs if refined is None else refined.union(pairs)
        left = asked.join(full, "qid", "left_anti")
        if not left.limit(1).count():
            break
        if turn + 1 < rounds:
            step = F.ceil(F.col("r") * grow) if coords.os.metric.integer else F.col("r") * grow
            asked = saved(left.withColumn("r", F.greatest(step.cast("double"), F.col("r") + (1.0 if coords.os.metric.integer else 0.0))))
        else:
            y = of_query(coords.os, coords.base, left.select("qid", "q"))
            bounds = coords.df.crossJoin(F.broadcast(y.drop("q"))).select("qid", "oid", upper_bound(coords.base).alias("hi"))
            asked = saved(left.drop("r").join(kth(bounds, k, "hi"), "qid", "left").withColumn("r", F.coalesce("r", F.lit(float("inf")))))
    return Search(ranked(rows, k), refined.distinct(), coords.base.m)


def build(coords: Coordinates, path: str | None = None) -> SortedIndex:
    top = coords.df.agg(*(F.max(c).alias(c) for c in coords.names)).first()
    widths = [max(1e-12, (top[c] or 0.0) / CELLS) for c in coords.names]
    parts = F.array(*(F.struct(F.lit(j + 1).alias("focus_no"), F.floor(F.col(c) / w).cast("int").alias("cell"), F.col(c).alias("c")) for j, (c, w) in enumerate(zip(coords.names, widths))))
    long = coords.df.select("oid", F.inline(parts)).repartitionByRange("focus_no", "c").sortWithinPartitions("focus_no", "c")
    rows = saved(long, path)
    return SortedIndex(coords, rows, widths, saved(rows.groupBy("focus_no", "cell").agg(F.count(F.lit(1)).alias("n"))))
