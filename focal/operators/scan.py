"""Plain and focal scans (F1-F5) and what all access methods share."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet
from ..sources.store import saved
from . import blocks
from .coords import Coordinates, in_ball, lower_bound, of_query, slack_of, upper_bound


@dataclass
class Search:
    """rows: the answer. refined (qid, oid): pairs whose distance was computed. per_query: other distances of each query.

    touched (qid, leaf): index leaves read, where the method has leaves.
    balls: the key of the foci and (qid, lo1.., hi1..), where refined is every object within these bounds.
    """

    rows: DataFrame
    refined: DataFrame
    per_query: int = 0
    nodes: DataFrame | None = None  # (qid, n): distances to node representatives
    touched: DataFrame | None = None
    balls: tuple[str, DataFrame] | None = None


def with_radius(queries: DataFrame, r: float | None) -> DataFrame:
    return queries if r is None else queries.withColumn("r", F.lit(float(r)))


def refine(os: ObjectSet, pairs: DataFrame, queries: DataFrame, broadcast: bool = True) -> DataFrame:
    """pairs (qid, oid) -> qid, oid, dist, and r if queries have it."""
    asked = queries.select("qid", "q", *(["r"] if "r" in queries.columns else []))
    objects = os.df.select("oid", "payload").join(pairs.select("qid", "oid"), "oid")
    return objects.join(F.broadcast(asked) if broadcast else asked, "qid").withColumn("dist", os.distance(F.col("payload"), F.col("q"))).drop("payload", "q")


def ranked(rows: DataFrame, k: int | Column) -> DataFrame:
    """The k first of each query by (distance, oid): the tie rule of all methods."""
    order = Window.partitionBy("qid").orderBy("dist", "oid")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("qid", "rank", "oid", "dist")


def _all_pairs(os: ObjectSet, queries: DataFrame) -> DataFrame:
    asked = F.broadcast(queries.select("qid", "q", *(["r"] if "r" in queries.columns else [])))
    return os.df.select("oid", "payload").crossJoin(asked).withColumn("dist", os.distance(F.col("payload"), F.col("q")))


def plain_range(os: ObjectSet, queries: DataFrame, r: float | None = None, include_self: bool = True) -> Search:
    asked = with_radius(queries, r)
    every = _all_pairs(os, asked)
    rows = blocks.search(os, asked, r)
    return Search(rows if include_self else rows.where(F.col("qid") != F.col("oid")), every.select("qid", "oid"))


def plain_knn(os: ObjectSet, queries: DataFrame, k: int, include_self: bool = True) -> Search:
    every = _all_pairs(os, queries)
    fine = every if include_self else every.where(F.col("qid") != F.col("oid"))
    if os.metric.name == "edit":
        return Search(ranked(_nearest_words(os, queries, k, include_self), k), every.select("qid", "oid"))
    return Search(ranked(fine, k), every.select("qid", "oid"))


def _nearest_words(os: ObjectSet, queries: DataFrame, k: int, include_self: bool) -> DataFrame:
    """(qid, oid, dist) of the objects up to each query's k-th distance.

    Whole-number distances are counted, not sorted: a share of the objects bounds the k-th distance, the counts of all
    objects within that bound give it, and a last scan within it the rows.  Every object is compared with every query.
    """
    tasks = 4 * os.df.sparkSession.sparkContext.defaultParallelism
    objects = os.df.select("oid", "payload")

    def within(asked: DataFrame, some: DataFrame) -> DataFrame:
        bound = [F.col("r")] if "r" in asked.columns else []
        met = some.repartition(tasks).join(F.broadcast(asked), F.call_function("levenshtein", F.col("payload"), F.col("q"), *bound) >= 0)
        met = met if include_self else met.where(F.col("qid") != F.col("oid"))
        return met.select("qid", "oid", os.distance(F.col("payload"), F.col("q")).alias("dist"))

    asked = queries.select("qid", "q")
    before = Window.partitionBy("qid").orderBy("dist").rowsBetween(Window.unboundedPreceding, 0)
    for some in (objects.where(F.pmod(F.xxhash64("oid"), F.lit(64)) == 0), objects):
        counts = within(asked, some).groupBy("qid", "dist").agg(F.count(F.lit(1)).alias("n"))
        far = counts.withColumn("upto", F.sum("n").over(before)).where(F.col("upto") >= k).groupBy("qid").agg(F.min("dist").cast("int").alias("r"))
        # fewer than k: all objects, none of which is farther than the longer of two texts
        asked = saved(queries.select("qid", "q").join(far, "qid", "left").select("qid", "q", F.coalesce("r", F.lit(2**31 - 2)).alias("r")))
    return within(asked, objects)


def candidates(coords: Coordinates, queries: DataFrame) -> DataFrame:
    """(qid, oid) that no focus rules out; queries (qid, q, r)."""
    asked = F.broadcast(of_query(coords.os, coords.base, queries).drop("q"))
    return coords.df.join(asked, in_ball(coords.base, F.col("r"), slack_of(coords.os, F.col("r")))).select("qid", "oid")


def focal_range(coords: Coordinates, queries: DataFrame, r: float | None = None) -> Search:
    asked = with_radius(queries, r)
    pairs = candidates(coords, asked)
    rows = blocks.search(coords.os, of_query(coords.os, coords.base, asked), r, coords.df.select("oid", *coords.names, *coords.payload), m=coords.base.m)
    return Search(rows, pairs, coords.base.m)


def widened(os: ObjectSet, radius: DataFrame) -> DataFrame:
    """Radii that are distances found, with slack: the objects they come from stay within, however their distance is rounded."""
    return radius.withColumn("r", F.col("r") + slack_of(os, F.col("r")))


def kth(rows: DataFrame, k: int, value: str) -> DataFrame:
    """(qid, r): the k-th least value of each query; queries with fewer rows have none."""
    order = Window.partitionBy("qid").orderBy(value, "oid")
    few = rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return few.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.max(value).alias("r")).where(F.col("n") >= k).select("qid", "r")


def focal_knn(coords: Coordinates, queries: DataFrame, k: int, rounds: tuple[int, ...] = (1, 8, 64)) -> Search:
    """Set-oriented search whose radius shrinks: the bounds of k real objects give the first one; every round measures
    ``rounds[i] * k`` objects in the order of their lower bounds, as far as the radius so far allows, and takes the k-th
    distance found; the rest is a focal range with the last radius."""
    asked = saved(of_query(coords.os, coords.base, queries))
    order = Window.partitionBy("qid").orderBy("lo", "oid")
    met = lambda y: coords.df.crossJoin(F.broadcast(y.drop("q"))).withColumn("lo", lower_bound(coords.base))
    safe = kth(met(asked).select("qid", "oid", upper_bound(coords.base).alias("hi")), k, "hi")
    radius, probed = saved(_with_radius(queries, safe)), None
    for part in rounds:
        within = met(asked.join(radius.select("qid", "r"), "qid")).where(F.col("lo") <= F.col("r") + slack_of(coords.os, F.col("r")))
        probes = saved(within.select("qid", "oid", "lo").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= part * k).select("qid", "oid"))
        near = kth(refine(coords.os, probes, queries), k, "dist").withColumnRenamed("r", "found")
        radius = saved(radius.join(near, "qid", "left").select("qid", "q", F.least("r", "found").alias("r")))
        probed = probes if probed is None else probed.union(probes)
    pairs = candidates(coords, radius)
    # a probe beyond the last radius is no candidate, but its distance was computed
    return Search(ranked(refine(coords.os, pairs, radius, broadcast=False), k), pairs.union(probed).distinct(), coords.base.m)


def _with_radius(queries: DataFrame, radius: DataFrame) -> DataFrame:
    """(qid, q, r): infinity for queries without one."""
    return queries.select("qid", "q").join(radius, "qid", "left").select("qid", "q", F.coalesce("r", F.lit(float("inf"))).alias("r"))


def sequential_knn_trace(os: ObjectSet, coords: Coordinates | None, queries: DataFrame, k: int) -> DataFrame:
    """(qid, distances): the count of the one-object-at-a-time search whose radius shrinks, for small sets.

    Objects are visited in the order of oid; with coordinates, one is measured only if no focus rules it out.
    """
    import numpy as np
    import pandas as pd

    full = _all_pairs(os, queries).select("qid", "oid", "dist")
    if coords is not None:
        asked = F.broadcast(of_query(coords.os, coords.base, queries).drop("q"))
        low = coords.df.crossJoin(asked).select("qid", "oid", lower_bound(coords.base).alias("lo"))
        full = full.join(low, ["qid", "oid"])
    else:
        full = full.withColumn("lo", F.lit(0.0))
    m = coords.base.m if coords is not None else 0
    kind = dict(queries.dtypes)["qid"]

    def fold(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("oid")
        best: list[float] = []
        n = m
        for d, low in zip(group["dist"].to_numpy(), group["lo"].to_numpy()):
            if len(best) == k and low > best[-1]:
                continue
            n += 1
            if len(best) < k or d < best[-1]:
                best.insert(int(np.searchsorted(best, d, "right")), d)
                del best[k:]
        return pd.DataFrame({"qid": [group["qid"].iloc[0]], "distances": [n]})

    return full.groupBy("qid").applyInPandas(fold, f"qid {kind}, distances long")
