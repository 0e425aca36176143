"""Cost and accuracy measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import page_counts
from .coords import Coordinates
from .foci import FociBase
from .scan import Search


def distances(search: Search, queries: DataFrame) -> DataFrame:
    """(qid, distances): to the foci, to node representatives and to refined objects."""
    refined = search.refined.groupBy("qid").agg(F.count(F.lit(1)).alias("refined"))
    rows = queries.select("qid").join(refined, "qid", "left").withColumn("refined", F.coalesce("refined", F.lit(0)))
    nodes = search.nodes
    if nodes is None:
        return rows.select("qid", (F.col("refined") + search.per_query).cast("long").alias("distances"))
    return rows.join(nodes, "qid", "left").select("qid", (F.col("refined") + F.coalesce("n", F.lit(0)) + search.per_query).cast("long").alias("distances"))


def pages(search: Search, page_of: DataFrame) -> DataFrame:
    """(qid, object_pages): distinct logical pages of the refined objects; page_of (oid, page)."""
    counted = page_counts.counts(search, page_of)
    if counted is not None:
        return counted
    return search.refined.join(page_of.select("oid", "page"), "oid").groupBy("qid").agg(F.count_distinct("page").alias("object_pages"))


def coord_pages(search: Search, queries: DataFrame, n: int, cap: int) -> DataFrame:
    """(qid, coord_pages): leaves touched, or the whole coordinate file for scans."""
    if search.touched is None:
        return queries.select("qid", F.lit(-(-n // cap)).cast("long").alias("coord_pages"))
    per = search.touched.groupBy("qid").agg(F.count_distinct("leaf").alias("coord_pages"))
    return queries.select("qid").join(per, "qid", "left").select("qid", F.coalesce("coord_pages", F.lit(0)).alias("coord_pages"))


def false_alarms(search: Search, queries: DataFrame) -> DataFrame:
    """(qid, candidates, answers, false_alarms)."""
    c = search.refined.groupBy("qid").agg(F.count(F.lit(1)).alias("candidates"))
    a = search.rows.groupBy("qid").agg(F.count(F.lit(1)).alias("answers"))
    both = queries.select("qid").join(c, "qid", "left").join(a, "qid", "left").na.fill(0, ["candidates", "answers"])
    return both.withColumn("false_alarms", F.col("candidates") - F.col("answers"))


def audit(name: str, found: DataFrame, exact: DataFrame) -> DataFrame:
    """(method, dismissals, false_hits): both must be 0."""
    key = [c for c in ("qid", "rank", "oid") if c in found.columns and c in exact.columns]
    a, b = found.select(*key), exact.select(*key)
    missed = b.exceptAll(a).agg(F.count(F.lit(1)).alias("dismissals"))
    extra = a.exceptAll(b).agg(F.count(F.lit(1)).alias("false_hits"))
    return missed.crossJoin(F.broadcast(extra)).select(F.lit(name).alias("method"), "dismissals", "false_hits")


def seconds(frame: DataFrame) -> float:
    began = time.perf_counter()
    frame.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def build_distances(base: FociBase, n: int) -> int:
    """Seed plus one column per focus; a selection on a sample pays its own rounds and then one full pass."""
    return base.distances + base.m * n if base.distances < (base.m) * n else (base.m + 1) * n


def storage(coords: Coordinates) -> DataFrame:
    """(coord_bytes, payload_bytes) per object, by the size of the values."""
    payload = F.length("payload") if coords.os.metric.kind == "string" else F.size("payload") * 8
    return coords.os.df.agg(F.avg(payload).alias("payload_bytes")).select(F.lit(8.0 * coords.base.m).alias("coord_bytes"), "payload_bytes")


def triangle_compares(coords: Coordinates, asked: DataFrame) -> DataFrame:
    """(qid, compares): coordinate comparisons until the first focus rules an object out; asked has r and y1..ym."""
    count = F.lit(coords.base.m)
    for j in reversed(range(coords.base.m)):
        count = F.when(F.abs(F.col(f"c{j + 1}") - F.col(f"y{j + 1}")) > F.col("r"), j + 1).otherwise(count)
    return coords.df.crossJoin(F.broadcast(asked.drop("q"))).groupBy("qid").agg(F.sum(count).alias("compares"))


def selectivity(search: Search, n: int) -> DataFrame:
    return search.rows.groupBy("qid").agg((F.count(F.lit(1)) / n).alias("selectivity"))


def radius_error(estimate: float, knn: Search, k: int) -> DataFrame:
    """(qid, true_radius, ratio) of an estimated radius against the true k-th distances."""
    last = knn.rows.where(F.col("rank") == k)
    return last.select("qid", F.col("dist").alias("true_radius"), (F.lit(estimate) / F.col("dist")).alias("ratio"))


def growth(points: DataFrame, size: str = "n", cost: str = "cost", by: tuple[str, ...] = ()) -> DataFrame:
    """Slope of log cost on log size: 1 is linear, below is sub-linear."""
    return points.groupBy(*by).agg(F.regr_slope(F.log(cost), F.log(size)).alias("exponent"))


def ratios(report: DataFrame, baseline: str) -> DataFrame:
    """report (method, param, distances, seconds) -> each method's counts and time against the baseline's."""
    base = report.where(F.col("method") == baseline).select("param", F.col("distances").alias("b_distances"), F.col("seconds").alias("b_seconds"))
    return report.join(base, "param").select("method", "param", (F.col("b_distances") / F.col("distances")).alias("distance_ratio"), (F.col("b_seconds") / F.col("seconds")).alias("speed_up"))


def cube(report: DataFrame) -> DataFrame:
    """Mean distances by method x dataset x query kind, with all totals."""
    return report.cube("method", "dataset", "query_kind").agg(F.avg("distances").alias("distances"), F.grouping_id().alias("level"))


def physical(frame: DataFrame) -> dict:
    """Files read and rows out."""
    return {"files": len(frame.inputFiles()), "rows": frame.count()}
