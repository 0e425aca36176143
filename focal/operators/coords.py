"""Focal coordinates and regions.

Coordinates are flat double columns c1..cm, so interval tests reach the Parquet scan.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet
from ..sources.store import saved
from .foci import FociBase


@dataclass
class Coordinates:
    """df: oid, c1..cm (and what the caller keeps); os: the objects; base: the foci."""

    df: DataFrame
    os: ObjectSet
    base: FociBase

    @property
    def names(self) -> list[str]:
        return [f"c{j + 1}" for j in range(self.base.m)]

    @property
    def payload(self) -> tuple[str, ...]:
        """The payload, if it was kept: a scan needs no join with the objects then."""
        return ("payload",) if "payload" in self.df.columns else ()

    def stored(self, path: str | None = None) -> Coordinates:
        return Coordinates(saved(self.df, path), self.os, self.base)


def compute(os: ObjectSet, base: FociBase, keep: tuple[str, ...] = ()) -> Coordinates:
    """One scan, no shuffle: m distances per object, foci as literals."""
    return Coordinates(os.df.select("oid", *keep, *distances(os, base)), os, base)


def distances(os: ObjectSet, base: FociBase, column: str = "payload", prefix: str = "c") -> list[Column]:
    return [os.distance(F.col(column), p).alias(f"{prefix}{j + 1}") for j, p in enumerate(base.payloads)]


def of_query(os: ObjectSet, base: FociBase, queries: DataFrame) -> DataFrame:
    """queries (qid, q, ...) plus y1..ym."""
    return queries.select("*", *distances(os, base, "q", "y"))


def insert(coords: Coordinates, new: ObjectSet) -> Coordinates:
    """Objects arrive: their coordinates are computed with the same foci and appended."""
    more = compute(new, coords.base, coords.payload)
    os = ObjectSet(coords.os.df.select("oid", "payload").unionByName(new.df.select("oid", "payload")), coords.os.metric, coords.os.dim)
    return Coordinates(coords.df.select("oid", *coords.payload, *coords.names).unionByName(more.df), os, coords.base)


def delete(coords: Coordinates, gone: DataFrame) -> Coordinates:
    """gone (oid): tombstones; the foci stay, even if one of them is deleted."""
    drop = lambda f: f.join(gone.select("oid"), "oid", "left_anti")
    return Coordinates(drop(coords.df), ObjectSet(drop(coords.os.df), coords.os.metric, coords.os.dim), coords.base)


def rebase(coords: Coordinates, base: FociBase) -> Coordinates:
    """Another foci base: coordinates are recomputed, the access methods don't notice."""
    return compute(coords.os, base, coords.payload)


def of_collection(coords: Coordinates, by: list[str]) -> DataFrame:
    """Region of each group: least and greatest coordinate per focus."""
    return coords.df.groupBy(*by).agg(*(f(c).alias(f"{n}{j + 1}") for j, c in enumerate(coords.names) for f, n in ((F.min, "lo"), (F.max, "hi"))))


def in_ball(base: FociBase, r: Column | float, slack: Column | float = 0.0, m: int | None = None) -> Column:
    """No focus rules the object out: every c within y +- r, as two bounds each."""
    r = r if isinstance(r, Column) else F.lit(float(r))
    slack = slack if isinstance(slack, Column) else F.lit(float(slack))
    cond = F.lit(True)
    for j in range(base.m if m is None else m):
        c, y = F.col(f"c{j + 1}"), F.col(f"y{j + 1}")
        cond = cond & (c >= y - r - slack) & (c <= y + r + slack)
    return cond


def bounds(base: FociBase, asked: DataFrame, slack: Column) -> DataFrame:
    """(qid, lo1.., hi1..): the bounds in_ball puts on c1..cm; asked has r and y1..ym."""
    y = [F.col(f"y{j + 1}") for j in range(base.m)]
    return asked.select("qid", *((x - F.col("r") - slack).alias(f"lo{j + 1}") for j, x in enumerate(y)), *((x + F.col("r") + slack).alias(f"hi{j + 1}") for j, x in enumerate(y)))


def slack_of(os: ObjectSet, r: Column) -> Column:
    return F.lit(0.0) if os.metric.integer else 1e-9 * F.greatest(F.lit(1.0), r)


def lower_bound(base: FociBase) -> Column:
    return _extreme(F.greatest, [F.abs(F.col(f"c{j + 1}") - F.col(f"y{j + 1}")) for j in range(base.m)])


def upper_bound(base: FociBase) -> Column:
    return _extreme(F.least, [F.col(f"c{j + 1}") + F.col(f"y{j + 1}") for j in range(base.m)])


def _extreme(f, parts: list[Column]) -> Column:
    return parts[0] if len(parts) == 1 else f(*parts)


def shrinkage(coords: Coordinates, queries: DataFrame, r: float) -> DataFrame:
    """(m, qid, candidates, answers, false_alarms) for every number of foci 1..m: the region never grows."""
    asked = F.broadcast(of_query(coords.os, coords.base, queries))
    full = coords.df.select("oid", *coords.names).join(coords.os.df.select("oid", "payload"), "oid")
    flags = [in_ball(coords.base, r, coords.os.metric.slack(r), k + 1).cast("int").alias(f"k{k + 1}") for k in range(coords.base.m)]
    hit = (coords.os.distance(F.col("payload"), F.col("q")) <= r).cast("int").alias("hit")
    per = full.join(asked).select("qid", hit, *flags).groupBy("qid").agg(F.sum("hit").alias("answers"), *(F.sum(f"k{k + 1}").alias(f"k{k + 1}") for k in range(coords.base.m)))
    long = per.select("qid", "answers", F.posexplode(F.array(*(F.col(f"k{k + 1}") for k in range(coords.base.m)))).alias("p", "candidates"))
    return long.select((F.col("p") + 1).alias("m"), "qid", "candidates", "answers", (F.col("candidates") - F.col("answers")).alias("false_alarms"))


def single_query(coords: Coordinates, center, r: float) -> DataFrame:
    """One query with literal bounds: Parquet prunes row groups of stored coordinates by them (plan form of F3)."""
    y = coords.os.df.sparkSession.range(1).select(*(coords.os.distance(F.lit(center) if isinstance(center, str) else F.array(*map(F.lit, center)), p).alias(f"y{j}") for j, p in enumerate(coords.base.payloads))).first()
    s = r + coords.os.metric.slack(r)
    kept = coords.df
    for j, c in enumerate(coords.names):
        kept = kept.where(F.col(c).between(y[j] - s, y[j] + s))
    refined = coords.os.df.select("oid", "payload").join(kept.select("oid"), "oid", "left_semi").withColumn("dist", coords.os.distance(F.col("payload"), center))
    return refined.where(F.col("dist") <= r).select("oid", "dist")
