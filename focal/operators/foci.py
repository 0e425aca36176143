"""Choosing the global reference objects."""

from __future__ import annotations

import hashlib
import json
from dataclasses import asdict, dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import Metric, get
from ..sources.datasets import ObjectSet
from ..sources.store import read_manifest, write_manifest

DIGITS = 9
ROUNDS_BETWEEN_STORES = 8


@dataclass
class FociBase:
    """The elected objects in order. distances counts what the selection spent."""

    oids: list
    payloads: list
    metric: str
    dim: int | None = None
    edge: float = 0.0
    distances: int = 0
    rounds: int = 0
    degenerate: bool = False
    wanted: int = 0
    extra: dict = field(default_factory=dict)

    @property
    def m(self) -> int:
        return len(self.oids)

    def function(self) -> Metric:
        return get(self.metric)

    def table(self, spark: SparkSession) -> DataFrame:
        """(focus_no, oid, edge)."""
        kind = "string" if self.oids and isinstance(self.oids[0], str) else "long"
        return spark.createDataFrame([(i + 1, o, float(self.edge)) for i, o in enumerate(self.oids)], f"focus_no int, oid {kind}, edge double")

    def key(self) -> str:
        """Tells coordinates of one base from those of another."""
        return hashlib.md5(json.dumps([self.metric, self.dim, self.oids, self.payloads], default=str).encode()).hexdigest()

    def first(self, m: int) -> FociBase:
        return FociBase(self.oids[:m], self.payloads[:m], self.metric, self.dim, self.edge, self.distances, self.rounds, self.degenerate, m)


def _sampled(os: ObjectSet, share: float | None) -> DataFrame:
    """A share of the objects by the leading hex digits of md5('s' || oid): 256ths."""
    rows = os.df.select("oid", "payload")
    if share is None:
        return rows
    limit = f"{round(share * 256):02x}" if share < 1 else "zz"
    return rows.where(F.substring(F.md5(F.concat(F.lit("s"), F.col("oid").cast("string"))), 1, 2) < limit)


def _top(frame: DataFrame, *order) -> object | None:
    found = frame.orderBy(*order).limit(1).collect()  # TakeOrderedAndProject: one row per task reaches the driver
    return found[0] if found else None


def _extreme(frame: DataFrame, value, most: bool) -> object | None:
    """The row (oid, payload, d1: the value, d: rounded) of the greatest (least) value to DIGITS digits, ties by oid.

    Two aggregates: only values within a digit of the extreme are rounded, and no filter computes distances once more."""
    frame = frame.withColumn("v", value)
    best = frame.agg((F.max if most else F.min)("v")).first()[0]
    if best is None:
        return None
    near = 2 * 10.0**-DIGITS
    within = F.col("v") >= best - near if most else F.col("v") <= best + near
    d = F.round("v", DIGITS)
    row = F.struct((-d if most else d).alias("key"), "oid", "payload", F.col("v").alias("d1"), d.alias("d"))
    return frame.agg(F.min(F.when(within, row))).first()[0]


def _is_read(frame: DataFrame) -> bool:
    """True where the rows come straight from files: reading them again costs no more than a copy of them."""
    plans = [frame._jdf.queryExecution().optimizedPlan()]
    while plans:
        plan = plans.pop()
        if plan.nodeName() not in ("Project", "Filter", "LogicalRelation", "RelationV2"):
            return False
        plans += [plan.children().apply(i) for i in range(plan.children().size())]
    return True


def _plain(payload):
    return payload if isinstance(payload, str) else list(payload)


def hull(os: ObjectSet, m: int, seed: str = "seed", sample: float | None = None, score: str = "edge") -> FociBase:
    """Greedy search of the hull: far seed, farthest pair, then the most equidistant objects.

    score="maxmin" gives plain farthest-first foci (ablation) from the same first focus.
    Each round computes one new distance per object; earlier ones are carried as columns.
    """
    base = FociBase([], [], os.metric.name, os.dim, wanted=m)
    # each round has new literals: beyond a few dimensions compiling an unrolled kernel costs more than it saves here
    kernel = None if os.dim is None or os.dim > 16 else os.dim
    rows = _sampled(os, sample)
    # distances of few dimensions cost less than a copy of every object a round, which fills disks
    light = kernel is not None and _is_read(rows)
    if not light:
        rows.persist()
    try:
        n = rows.count()
        if not n or m < 1:
            base.degenerate = True
            return base
        start = _top(rows, F.md5(F.concat(F.lit(seed), F.col("oid").cast("string"))), F.col("oid"))
        far = lambda frame, d: _extreme(frame, d, True) if light else _top(frame.withColumn("d", F.round(d, DIGITS)), F.desc("d"), F.asc("oid"))
        one = far(rows, os.metric(F.col("payload"), _plain(start["payload"]), kernel))
        base.oids, base.payloads, base.distances, base.rounds = [one["oid"]], [_plain(one["payload"])], n, 1
        frame = rows.withColumn("d1", os.metric(F.col("payload"), base.payloads[0], kernel))
        if m == 1:
            return base
        two = far(frame, F.col("d1"))
        base.distances += n
        base.rounds = 2
        if not two["d"]:
            base.degenerate = True
            return base
        base.edge = two["d1"]
        kept = [rows]
        while True:
            got = two if base.m == 1 else pick
            base.oids.append(got["oid"])
            base.payloads.append(_plain(got["payload"]))
            if base.m >= m:
                return base
            k = base.m
            frame = frame.withColumn(f"d{k}", os.metric(F.col("payload"), base.payloads[-1], kernel))
            if not light:
                kept.append(frame.persist())
            base.distances += n
            base.rounds += 1
            near = F.least(*(F.col(f"d{i + 1}") for i in range(k))) if k > 1 else F.col("d1")
            open_ = frame.where(near > 0)  # copies of a focus are no distinct objects
            if score == "edge":
                error = sum((F.abs(F.lit(base.edge) - F.col(f"d{i + 1}")) for i in range(1, k)), F.abs(F.lit(base.edge) - F.col("d1")))
                pick = _extreme(frame, F.when(near > 0, error), False) if light else _top(open_.withColumn("e", F.round(error, DIGITS)), F.asc("e"), F.asc("oid"))
            else:
                pick = _extreme(frame, F.when(near > 0, near), True) if light else _top(open_.withColumn("e", F.round(near, DIGITS)), F.desc("e"), F.asc("oid"))
            if pick is None:
                return base
    finally:
        for f in [] if light else locals().get("kept", [rows]):
            f.unpersist()


def maxmin(os: ObjectSet, m: int, seed: str = "seed", sample: float | None = None) -> FociBase:
    return hull(os, m, seed, sample, score="maxmin")


def random(os: ObjectSet, m: int, seed: str = "seed") -> FociBase:
    """The m objects with the least md5(seed || oid)."""
    rows = os.df.select("oid", "payload").orderBy(F.md5(F.concat(F.lit(seed), F.col("oid").cast("string"))), "oid").limit(m).collect()
    return FociBase([r["oid"] for r in rows], [_plain(r["payload"]) for r in rows], os.metric.name, os.dim, wanted=m)


def _pairs(os: ObjectSet) -> DataFrame:
    a = os.df.select(F.col("oid").alias("a"), F.col("payload").alias("p"))
    b = os.df.select(F.col("oid").alias("b"), F.col("payload").alias("q"))
    return a.join(b, F.col("a") < F.col("b")).withColumn("d", os.distance(F.col("p"), F.col("q")))


def farthest_pair(os: ObjectSet) -> FociBase:
    """The exact farthest pair: quadratic, for small sets."""
    best = _top(_pairs(os).withColumn("e", F.round("d", DIGITS)), F.desc("e"), F.asc("a"), F.asc("b"))
    return FociBase([best["a"], best["b"]], [_plain(best["p"]), _plain(best["q"])], os.metric.name, os.dim, best["d"], wanted=2) if best else FociBase([], [], os.metric.name, os.dim)


def exhaustive(os: ObjectSet, m: int, queries: DataFrame, r: float) -> FociBase:
    """The m-subset with the fewest candidates over queries (qid, q) at radius r; guarded: N <= 60, m <= 3."""
    rows = os.df.select("oid", "payload").orderBy("oid").limit(61).collect()
    if len(rows) > 60 or m > 3:
        raise ValueError("the exhaustive search is for at most 60 objects and 3 foci")
    n = len(rows)
    objects = os.df.select("oid", *(os.distance(F.col("payload"), _plain(x["payload"])).alias(f"x{i}") for i, x in enumerate(rows)))
    asked = queries.select("qid", *(os.distance(F.col("q"), _plain(x["payload"])).alias(f"y{i}") for i, x in enumerate(rows)))
    within = F.array(*((F.abs(F.col(f"x{i}") - F.col(f"y{i}")) <= r + os.metric.slack(r)) for i in range(n))).alias("ok")
    table = objects.crossJoin(F.broadcast(asked)).select(within)
    subsets = list(combinations(range(n), m))
    spark = os.df.sparkSession
    sets = spark.createDataFrame([(k, list(s)) for k, s in enumerate(subsets)], "k int, s array<int>")
    counted = table.crossJoin(F.broadcast(sets)).where(F.forall("s", lambda i: F.get("ok", i))).groupBy("k").count()
    best = _top(sets.join(counted, "k", "left").withColumn("count", F.coalesce("count", F.lit(0))), F.asc("count"), F.asc("k"))
    chosen = [rows[i] for i in subsets[best["k"]]]
    return FociBase([r_["oid"] for r_ in chosen], [_plain(r_["payload"]) for r_ in chosen], os.metric.name, os.dim, wanted=m, extra={"candidates": best["count"], "subsets": len(subsets)})


def quality(base: FociBase, coordinates: DataFrame) -> DataFrame:
    """Mean pairwise distance of the foci, spread around the edge, and mean coordinate spread."""
    m = base.m
    at = coordinates.where(F.col("oid").isin(base.oids))
    long = at.select("oid", F.posexplode(F.array(*(F.col(f"c{j + 1}") for j in range(m)))).alias("j", "d")).where("d > 0")
    pairwise = long.agg(F.avg("d").alias("mean_distance"), F.coalesce(F.stddev_pop("d"), F.lit(0.0)).alias("spread"), F.max(F.abs(F.col("d") - F.lit(float(base.edge)))).alias("worst_gap"))
    return pairwise.crossJoin(coordinates.agg(*(F.stddev_pop(f"c{j + 1}").alias(f"sd{j + 1}") for j in range(m))))


def save(base: FociBase, spark: SparkSession, path: str) -> None:
    write_manifest(spark, path, asdict(base))


def load(spark: SparkSession, path: str) -> FociBase:
    return FociBase(**read_manifest(spark, path))
