"""Packed box indexes: over focal coordinates (F9-F17) and, as baseline, over raw attributes.

Leaves are packed by sort-tile order or along a Z curve; the directory holds each leaf's
box.  A query first meets the directory (small), then only the entries of its leaves, by
an equi-join on the leaf number.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet
from ..sources.store import packed, saved
from . import blocks
from .coords import Coordinates, bounds, compute, distances, in_ball, of_query, slack_of
from .dimension import FractalFit
from .foci import FociBase
from .scan import Search, kth, ranked, refine, widened, with_radius
from .sorted_index import knn_by_radius


LIGHT = 16  # dimensions: a distance costs less than a stored one


def ordered_number(frame: DataFrame, *order: str, keep: list[str] | None = None) -> DataFrame:
    """frame (or its columns keep) plus ``number``: the global rank from 0 by order, without one task for all: sorted
    ranges, stored with each row's place, then counts per range."""
    ranges = packed(frame.repartitionByRange(*order).sortWithinPartitions(*order).select(*(keep or frame.columns), F.monotonically_increasing_id().alias("__at")))
    ranges = ranges.withColumn("__part", F.shiftright("__at", 33))  # the id is the partition and, in 33 bits, the place in it
    counts = ranges.groupBy("__part").agg(F.count(F.lit(1)).alias("n"))  # a row per partition
    before = F.coalesce(F.sum("n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = saved(counts.select("__part", before.alias("__before")))
    inside = F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    return ranges.join(F.broadcast(offsets), "__part").withColumn("number", inside + F.col("__before")).drop("__at", "__before", "__part")


def _tiles(frame: DataFrame, names: list[str], slabs: int) -> DataFrame:
    """Slabs by quantiles of the first axis, within each by the next: column ``tile``."""
    frame = frame.withColumn("tile", F.lit(0).cast("long"))
    for c in names:
        if slabs < 2:
            break
        cuts = packed(frame.groupBy("tile").agg(F.percentile_approx(c, [i / slabs for i in range(1, slabs)], 10_000).alias("cuts")))
        met = frame.join(F.broadcast(cuts), "tile").withColumn("__n", F.lit(0))  # at most slabs ** 2 rows
        for bit in reversed(range((slabs - 1).bit_length())):  # how many of the ascending cuts are less, by halving
            met = met.withColumn("__n", F.col("__n") + F.when(F.get("cuts", F.col("__n") + (1 << bit) - 1) < F.col(c), 1 << bit).otherwise(0))
        frame = met.withColumn("tile", F.col("tile") * slabs + F.col("__n")).drop("cuts", "__n")
    return frame


def _z_key(frame: DataFrame, names: list[str]) -> DataFrame:
    """Interleaved 8-bit ranks of up to four axes of the widest spread: column ``tile``."""
    spread = frame.agg(*(F.stddev_pop(c).alias(c) for c in names)).first()
    axes = sorted(names, key=lambda c: -(spread[c] or 0.0))[:4]
    cuts = frame.agg(*(F.percentile_approx(c, [i / 256 for i in range(1, 256)], 10_000).alias(c) for c in axes)).first()
    below = lambda c: F.size(F.filter(F.array(*(F.lit(float(x)) for x in cuts[c])), lambda x: x < F.col(c)))
    ranked_ = frame.select("*", *(below(c).alias(f"__z{i}") for i, c in enumerate(axes)))
    key = F.lit(0).cast("long")
    for bit in range(8):
        for i in range(len(axes)):
            key = key + F.shiftleft(F.shiftright(F.col(f"__z{i}"), bit).bitwiseAND(F.lit(1)).cast("long"), bit * len(axes) + i)
    return ranked_.withColumn("tile", key).drop(*(f"__z{i}" for i in range(len(axes))))


def _bounds(names: list[str]) -> list[Column]:
    return [f(c).alias(f"{p}{i + 1}") for i, c in enumerate(names) for f, p in ((F.min, "lo"), (F.max, "hi"))]


@dataclass
class BoxIndex:
    """entries: oid, coordinates, leaf; directory: leaf, n, lo/hi per axis, node (parent).

    objects: oid, payload, leaf, where payloads are stored and coordinates follow from them.
    """

    coords: Coordinates
    entries: DataFrame
    directory: DataFrame
    names: list[str]
    cap: int
    fanout: int
    raw: bool = False
    objects: DataFrame | None = None

    @property
    def os(self) -> ObjectSet:
        return self.coords.os

    def _asked(self, queries: DataFrame) -> DataFrame:
        if self.raw:
            return queries.select("*", *(F.get("q", F.lit(i)).alias(f"y{i + 1}") for i in range(len(self.names))))
        return of_query(self.os, self.coords.base, queries)

    def _gap(self) -> Column:
        """Least possible distance from the query to a box: sup-norm in focal coordinates, L_p in raw ones."""
        gaps = [F.greatest(F.col(f"lo{i + 1}") - F.col(f"y{i + 1}"), F.col(f"y{i + 1}") - F.col(f"hi{i + 1}"), F.lit(0.0)) for i in range(len(self.names))]
        p = self.os.metric.options.get("p", 2) if self.raw else math.inf
        if p == math.inf:
            return F.greatest(*gaps) if len(gaps) > 1 else gaps[0]
        return F.pow(sum((F.pow(g, F.lit(float(p))) for g in gaps[1:]), F.pow(gaps[0], F.lit(float(p)))), F.lit(1.0 / p))

    def leaves(self, asked: DataFrame) -> DataFrame:
        """(qid, leaf) whose box meets the query's region; asked has r and y1.."""
        spread = self.directory.repartition(2 * self.directory.sparkSession.sparkContext.defaultParallelism)  # one small file, but a row for every query
        met = spread.crossJoin(F.broadcast(asked.drop("q"))).where(self._gap() <= F.col("r") + slack_of(self.os, F.col("r")))
        return met.select("qid", "leaf")

    def entries_of(self, leaves: DataFrame, asked: DataFrame) -> DataFrame:
        met = self.entries.join(leaves, "leaf")  # grows with the batch: never sent to the driver
        if self.raw:
            return met.select("qid", "oid", "leaf")
        return met.join(F.broadcast(asked.drop("q")), "qid").where(in_ball(self.coords.base, F.col("r"), slack_of(self.os, F.col("r")))).select("qid", "oid", "leaf")

    def candidates(self, queries: DataFrame) -> DataFrame:
        asked = self._asked(queries)
        return self.entries_of(self.leaves(asked), asked).select("qid", "oid")

    def range(self, queries: DataFrame, r: float | None = None) -> Search:
        asked = self._asked(with_radius(queries, r))
        leaves = self.leaves(asked)
        pairs = self.entries_of(leaves, asked)
        m = 0 if self.raw else self.coords.base.m
        entries = self.entries.select("oid", F.col("leaf").alias("unit"), *([] if self.raw else self.names))
        rows = blocks.search(self.os, asked, r, entries, leaves.select(F.col("leaf").alias("unit"), "qid"), m)
        balls = None if self.raw else (self.coords.base.key(), bounds(self.coords.base, asked, slack_of(self.os, F.col("r"))))
        return Search(rows, pairs.select("qid", "oid"), 0 if self.raw else self.coords.base.m, touched=leaves, balls=balls)

    def knn(self, queries: DataFrame, k: int, method: str = "dive", fit: FractalFit | None = None, n: int | None = None) -> Search:
        if method == "radius":
            return knn_by_radius(self.coords, self.candidates, queries, k, fit, n, search=(lambda asked: self.range(asked).rows) if blocks.suits(self.os) else None)
        return self._shrinking(queries, k)

    def _shrinking(self, queries: DataFrame, k: int, rounds: tuple[int, ...] = (1, 8, 64)) -> Search:
        """Leaves are opened in the order of their gaps, in rounds that hold ``rounds[i] * k`` entries; every round's k-th
        distance shrinks the radius, which cuts leaves and entries of the next; the rest is a range with the last radius."""
        y = saved(self._asked(queries))
        order = Window.partitionBy("qid").orderBy("gap", "leaf")
        radius = saved(queries.select("qid", "q", F.lit(float("inf")).alias("r")))
        measured = opened = None
        for part in rounds:
            now = y.join(radius.select("qid", "r"), "qid")
            near = self.directory.crossJoin(F.broadcast(now.drop("q"))).select("qid", "leaf", "n", "r", self._gap().alias("gap")).where(F.col("gap") <= F.col("r") + slack_of(self.os, F.col("r")))
            before = F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
            first = saved(near.withColumn("before", before).where(F.col("before") < part * k).select("qid", "leaf"))
            probes = saved(self.entries_of(first, now).select("qid", "oid"))
            found = kth(refine(self.os, probes, queries), k, "dist").withColumnRenamed("r", "found")
            radius = saved(radius.join(found, "qid", "left").select("qid", "q", F.least("r", "found").alias("r")))
            measured = probes if measured is None else measured.union(probes)
            opened = first if opened is None else opened.union(first)
        last = self.range(widened(self.os, radius))
        return Search(ranked(last.rows, k), last.refined.union(measured).distinct(), last.per_query, touched=last.touched.union(opened).distinct())

    def insert(self, new: ObjectSet) -> BoxIndex:
        """New objects go to delta leaves with boxes of their own (numbers below zero); compact() packs them."""
        if self.raw:
            raise ValueError("delta leaves are for focal coordinates")
        more = compute(new, self.coords.base)
        least = self.directory.agg(F.least(F.min("leaf"), F.lit(0))).first()[0]
        delta = more.df.select("oid", *self.names).withColumn("leaf", F.lit(least - 1) - F.floor(F.col("c1") * 0).cast("long"))
        os = ObjectSet(self.os.df.select("oid", "payload").unionByName(new.df.select("oid", "payload")), self.os.metric, self.os.dim)
        coords = Coordinates(self.coords.df.select("oid", *self.names).unionByName(more.df.select("oid", *self.names)), os, self.coords.base)
        boxes = delta.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *_bounds(self.names)).withColumn("node", F.col("leaf"))
        return BoxIndex(coords, self.entries.unionByName(delta), self.directory.unionByName(boxes), self.names, self.cap, self.fanout)

    def delta_share(self) -> float:
        row = self.directory.agg(F.sum(F.when(F.col("leaf") < 0, F.col("n"))), F.sum("n")).first()
        return (row[0] or 0) / row[1] if row[1] else 0.0

    def compact(self, limit: float = 0.1) -> BoxIndex:
        return build(self.coords, self.cap, self.fanout) if self.delta_share() > limit else self

    def reorder_objects(self, path: str | None = None) -> DataFrame:
        """The object file in leaf order: (oid, payload, leaf), clustered by leaf."""
        return saved(self.os.df.select("oid", "payload").join(self.entries.select("oid", "leaf"), "oid").repartitionByRange("leaf").sortWithinPartitions("leaf", "oid"), path)

    def pages(self, order: str, cap: int) -> DataFrame:
        """(oid, page): logical pages of cap objects, in leaf order or in order of arrival (oid).

        Where payloads are stored, c1..cm come along, and the page's metadata name the foci: see page_counts."""
        rows = self.entries.select("oid", "leaf") if self.objects is None else self.objects
        if order == "leaf":
            before = F.coalesce(F.sum("n").over(Window.orderBy("leaf").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
            first = F.broadcast(self.directory.select("leaf", before.alias("__before")))  # a row per leaf
            inside = F.row_number().over(Window.partitionBy("leaf").orderBy("oid")) - 1
            numbered = rows.withColumn("__in", inside).join(first, "leaf").withColumn("number", F.col("__in") + F.col("__before"))
        else:
            numbered = ordered_number(rows.drop("leaf"), "oid")
        page = F.floor(F.col("number") / cap)
        if self.objects is None:
            return numbered.select("oid", page.alias("page"))
        return numbered.select("oid", page.alias("page", metadata={"objects": cap, "foci": self.coords.base.key()}), *distances(self.os, self.coords.base))

    def levels(self) -> DataFrame:
        """Upper levels: (level, node, n, boxes), by fan-out until one level has at most 64 nodes."""
        frame, out, level = self.directory.select(F.col("leaf").alias("node"), "n", *(f"{p}{i + 1}" for i in range(len(self.names)) for p in ("lo", "hi"))), None, 0
        while True:
            here = frame.withColumn("level", F.lit(level))
            out = here if out is None else out.unionByName(here)
            if frame.count() <= 64:
                return out
            up = frame.withColumn("node", F.floor(F.col("node") / self.fanout).cast("long"))
            frame = saved(up.groupBy("node").agg(F.sum("n").alias("n"), *(f(f"{p}{i + 1}").alias(f"{p}{i + 1}") for i in range(len(self.names)) for f, p in ((F.min, "lo"), (F.max, "hi")))))
            level += 1


def _packed(frame: DataFrame, names: list[str], cap: int, order: str, n: int, keep: list[str]) -> DataFrame:
    leaves = max(1, -(-n // cap))
    if order == "zorder":
        tiled = _z_key(frame, names)
    else:
        axes = min(len(names), 3)
        tiled = _tiles(frame, names[:axes], math.ceil(leaves ** (1 / axes)))
    last = names[min(3, len(names) - 1)]
    slim = tiled.select(*dict.fromkeys([*keep, "tile", last, "oid"]))
    return ordered_number(slim, "tile", last, "oid", keep=keep).withColumn("leaf", F.floor(F.col("number") / cap).cast("long")).drop("number")


def build(coords: Coordinates, cap: int = 256, fanout: int = 32, order: str = "str", path: str | None = None) -> BoxIndex:
    """Payloads of few dimensions, where they come with the coordinates, are stored instead of them: they are smaller."""
    if coords.payload and coords.os.metric.kind == "vector" and (coords.os.dim or LIGHT + 1) <= LIGHT:
        return _index(coords, coords.df.select("oid", "payload", *coords.names), coords.names, cap, fanout, order, False, path)
    frame = saved(coords.df.select("oid", *coords.names))
    return _index(Coordinates(frame, coords.os, coords.base), frame, coords.names, cap, fanout, order, False, path)


def build_raw(os: ObjectSet, cap: int = 256, fanout: int = 32, order: str = "str", path: str | None = None) -> BoxIndex:
    """The baseline over attributes: vectors under an L_p metric only."""
    if os.metric.kind != "vector" or "p" not in os.metric.options:
        raise ValueError("raw boxes need vectors and an L_p metric")
    names = [f"v{i + 1}" for i in range(os.dim)]
    frame = saved(os.df.select("oid", *(F.get("payload", F.lit(i)).alias(c) for i, c in enumerate(names))))
    return _index(Coordinates(frame, os, FociBase([], [], os.metric.name, os.dim)), frame, names, cap, fanout, order, True, path)


def _index(coords, frame, names, cap, fanout, order, raw, path) -> BoxIndex:
    light = "payload" in frame.columns
    entries = _packed(frame, names, cap, order, frame.count(), ["oid", "payload"] if light else ["oid", *names])
    objects = entries if light else None
    if light:
        entries = entries.select("oid", *distances(coords.os, coords.base), "leaf")
    if path:
        entries = saved(entries.repartitionByRange("leaf").sortWithinPartitions("leaf"), path)
    directory = saved(entries.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *_bounds(names)).withColumn("node", F.floor(F.col("leaf") / fanout).cast("long")))
    return BoxIndex(coords, entries, directory, names, cap, fanout, raw, objects)
