"""Local metric tree (F19-F20) and the tree with global foci on top.

Built top down and level by level: within every node that is too large, ``fanout``
representatives are drawn by md5 (split="far": the farthest objects), entries go to the nearest,
and each child keeps its covering radius and its distance to the parent's representative.
All nodes of a level are split by the same two joins.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet
from ..sources.store import saved
from . import blocks
from .coords import Coordinates, in_ball, of_query, slack_of
from .scan import Search, kth, ranked, refine, widened, with_radius

DEPTH = 12


@dataclass
class MetricTree:
    """nodes: level, node, parent, rep (payload), radius, d_parent, n; entries: oid, node (leaf), d (to its representative)."""

    os: ObjectSet
    nodes: DataFrame
    entries: DataFrame
    depth: int
    built: int  # distances spent
    coords: Coordinates | None = None
    boxes: DataFrame | None = None  # (node, lo/hi per focus) of every node

    def with_foci(self, coords: Coordinates) -> MetricTree:
        """The same tree; leaf entries and nodes are also tested against the query's focal region."""
        path = self.entries.join(coords.df.select("oid", *coords.names), "oid")
        up = self.nodes.select(F.col("node").alias("child"), "parent")
        level, boxes = path.select("node", *coords.names), None
        edges = [f(c).alias(f"{p}{j + 1}") for j, c in enumerate(coords.names) for f, p in ((F.min, "lo"), (F.max, "hi"))]
        again = [f(f"{p}{j + 1}").alias(f"{p}{j + 1}") for j in range(len(coords.names)) for f, p in ((F.min, "lo"), (F.max, "hi"))]
        here = saved(level.groupBy("node").agg(*edges))
        for _ in range(self.depth):
            boxes = here if boxes is None else boxes.unionByName(here)
            here = saved(here.join(up, F.col("node") == F.col("child")).where("parent is not null").groupBy("parent").agg(*again).withColumnRenamed("parent", "node"))
        names = [x for j in range(len(coords.names)) for x in (f"lo{j + 1}", f"hi{j + 1}")]
        whole = boxes.groupBy("node").agg(*(F.min(n).alias(n) if n.startswith("lo") else F.max(n).alias(n) for n in names))
        return MetricTree(self.os, self.nodes, path, self.depth, self.built, coords, saved(whole))

    def _descend(self, asked: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(leaf frontier (qid, leaf, dq), distances (qid, n)) of queries with r."""
        s = slack_of(self.os, F.col("r"))
        leaf_nodes = self.entries.select("node").distinct()
        frontier, leaves, spent = None, None, None
        for level in range(1, self.depth + 1):
            here = self.nodes.where(F.col("level") == level)
            if frontier is None:
                met = here.crossJoin(F.broadcast(asked))
            else:
                # local pruning: no distance where the parent's distances already rule the child out
                met = here.join(frontier.select("qid", F.col("node").alias("parent"), "dp"), "parent").join(F.broadcast(asked), "qid").where(F.abs(F.col("dp") - F.col("d_parent")) <= F.col("r") + F.col("radius") + s)
            if self.boxes is not None:
                met = met.join(self.boxes, "node").where(_boxes_meet(self.coords.base.m, s))
            met = saved(met.select("qid", "node", "r", "radius", self.os.distance(F.col("rep"), F.col("q")).alias("dp")))
            spent = met.select("qid") if spent is None else spent.union(met.select("qid"))
            frontier = saved(met.where(F.col("dp") <= F.col("r") + F.col("radius") + s).select("qid", "node", "dp"))
            ended = frontier.join(leaf_nodes, "node", "left_semi")
            leaves = ended if leaves is None else leaves.unionByName(ended)
        return leaves.select("qid", F.col("node").alias("leaf"), F.col("dp").alias("dq")), spent.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))

    def range(self, queries: DataFrame, r: float | None = None) -> Search:
        asked = with_radius(queries, r)
        m = 0
        if self.coords is not None:
            asked, m = of_query(self.os, self.coords.base, asked), self.coords.base.m
        leaves, spent = self._descend(asked)
        leaves = saved(leaves)  # a row per query and leaf: shuffled, never sent to the driver
        met = self.entries.withColumnRenamed("node", "leaf").join(leaves, "leaf").join(F.broadcast(asked.drop("q")), "qid")
        s = slack_of(self.os, F.col("r"))
        fine = met.where(F.abs(F.col("dq") - F.col("d")) <= F.col("r") + s)
        if self.coords is not None:
            fine = fine.where(in_ball(self.coords.base, F.col("r"), s))
        pairs = fine.select("qid", "oid")
        entries = self.entries.select("oid", F.col("node").alias("unit"), "d", *(self.coords.names if self.coords is not None else []))
        rows = blocks.search(self.os, asked, r, entries, leaves.select(F.col("leaf").alias("unit"), "qid", "dq"), m)
        return Search(rows, pairs, m, spent, leaves.select("qid", "leaf"))

    def knn(self, queries: DataFrame, k: int) -> Search:
        """Dive along the nearest representatives for k candidates, then a range with their radius."""
        order = Window.partitionBy("qid").orderBy("dp", "node")
        frontier, dive = None, None
        for level in range(1, self.depth + 1):
            here = self.nodes.where((F.col("level") == level) & (F.col("n") >= k))
            met = here.crossJoin(F.broadcast(queries)) if frontier is None else here.join(frontier.select("qid", F.col("node").alias("parent")), "parent").join(F.broadcast(queries), "qid")
            best = saved(met.select("qid", "node", self.os.distance(F.col("rep"), F.col("q")).alias("dp")).withColumn("k", F.row_number().over(order)).where("k = 1").select("qid", "node", F.lit(level).alias("level")))
            frontier = best
            dive = best if dive is None else dive.unionByName(best)
        last = saved(dive.withColumn("k", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("level")))).where("k = 1").select("qid", "node"))
        down = last.select("qid", F.col("node").alias("top"), "node")
        reach, under = None, down
        for _ in range(self.depth):
            reach = under if reach is None else reach.unionByName(under)
            under = saved(self.nodes.select(F.col("parent").alias("node"), F.col("node").alias("child")).join(under, "node").select("qid", "top", F.col("child").alias("node")))
        probes = saved(self.entries.join(reach.distinct(), "node").select("qid", "oid"))
        radius = queries.join(kth(refine(self.os, probes, queries), k, "dist"), "qid", "left").withColumn("r", F.coalesce("r", F.lit(float("inf"))))
        found = self.range(saved(widened(self.os, radius)))
        return Search(ranked(found.rows, k), found.refined.union(probes).distinct(), found.per_query, found.nodes, found.touched)

    def without_overlap(self) -> MetricTree:
        """One pass of overlap reduction: a leaf's farthest entries move to a sibling leaf that covers them already.

        Ancestors keep covering them (siblings share the parent), and the leaf they leave gets a smaller radius.
        """
        leaf = self.nodes.join(self.entries.select("node").distinct(), "node", "left_semi").select("node", "parent", "rep", "radius")
        here = leaf.select(F.col("node").alias("from"), F.col("parent").alias("p1"), F.col("radius").alias("r1"))
        far = self.entries.select("oid", F.col("node").alias("from"), "d").join(here, "from").where((F.col("d") == F.col("r1")) & (F.col("d") > 0))
        met = far.join(leaf, F.col("p1").eqNullSafe(F.col("parent")) & (F.col("node") != F.col("from"))).join(self.os.df.select("oid", "payload"), "oid")
        near = met.withColumn("dd", self.os.distance(F.col("payload"), F.col("rep"))).where(F.col("dd") <= F.col("radius"))
        best = saved(near.groupBy("oid").agg(F.min(F.struct(F.col("dd").alias("d"), "node")).alias("b")).select("oid", F.col("b.node").alias("to"), F.col("b.d").alias("to_d")))
        rest = [c for c in self.entries.columns if c not in ("oid", "node", "d")]
        entries = saved(self.entries.join(best, "oid", "left").select("oid", F.coalesce("to", "node").alias("node"), F.coalesce("to_d", "d").alias("d"), *rest))
        size = entries.groupBy(F.col("node").alias("l")).agg(F.max("d").alias("lr"), F.count(F.lit(1)).alias("ln"))
        was = leaf.select(F.col("node").alias("w"))
        nodes = self.nodes.join(was, F.col("node") == F.col("w"), "left").join(size, F.col("node") == F.col("l"), "left")
        radius = F.when(F.col("w").isNull(), F.col("radius")).otherwise(F.coalesce("lr", F.lit(0.0)))
        count = F.when(F.col("w").isNull(), F.col("n")).otherwise(F.coalesce("ln", F.lit(0)))
        shrunk = saved(nodes.select("level", "node", "parent", "rep", radius.alias("radius"), "d_parent", count.alias("n")))
        tree = MetricTree(self.os, shrunk, entries, self.depth, self.built + met.count())
        return tree if self.coords is None else MetricTree(self.os, shrunk, entries.select("oid", "node", "d"), self.depth, tree.built).with_foci(self.coords)

    def sibling_overlap(self) -> DataFrame:
        """(level, nodes, mean_overlap): how many sibling balls an entry's node meets on average; 0 is a tree without overlap."""
        a = self.nodes.select("level", "parent", "node", "rep", "radius")
        b = a.select(F.col("parent").alias("p2"), F.col("node").alias("n2"), F.col("rep").alias("rep2"), F.col("radius").alias("r2"))
        met = a.join(b, F.col("parent").eqNullSafe(F.col("p2")) & (F.col("node") != F.col("n2")))
        cross = met.where(self.os.distance(F.col("rep"), F.col("rep2")) <= F.col("radius") + F.col("r2")).groupBy("level", "node").agg(F.count(F.lit(1)).alias("x"))
        return a.join(cross, ["level", "node"], "left").groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), F.avg(F.coalesce("x", F.lit(0))).alias("mean_overlap"))


def _boxes_meet(m: int, s: Column) -> Column:
    cond = F.lit(True)
    for j in range(1, m + 1):
        cond = cond & (F.col(f"hi{j}") >= F.col(f"y{j}") - F.col("r") - s) & (F.col(f"lo{j}") <= F.col(f"y{j}") + F.col("r") + s)
    return cond


def build(os: ObjectSet, cap: int = 256, fanout: int = 16, split: str = "md5") -> MetricTree:
    """split="far": the representatives of a node are the objects farthest from its own (of the root: from the first by md5)."""
    rows = os.df.select("oid", "payload").withColumn("node", F.lit(0).cast("long"))
    if split == "far":
        seed = os.df.select(F.col("payload").alias("seed")).orderBy(F.md5(F.concat(F.lit("t"), F.col("oid").cast("string"))), "oid").limit(1)
        rows = rows.crossJoin(F.broadcast(seed)).withColumn("d", os.distance(F.col("payload"), F.col("seed"))).drop("seed")
    else:
        rows = rows.withColumn("d", F.lit(0.0))
    rows = saved(rows)
    open_, closed, nodes = rows, None, None
    spent, level = 0, 0
    reps_of = rows.select(F.col("node").alias("up"), F.lit(None).cast(dict(rows.dtypes)["payload"]).alias("up_rep")).limit(1)
    while level < DEPTH:
        level += 1
        keys = [F.round("d", 9).desc()] if split == "far" else []
        order = Window.partitionBy("node").orderBy(*keys, F.md5(F.concat(F.lit("t"), F.col("oid").cast("string"))), "oid")
        reps = open_.withColumn("k", F.row_number().over(order)).where(F.col("k") <= fanout).select(F.col("node").alias("up"), (F.col("node") * fanout + F.col("k")).alias("child"), F.col("payload").alias("rep"))
        reps = saved(reps.join(reps_of, "up", "left").withColumn("d_parent", F.when(F.col("up_rep").isNull(), 0.0).otherwise(os.distance(F.col("rep"), F.col("up_rep")))).drop("up_rep"))
        n_open, n_reps = open_.count(), reps.count()
        spent += n_open * min(fanout, n_reps)
        near = open_.select("oid", "payload", "node").join(F.broadcast(reps), F.col("node") == F.col("up")).select("oid", "payload", "child", os.distance(F.col("payload"), F.col("rep")).alias("dd"))
        placed = saved(near.groupBy("oid").agg(F.min(F.struct(F.col("dd").alias("d"), F.col("child").alias("node"))).alias("b"), F.first("payload").alias("payload")).select("oid", "payload", "b.node", "b.d"))
        stat = placed.groupBy("node").agg(F.max("d").alias("radius"), F.count(F.lit(1)).alias("n"))
        here = saved(stat.join(reps, F.col("node") == F.col("child")).select(F.lit(level).alias("level"), "node", F.when(F.lit(level) > 1, F.col("up")).alias("parent"), "rep", "radius", "d_parent", "n"))
        nodes = here if nodes is None else nodes.unionByName(here)
        big = here.where((F.col("n") > cap) & (F.col("radius") > 0)).select("node")
        leaf = placed.join(F.broadcast(big), "node", "left_anti").select("oid", "node", "d")
        closed = leaf if closed is None else closed.unionByName(leaf)
        if not big.limit(1).count() or level == DEPTH:
            if level == DEPTH:
                closed = closed.unionByName(placed.join(F.broadcast(big), "node", "left_semi").select("oid", "node", "d"))
            break
        open_ = saved(placed.join(F.broadcast(big), "node", "left_semi"))
        reps_of = here.select(F.col("node").alias("up"), F.col("rep").alias("up_rep"))
    return MetricTree(os, saved(nodes), saved(closed), level, spent)


class FocalAccess:
    """Puts foci on any access path: base.candidates(queries) narrowed by the focal region, then refined."""

    def __init__(self, base, coords: Coordinates):
        self.base, self.coords = base, coords

    def candidates(self, asked: DataFrame) -> DataFrame:
        y = F.broadcast(of_query(self.coords.os, self.coords.base, asked).drop("q"))
        found = self.base.candidates(asked).join(self.coords.df, "oid").join(y, "qid")
        return found.where(in_ball(self.coords.base, F.col("r"), slack_of(self.coords.os, F.col("r")))).select("qid", "oid")

    def range(self, queries: DataFrame, r: float | None = None) -> Search:
        asked = with_radius(queries, r)
        pairs = self.candidates(asked)
        if hasattr(self.base, "leaves"):
            leaves = self.base.leaves(self.base._asked(asked))
            entries = self.base.entries.select("oid", F.col("leaf").alias("unit")).join(self.coords.df.select("oid", *self.coords.names), "oid")
            rows = blocks.search(self.coords.os, of_query(self.coords.os, self.coords.base, asked), r, entries, leaves.select(F.col("leaf").alias("unit"), "qid"), self.coords.base.m)
            return Search(rows, pairs, self.coords.base.m)
        rows = refine(self.coords.os, pairs, asked).where(F.col("dist") <= F.col("r")).select("qid", "oid", "dist")
        return Search(rows, pairs, self.coords.base.m)
