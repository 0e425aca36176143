"""Range search of entries against query batches, with payloads carried along instead of fetched for every pair.

Vectors of many dimensions (``suits``) are tested block against block: entries of one unit
(an index leaf, or a share of a scan by hash) and up to ``QUERIES`` queries make one row,
whose distances are a matrix product; pairs that it leaves near the radius are measured
exactly. Texts under the edit distance are scanned block against block too
(``edit_blocks.py``; few pairs, and texts of more than ``LONGEST`` characters, pair by pair). All other
objects are tested pair by pair in the JVM, where a bound on the distance comes first; scans
of vectors of few dimensions meet queries by cells of their own coordinates, which differ by
no more than the distance (L-infinity skips nulls and is left out), others by cells of their distances to foci.
Sets within a Jaccard distance under 1 meet by the rarest elements of the query, one of which they must hold. No way moves a row for every candidate.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.datasets import ObjectSet
from ..sources.store import saved
from . import edit_blocks
from .coords import in_ball, slack_of

ENTRIES = 512  # of a unit of a scan
QUERIES = 256  # of a block
PAIRS = 16_384  # measured at once
TASK = 4_000_000  # pairs of a task, as far as the number of tasks goes: its rows make one Arrow batch
AXES, CELLS = 3, 8  # foci whose cells a scan of a batch is dealt by, if their axis is that many radii long
GRID_DIM, GRID_AXES = 8, 4  # vectors of at most so many dimensions are dealt by cells of so many of them
BROADCAST_QUERIES = 50_000
BROADCAST_CELLS = 1_000  # queries, each in up to 81 cells
BROADCAST_PAIRS = 1_000_000  # of an id and an element, or of two ids
WIDE = 32  # dimensions
TEXTS, TEXT_QUERIES, TEXT_TASK = (256, 4096), 1024, 64_000_000  # ENTRIES (least and most), QUERIES and TASK of a scan of texts
FEW_PAIRS = 1 << 20  # of texts: the JVM compares them before Python workers would have started


def suits(os: ObjectSet) -> bool:
    return os.dim is not None and os.dim > WIDE and os.metric.name == "l2" and dict(os.df.dtypes)["oid"] in ("bigint", "int", "smallint", "tinyint")


def search(os: ObjectSet, asked: DataFrame, r: float | None = None, entries: DataFrame | None = None, hits: DataFrame | None = None, m: int = 0, mode: str = "box") -> DataFrame:
    """(qid, oid, dist) within the radius of each query.

    asked: qid, q, r, y1..ym; entries: oid, c1..cm, and with hits (unit, qid) a unit and d (distance to the
    unit's representative), tested against dq of a hit, where there is one. Without hits every query meets every entry.
    """
    if suits(os):
        return _blocks(os, asked, None if entries is None else entries.drop("payload"), hits, m, mode)
    objects = os.df.select("oid", "payload")
    full = objects if entries is None else entries if "payload" in entries.columns else entries.join(objects, "oid")
    if hits is None and os.metric.name == "edit":
        return _texts(os, full, asked, r, m)
    return _tested(os, full, asked, r, hits, m)


def _tested(os: ObjectSet, full: DataFrame, asked: DataFrame, r: float | None, hits: DataFrame | None, m: int) -> DataFrame:
    s = slack_of(os, F.col("r"))
    cond = in_ball(None, F.col("r"), s, m) if m else F.lit(True)
    if hits is None:
        tasks = 4 * os.df.sparkSession.sparkContext.defaultParallelism
        met = _by_attributes(os, full, asked, r, cond) if r and os.dim is not None and os.dim <= GRID_DIM and os.metric.options.get("p", math.inf) < math.inf else None
        if r is not None and r < 1 and os.metric.name == "jaccard":
            met = _by_elements(full, asked, r, cond)
        if met is None and r and m and os.metric.name != "edit":
            met = _by_cells(full, asked, r, m, cond)
        met = full.repartition(tasks).join(F.broadcast(asked), cond) if met is None else met
    else:
        if "dq" in hits.columns:
            cond = cond & (F.abs(F.col("dq") - F.col("d")) <= F.col("r") + s)
        few = asked.limit(BROADCAST_QUERIES + 1).count() <= BROADCAST_QUERIES
        met = full.join(hits, "unit").join(F.broadcast(asked) if few else asked, "qid").where(cond)
    if r is not None and os.metric.name == "edit":
        met = met.where(F.levenshtein("payload", "q", int(r)) >= 0)  # banded
    return met.select("qid", "oid", "r", os.distance(F.col("payload"), F.col("q")).alias("dist")).where(F.col("dist") <= F.col("r")).select("qid", "oid", "dist")


def _by_cells(full: DataFrame, asked: DataFrame, r: float, m: int, cond: Column) -> DataFrame | None:
    """Entries met with queries by equal cells of the first foci's axes; None where the radius is wide against all of them."""
    axes = range(1, min(m, AXES) + 1)
    ends = full.agg(*(f(f"c{j}").alias(f"{n}{j}") for j in axes for f, n in ((F.min, "lo"), (F.max, "hi")))).first()
    axes = [j for j in axes if ends[f"lo{j}"] is not None and ends[f"hi{j}"] - ends[f"lo{j}"] >= CELLS * r]
    if not axes:
        return None
    reach = r + 2e-9 * max(1.0, r)  # at least the radius with its slack
    cell = lambda c: F.floor(c / (2 * reach))
    far = asked
    for j in axes:
        far = far.withColumn(f"cell{j}", F.explode(F.sequence(cell(F.col(f"y{j}") - reach), cell(F.col(f"y{j}") + reach))))
    near = full.select("*", *(cell(F.col(f"c{j}")).alias(f"cell{j}") for j in axes))
    return near.join(far, [f"cell{j}" for j in axes]).where(cond)


def _by_elements(full: DataFrame, asked: DataFrame, r: float, cond: Column) -> DataFrame:
    """Sets met with queries that share enough elements: at least (1 - r) of the query's, so one of all but that many, less one.

    The elements taken are those that fewest queries have. Elements meet by hash, an equal one only adds a pair to test;
    empty sets have an element of their own.
    """
    marks = lambda s: F.when(F.size(s) == 0, F.array(F.lit(0).cast("long"))).otherwise(F.array_distinct(F.transform(s, lambda x: F.xxhash64(x))))
    small = lambda pairs: F.broadcast(pairs) if pairs.limit(BROADCAST_PAIRS + 1).count() <= BROADCAST_PAIRS else pairs
    n = F.size(F.array_distinct("q"))
    take = F.greatest(F.lit(1), n + 1 - F.greatest(F.lit(1), F.ceil(n * (1 - r) - 1e-6)))
    asked = saved(asked.withColumn("take", take))  # nor are distances to the foci computed again for every element or pair
    each = asked.select("qid", "take", F.explode(marks(F.col("q"))).alias("mark"))
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("heard", "mark"))
    heard = each.groupBy("mark").agg(F.count(F.lit(1)).alias("heard"))
    rare = saved(each.join(heard, "mark").withColumn("rank", rank).where(F.col("rank") <= F.col("take")).select("qid", "mark"))
    met = saved(full.select("oid", F.explode(marks(F.col("payload"))).alias("mark")).join(small(rare), "mark").select("qid", "oid").distinct())
    return full.join(small(met), "oid").join(asked, "qid").where(cond)


def _by_attributes(os: ObjectSet, full: DataFrame, asked: DataFrame, r: float, cond: Column) -> DataFrame | None:
    """Entries met with queries by equal cells of the axes that are longest against the radius; None where none is long enough."""
    at = [F.get("payload", F.lit(k)) for k in range(os.dim)]
    ends = full.agg(*(f(x).alias(f"{n}{k}") for k, x in enumerate(at) for f, n in ((F.min, "lo"), (F.max, "hi")))).first()
    length = {k: ends[f"hi{k}"] - ends[f"lo{k}"] for k in range(os.dim) if ends[f"lo{k}"] is not None}
    axes = sorted((k for k, x in length.items() if x >= CELLS * r), key=lambda k: -length[k])[:GRID_AXES]
    if not axes:
        return None
    reach = r + 2e-9 * max(1.0, r)  # at least the radius with its slack
    cell = lambda c: F.floor(c / reach)
    far, names = asked, [f"cell{i + 1}" for i in range(len(axes))]
    for name, k in zip(names, axes):
        y = F.get("q", F.lit(k))
        far = far.withColumn(name, F.explode(F.sequence(cell(y - reach), cell(y + reach))))
    near = full.select("*", *(cell(at[k]).alias(name) for name, k in zip(names, axes)))
    few = asked.limit(BROADCAST_CELLS + 1).count() <= BROADCAST_CELLS
    return near.join(F.broadcast(far) if few else far.hint("shuffle_hash"), names).where(cond)


def _texts(os: ObjectSet, full: DataFrame, asked: DataFrame, r: float | None, m: int) -> DataFrame:
    """Every text meets every query, shares of the texts against blocks of the queries."""
    size, longest = os.df.agg(F.count(F.lit(1)), F.max(F.length("payload"))).first()
    n, longest_q = asked.agg(F.count(F.lit(1)), F.max(F.length("q"))).first()
    if size * n <= FEW_PAIRS:
        return _tested(os, full, asked, r, None, m)
    cap = F.lit(edit_blocks.LONGEST)
    cores = os.df.sparkSession.sparkContext.defaultParallelism
    units = max(-(-size // TEXTS[1]), min(4 * cores, -(-size // TEXTS[0])), 1)
    tasks = min(units, max(4 * cores, -(-size * n // TEXT_TASK)))
    cs = [f"c{j + 1}" for j in range(m)]
    coords = F.array(*(F.col(c).cast("double") for c in cs)).alias("c") if m else F.array().cast("array<double>").alias("c")
    short = full.where(F.length("payload") <= cap).withColumn("unit", F.pmod(F.xxhash64("oid"), F.lit(units)))
    packed = short.repartition(tasks, "unit").groupBy("unit").agg(F.collect_list(F.struct("oid", "payload", coords)).alias("items"))
    ys = F.array(*(F.col(f"y{j + 1}").cast("double") for j in range(m))).alias("y") if m else F.array().cast("array<double>").alias("y")
    block = F.pmod(F.xxhash64("qid"), F.lit(max(1, -(-n // TEXT_QUERIES)))).alias("block")
    rows = asked.where(F.length("q") <= cap).select(block, F.struct("qid", "q", F.col("r").cast("double").alias("r"), ys).alias("s"))
    groups = rows.groupBy("block").agg(F.collect_list("s").alias("asked"))
    both = packed.crossJoin(F.broadcast(groups) if n <= BROADCAST_QUERIES else groups).select("items", "asked")
    schema = f"qid {dict(asked.dtypes)['qid']}, oid {dict(os.df.dtypes)['oid']}, dist double"

    def run(found):
        for batch in found:
            for i in range(batch.num_rows):
                one = batch.slice(i, 1)
                items, some = one.column(0).flatten(), one.column(1).flatten()
                bounds = (_matrix(items, "c", m), _matrix(some, "y", m)) if m else (None, None)
                yield from edit_blocks.batches(items, some, *bounds)

    out = both.mapInArrow(run, schema)
    if max(longest or 0, longest_q or 0) > edit_blocks.LONGEST:
        long_text, long_query = F.length("payload") > cap, F.length("q") > cap
        out = out.unionByName(_tested(os, full.where(long_text), asked, r, None, m)).unionByName(_tested(os, full.where(~long_text), asked.where(long_query), r, None, m))
    return out


def _blocks(os: ObjectSet, asked: DataFrame, entries: DataFrame | None, hits: DataFrame | None, m: int, mode: str) -> DataFrame:
    dim, size, n = os.dim, os.df.count(), asked.count()
    objects = os.df.select("oid", "payload").where(F.size("payload") == dim)
    full = objects if entries is None else objects.join(entries, "oid")
    if hits is None:
        units = max(1, -(-size // ENTRIES))
        full = full.withColumn("unit", F.pmod(F.xxhash64("oid"), F.lit(units)))
    cs = [f"c{j + 1}" for j in range(m)]
    coords = F.array(*(F.col(c).cast("double") for c in cs)).alias("c") if m else F.array().cast("array<double>").alias("c")
    d = F.col("d").cast("double").alias("d") if hits is not None and "dq" in hits.columns else F.lit(0.0).alias("d")
    tasks = max(4 * os.df.sparkSession.sparkContext.defaultParallelism, -(-size * n // TASK))
    packed = full.repartition(tasks, "unit").groupBy("unit").agg(F.collect_list(F.struct("oid", "payload", coords, d)).alias("items"))
    ys = F.array(*(F.col(f"y{j + 1}").cast("double") for j in range(m))).alias("y") if m else F.array().cast("array<double>").alias("y")
    block = F.pmod(F.xxhash64("qid"), F.lit(max(1, -(-n // QUERIES)))).alias("block")
    rows = asked.where(F.size("q") == dim).select(block, F.struct("qid", "q", F.col("r").cast("double").alias("r"), ys).alias("s"))
    batches = rows.groupBy("block").agg(F.collect_list("s").alias("asked"))
    batches = F.broadcast(batches) if n <= BROADCAST_QUERIES else batches
    if hits is None:
        both = packed.crossJoin(batches).select("items", "asked")
        both = both.withColumn("met", F.lit(None).cast("array<struct<qid:bigint,dq:double>>"))
    else:
        dq = F.col("dq").cast("double").alias("dq") if "dq" in hits.columns else F.lit(0.0).alias("dq")
        met = hits.select("unit", block, F.struct(F.col("qid").cast("long").alias("qid"), dq).alias("s")).groupBy("unit", "block").agg(F.collect_list("s").alias("met"))
        both = packed.hint("merge").join(met, "unit").join(batches, "block").select("items", "asked", "met")
    types = dict(asked.dtypes) | {"oid": dict(os.df.dtypes)["oid"]}
    schema = f"qid {types['qid']}, oid {types['oid']}, dist double"
    by_dq = hits is not None and "dq" in hits.columns

    def run(found):
        for batch in found:
            for i in range(batch.num_rows):
                one = batch.slice(i, 1)
                got = _pairs(one.column(0).flatten(), one.column(1).flatten(), one.column(2), dim, m, mode, by_dq)
                if got is not None:
                    yield got

    return both.mapInArrow(run, schema)


def _matrix(struct: pa.StructArray, name: str, width: int) -> np.ndarray:
    values = struct.field(name).flatten().to_numpy(zero_copy_only=False)
    return np.asarray(values, np.float64).reshape(len(struct), width)


def _pairs(items: pa.StructArray, asked: pa.StructArray, met: pa.ListArray, dim: int, m: int, mode: str, by_dq: bool):
    """Record batch (qid, oid, dist) of one unit and one block of queries."""
    x, q = _matrix(items, "payload", dim), _matrix(asked, "q", dim)
    r = np.asarray(asked.field("r").to_numpy(zero_copy_only=False), np.float64)
    s = 1e-9 * np.maximum(1.0, r)
    xx, qq = (x * x).sum(1), (q * q).sum(1)
    # rounding of the product moves a square by far less than this
    with np.errstate(invalid="ignore", over="ignore"):
        near = qq[:, None] + xx[None, :] - 2.0 * (q @ x.T) <= (r * r)[:, None] * (1 + 1e-9) + 1e-9 * (1.0 + qq[:, None] + xx[None, :])
    if met[0].is_valid:
        hit = met.flatten()
        ids = np.asarray(asked.field("qid").to_numpy(zero_copy_only=False))
        order = np.argsort(ids, kind="stable")
        at = order[np.searchsorted(ids[order], hit.field("qid").to_numpy(zero_copy_only=False))]
        on = np.zeros(len(q), bool)
        on[at] = True
        near &= on[:, None]
        if by_dq:
            dq = np.zeros(len(q))
            dq[at] = hit.field("dq").to_numpy(zero_copy_only=False)
            d = items.field("d").to_numpy(zero_copy_only=False)
            near &= np.abs(dq[:, None] - d[None, :]) <= (r + s)[:, None]
    if m:
        c, y = _matrix(items, "c", m), _matrix(asked, "y", m)
        near &= _within(c, y, r + s, mode)
    i, j = np.nonzero(near)
    out_i, out_j, out_d = [], [], []
    for a in range(0, len(i), PAIRS):
        p, o = i[a : a + PAIRS], j[a : a + PAIRS]
        diff = q[p] - x[o]
        dist = np.sqrt((diff * diff).sum(1))
        keep = dist <= r[p]
        out_i.append(p[keep])
        out_j.append(o[keep])
        out_d.append(dist[keep])
    if not out_i:
        return None
    i, j, dist = map(np.concatenate, (out_i, out_j, out_d))
    return pa.RecordBatch.from_arrays([asked.field("qid").take(pa.array(i)), items.field("oid").take(pa.array(j)), pa.array(dist)], names=["qid", "oid", "dist"])


def _within(c: np.ndarray, y: np.ndarray, r: np.ndarray, mode: str) -> np.ndarray:
    """(queries, entries): no focus rules the entry out. c (entries, m), y (queries, m), r with slack.

    box: every bound on every entry; intersect: the intervals of one ordered index per focus, intersected;
    residual: the shortest interval is read, its entries are tested against the other foci.
    """
    if mode == "box":
        out = np.ones((len(y), len(c)), bool)
        for k in range(c.shape[1]):
            out &= (c[None, :, k] >= (y[:, k] - r)[:, None]) & (c[None, :, k] <= (y[:, k] + r)[:, None])
        return out
    order = [np.argsort(c[:, k], kind="stable") for k in range(c.shape[1])]
    low = np.stack([np.searchsorted(c[o, k], y[:, k] - r, "left") for k, o in enumerate(order)], axis=1)
    high = np.stack([np.searchsorted(c[o, k], y[:, k] + r, "right") for k, o in enumerate(order)], axis=1)
    if mode == "intersect":
        out = np.ones((len(y), len(c)), bool)
        for k, o in enumerate(order):
            place = np.empty(len(o), np.int64)
            place[o] = np.arange(len(o))
            out &= (place[None, :] >= low[:, k][:, None]) & (place[None, :] < high[:, k][:, None])
        return out
    out = np.zeros((len(y), len(c)), bool)
    best = np.argmin(high - low, axis=1)
    for i, k in enumerate(best.tolist()):
        some = order[k][low[i, k] : high[i, k]]
        out[i, some] = ((c[some] >= y[i] - r[i]) & (c[some] <= y[i] + r[i])).all(axis=1)
    return out
