"""Pages of the candidates of a query batch, counted without a row for every candidate.

A candidate is an object whose coordinates lie within the bounds of a query, so pages that come with the coordinates of
their objects need no pairs: a task takes its rows in chunks, deals a chunk into blocks of near objects, meets each block
with the queries whose bounds meet its box, and marks (query, page) in a matrix of bounded size. Pages whose objects are all
in one chunk are counted there, others leave as (query, page) and are told apart in a shuffle; in page order these are the
first and the last of a chunk. Only the query batch is broadcast.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .scan import Search

ROWS = 524_288  # objects of a chunk
BLOCK = 256
MARKS = 16_777_216  # (query, page) at once
AXES = 3  # a chunk is dealt by


def counts(search: Search, page_of: DataFrame) -> DataFrame | None:
    """(qid, object_pages), or None where page_of does not hold coordinates by the search's foci."""
    if search.balls is None or "page" not in page_of.columns:
        return None
    key, balls = search.balls
    about = page_of.schema["page"].metadata
    m = (len(balls.columns) - 1) // 2
    names = [f"c{j + 1}" for j in range(m)]
    if not m or about.get("foci") != key or not set(names) <= set(page_of.columns):
        return None
    asked = balls.dropna(subset=balls.columns[1:]).toArrow()
    qids = asked["qid"].combine_chunks()
    lo, hi = (np.array([asked[f"{side}{j + 1}"].to_numpy() for j in range(m)]).reshape(m, -1) for side in ("lo", "hi"))
    order = np.concatenate([*_blocks((lo + hi) / 2, BLOCK), np.zeros(0, dtype=np.int64)])
    times = Counter(qids.to_pylist())
    single = np.array([times[q] == 1 for q in qids.to_pylist()], dtype=bool)
    task = _task(qids, order, lo[:, order], hi[:, order], single, int(about["objects"]), names)
    found = page_of.select("page", *names).mapInArrow(task, StructType([balls.schema["qid"], StructField("page", LongType()), StructField("n", LongType())]))
    part = found.groupBy("qid", "page").agg(F.when(F.col("page").isNull(), F.sum("n")).otherwise(F.lit(1)).alias("n"))
    return part.groupBy("qid").agg(F.sum("n").alias("object_pages"))


def _blocks(c: np.ndarray, size: int) -> list[np.ndarray]:
    """Positions of the columns of c in tiles of about size, by the first axes in turn."""
    n, axes = c.shape[1], min(AXES, len(c))
    if not n:
        return []
    slabs = math.ceil(max(1.0, n / size) ** (1 / axes))
    parts = [np.arange(n)]
    for axis in range(axes):
        parts = [p for whole in parts for p in np.array_split(whole[np.argsort(c[axis][whole], kind="stable")], slabs) if len(p)]
    return parts


def _task(qids, order, lo, hi, single, cap, names):
    """order: the queries in which lo, hi (axis, query) are given; single: queries (as in qids) whose id occurs once."""

    def run(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= ROWS:
                yield from chunk(pa.Table.from_batches(held))
                held, n = [], 0
        if n:
            yield from chunk(pa.Table.from_batches(held))

    def out(at, pages, n):
        return pa.RecordBatch.from_arrays([qids.take(pa.array(order[at])), pa.nulls(len(at), pa.int64()) if pages is None else pa.array(pages), pa.array(n, pa.int64())], names=["qid", "page", "n"])

    def chunk(rows):
        pages, slot, size = np.unique(rows["page"].to_numpy(), return_inverse=True, return_counts=True)
        first = np.argsort(size != cap, kind="stable")  # whole pages come first
        place = np.empty(len(first), dtype=np.int64)
        place[first] = np.arange(len(first))
        pages, slot, whole = pages[first], place[slot], int((size == cap).sum())
        c = np.array([rows[x].to_numpy() for x in names])
        fine = np.flatnonzero(~np.isnan(c).any(axis=0))  # null coordinates are in no ball
        c, slot = c[:, fine], slot[fine]
        blocks = _blocks(c, BLOCK)
        if not blocks:
            return
        at = np.concatenate(blocks)
        c, slot = np.ascontiguousarray(c[:, at]), slot[at]
        ends = np.cumsum([len(b) for b in blocks])
        starts = ends - [len(b) for b in blocks]
        low, high = np.minimum.reduceat(c, starts, axis=1), np.maximum.reduceat(c, starts, axis=1)
        width = max(1, min(len(order), MARKS // len(pages)))
        marks = np.empty((width, len(pages)), dtype=bool)
        for a in range(0, len(order), width):
            x, y = lo[:, a : a + width], hi[:, a : a + width]
            hit = marks[: x.shape[1]]
            hit[:] = False
            any_ = False
            for k in np.flatnonzero(((low <= y.max(axis=1, keepdims=True)) & (high >= x.min(axis=1, keepdims=True))).all(axis=0)):
                met = np.flatnonzero((x[0] <= high[0, k]) & (y[0] >= low[0, k]))
                for j in range(1, len(names)):
                    met = met[(x[j, met] <= high[j, k]) & (y[j, met] >= low[j, k])]
                if not len(met):
                    continue
                any_ = True
                block = c[:, starts[k] : ends[k], None]
                inside = (block[0] >= x[0, met]) & (block[0] <= y[0, met])
                for j in range(1, len(names)):
                    inside &= block[j] >= x[j, met]
                    inside &= block[j] <= y[j, met]
                e, q = np.nonzero(inside)
                hit[met[q], slot[starts[k] + e]] = True
            if not any_:
                continue
            one = single[order[a : a + width]]
            n = np.count_nonzero(hit[:, :whole], axis=1) * one
            some = np.flatnonzero(n)
            yield out(a + some, None, n[some])
            hit[one, :whole] = False
            if whole and one.all():
                q, p = np.nonzero(hit[:, whole:])
                p = p + whole
            else:
                q, p = np.nonzero(hit)
            yield out(a + q, pages[p], np.ones(len(q), dtype=np.int64))

    return run
