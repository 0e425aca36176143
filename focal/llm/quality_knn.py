"""Quality by nearest-neighbour voting over latent-semantic vectors.

Terms of a text: its lower-cased words, the surface shapes of its words (runs of
upper case, lower case, digits, and each other sign, collapsed) and a mark for a word
that repeats the one before.  Terms are hashed into a fixed number of cells, weighted
by (1 + ln tf) * idf and projected on the leading right singular vectors of the
labelled rows' matrix.  The labelled vectors are broadcast (at most ``2 * PER_CLASS``
of ``DIMS`` floats, a documented bound); every document gets its exact cosines with
all of them, in blocks, and the ``NEIGHBOURS`` nearest vote with their similarity.

Fitting reads at most ``PER_CLASS`` labelled rows and ``CLASS_CHARS`` characters a class:
those with the smallest hash of the id, texts up to ``MAX_ROW_CHARS`` characters before
longer ones (the first row always counts).  Scoring reads every
text whole.  Labels, language, source and id never enter a score.

Defined cases: a text without words, or without a neighbour of positive similarity,
scores 0.5, or the label if only one class was learned; no labelled rows at all: 0.5; several labels for one id: the
lowest counts; null labels and null ids teach nothing; equal similarities: the
neighbour first in the order of hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V

CELLS = 1 << 13
DIMS = 64
PER_CLASS = 1500
NEIGHBOURS = 15
MAX_ROW_CHARS = 20_000
CLASS_CHARS = 30_000_000
SHAPE_WEIGHT = 3.0
RESULT = "doc_id long, held_out boolean, score double, predicted int, nearest double"

_CLASS = np.arange(256, dtype=np.uint8)
_CLASS[65:91] = 65
_CLASS[97:123] = 97
_CLASS[48:58] = 48
_CLASS[128:] = 97


def terms(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct (row, cell) pairs and their counts; shapes and marks live in the upper half of the cells."""
    starts, ends, first = V.split_words(raw, offsets)
    if not len(starts):
        return (np.zeros(0, np.int64),) * 3
    row = V.run_index(np.diff(first))
    h = V.word_hashes(V.LOWER[raw], starts, ends)
    half = CELLS // 2
    word = (h % np.uint64(half)).astype(np.int64)
    kind = _CLASS[raw]
    fresh = np.ones(len(raw), bool)
    fresh[1:] = kind[1:] != kind[:-1]
    fresh[starts] = True
    fresh &= ~V.SPACE[raw]
    upto = np.concatenate([[0], np.cumsum(fresh)])
    shape = (V.word_hashes(kind[fresh], upto[starts], upto[ends]) % np.uint64(half - 1)).astype(np.int64) + half
    again = np.flatnonzero((h[1:] == h[:-1]) & (row[1:] == row[:-1])) + 1
    key = np.concatenate([row * CELLS + word, row * CELLS + shape, row[again] * CELLS + (CELLS - 1)])
    key, tf = np.unique(key, return_counts=True)
    return key // CELLS, key % CELLS, tf


class Model:
    def __init__(self, weight, axes, vectors, labels, base):
        self.weight, self.axes, self.vectors, self.labels, self.base = weight, axes, vectors, labels, base


def _weighted(cell: np.ndarray, tf: np.ndarray, weight: np.ndarray) -> np.ndarray:
    return ((1 + np.log(tf)) * weight[cell]).astype(np.float32)


def project(model: Model, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Unit latent vectors (zero for rows without terms)."""
    row, cell, tf = terms(raw, offsets)
    out = np.zeros((len(offsets) - 1, model.axes.shape[1]), np.float32)
    x = _weighted(cell, tf, model.weight)
    for a in range(0, len(row), 400_000):  # blocks bound the memory of the gathered axes
        r = row[a : a + 400_000]
        at = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]]))
        out[r[at]] += np.add.reduceat(model.axes[cell[a : a + 400_000]] * x[a : a + 400_000, None], at, axis=0)
    norm = np.sqrt((out * out).sum(1, keepdims=True))
    return out / np.where(norm > 0, norm, 1)


def fit(rows: list[tuple[str, int]], dims: int = DIMS) -> Model:
    """rows: (text, label), a bounded sample in the order that breaks ties."""
    labels = np.array([y for _, y in rows], np.int64)
    data = [t.encode() for t, _ in rows]
    raw = np.frombuffer(b"".join(data), np.uint8)
    offsets = np.cumsum([0] + [len(d) for d in data])
    row, cell, tf = terms(raw, offsets)
    df = np.bincount(cell, minlength=CELLS)
    weight = np.log((1 + len(rows)) / (1.0 + df))
    weight[CELLS // 2 :] *= SHAPE_WEIGHT
    weight[CELLS - 1] *= 2
    x = np.zeros((len(rows), CELLS), np.float32)
    x[row, cell] = _weighted(cell, tf, weight)
    norm = np.sqrt((x * x).sum(1, keepdims=True))
    x /= np.where(norm > 0, norm, 1)
    dims = max(1, min(dims, len(rows), CELLS))
    # leading right singular vectors, by subspace iteration from a fixed start
    basis = np.linalg.qr(np.random.default_rng(7).standard_normal((CELLS, dims + 8)).astype(np.float32))[0]
    for _ in range(6):
        basis = np.linalg.qr(x.T @ (x @ basis))[0]
    small = x @ basis
    _, _, turn = np.linalg.svd(small, full_matrices=False)
    axes = np.ascontiguousarray((basis @ turn.T)[:, :dims], np.float32)
    model = Model(weight, axes, np.zeros((0, dims), np.float32), labels, 0.5 if len(set(labels.tolist())) != 1 else float(labels[0]))
    model.vectors = project(model, raw, offsets) if rows else model.vectors
    return model


def vote(model: Model, vectors: np.ndarray, k: int = NEIGHBOURS) -> tuple[np.ndarray, np.ndarray]:
    """(score, highest similarity): similarity-weighted share of label 1 among the k nearest labelled vectors."""
    score, nearest = np.full(len(vectors), model.base), np.zeros(len(vectors))
    k = min(k, len(model.vectors))
    if not k:
        return score, nearest
    for a in range(0, len(vectors), 1024):
        block = vectors[a : a + 1024]
        cos = block @ model.vectors.T
        some = np.partition(cos, len(model.vectors) - k, axis=1)[:, -k:].min(1, keepdims=True)
        w = np.where(cos >= some, np.maximum(cos, 0), 0).astype(np.float64)
        over = np.flatnonzero((cos >= some).sum(1) > k)
        for i in over:  # ties at the last place: the first labelled rows count
            order = np.argsort(-cos[i], kind="stable")[:k]
            keep = np.zeros(cos.shape[1])
            keep[order] = np.maximum(cos[i][order], 0)
            w[i] = keep
        total = w.sum(1)
        score[a : a + 1024] = np.where(total > 0, (w @ model.labels) / np.where(total > 0, total, 1), model.base)
        nearest[a : a + 1024] = cos.max(1)
    return score, nearest


def sample(docs: DataFrame, labels: DataFrame, usable: Column, label: str = "quality", per_class: int = PER_CLASS, id_col: str = "doc_id", text_col: str = "text") -> list[tuple[str, int]]:
    """At most per_class labelled texts a class, by the hash of the id."""
    marks = labels.where(usable & F.col(id_col).isNotNull() & F.col(label).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.min(label).cast("int").alias("y")).withColumn("h", F.xxhash64("id"))
    sizes = {r["y"]: r["n"] for r in marks.groupBy("y").agg(F.count(F.lit(1)).alias("n")).where(F.col("y").isin(0, 1)).collect()}
    limit = F.lit(None).cast("long")
    for y, n in sizes.items():  # hashes are uniform: a bound that leaves a little more than wanted, then an exact cut
        share = min(1.0, (1.6 * per_class + 20) / n)
        limit = F.when(F.col("y") == y, F.lit(2**63 - 1 if share >= 1 else int(-(2**63) + share * 2**64)).cast("long")).otherwise(limit)
    few = marks.where(F.col("h") <= limit).select("id", "y", "h")  # about 3.2 * per_class rows: bounded
    texts = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.length(text_col).alias("size")).join(F.broadcast(few), "id")
    order = Window.partitionBy("y").orderBy(F.col("size") > MAX_ROW_CHARS, "h", "text")
    ranked = texts.withColumn("k", F.row_number().over(order)).where(F.col("k") <= per_class).withColumn("upto", F.sum("size").over(order)).where((F.col("upto") <= CLASS_CHARS) | (F.col("k") == 1))
    return [(r["text"], r["y"]) for r in ranked.orderBy("h", "text").collect()]


def score_documents(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", held: Column | None = None) -> DataFrame:
    def run(batches):
        for batch in batches:
            raw, offsets = V.text_bytes(batch.column(2))
            scores, near = [np.zeros(0)], [np.zeros(0)]
            for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
                s, n = vote(model, project(model, raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]))
                scores.append(s)
                near.append(n)
            s = np.clip(np.concatenate(scores), 0, 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= 0.5).astype(np.int32)), pa.array(np.concatenate(near).astype(np.float64))], names=["doc_id", "held_out", "score", "predicted", "nearest"])

    held = F.lit(False) if held is None else held
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), held.alias("held_out"), F.col(text_col).alias("text")).mapInArrow(run, RESULT)


def held_out(id_col: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def op3_quality_knn(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = fit(sample(docs, labels, ~held_out()))
    return score_documents(docs, model, held=held_out()).select("doc_id", "held_out", "score", "predicted")
