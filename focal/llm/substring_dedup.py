"""Substring deduplication: repeated fixed-length word windows are removed.

Every window of ``width`` consecutive words gets a Rabin-Karp hash; Spark decides
for each hash whether a document with a smaller id holds it too (the packed exchange
of ``cells``), and overlapping repeated windows merge into maximal intervals of
words.  Windows are judged on the input, never on what is left.

Chunks are ranges of ids, so "smaller id" is "earlier block" between blocks and is
decided locally within one.  A window is identified by 56 bits of one hash plus the
bucket, taken from a second hash: 56 + log2(buckets) bits, 66 at most.

Defined cases: null or empty text has no words; a text shorter than ``width`` words
has no window and keeps everything; rows with the same id are no source for each
other; a null id counts as larger than all ids (and is returned as null); extra
columns are ignored.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V

SECOND = 0xC2B2AE3D27D4EB4F
RESULT = "doc_id long, n_words long, n_removed long, removed_spans array<struct<first:int,last:int>>, kept_text string, kept_sha256 string"


def _to_chunks(bounds: np.ndarray):
    def run(batches):
        for batch in batches:
            ids = batch.column(0).fill_null(C.NO_ID).to_numpy()
            raw, offsets = V.text_bytes(batch.column(1))
            for a, b in V.row_slices(np.diff(offsets), 4 * C.SLICE_BYTES):
                chunk = np.searchsorted(bounds, ids[a:b], side="left")
                rows = []
                for c in np.unique(chunk).tolist():
                    at = np.flatnonzero(chunk == c) + a
                    data = b"".join(raw[offsets[i] : offsets[i + 1]].tobytes() for i in at.tolist())
                    rows.append((c, 1, 0, 0, None, C.pack_docs(ids[at], offsets[at + 1] - offsets[at], data)))
                yield C.cell_batch(rows)

    return run


def _windows(docs: C.Documents, a: int, b: int, width: int):
    """Word counts of documents a..b-1, and of each window: document, first word, two hashes."""
    raw, offsets = docs.join(a, b)
    starts, ends, first = V.split_words(raw, offsets)
    h = V.word_hashes(raw, starts, ends)
    n = len(h) - width + 1
    counts = np.diff(first)
    if n <= 0:
        none = np.zeros(0, np.int64)
        return counts, first, none, none.astype(np.uint64), none.astype(np.uint64)
    doc = V.run_index(counts)
    at = np.flatnonzero(doc[:n] == doc[width - 1 :])
    return counts, first, at, V.window_hashes(h, width)[at], V.window_hashes(h, width, SECOND)[at]


def _unique(one: np.ndarray, two: np.ndarray, buckets: int):
    """Sorted distinct keys by bucket, their limits, and the index of each window's key."""
    order, limits, key = C.cut(one, two, buckets)
    fresh = np.ones(len(key), bool)
    fresh[1:] = key[1:] != key[:-1]
    inner = limits[(limits > 0) & (limits < len(key))]
    fresh[inner] = True
    number = np.cumsum(fresh) - 1
    back = np.empty(len(key), np.int64)
    back[order] = number
    at = np.concatenate([[0], np.cumsum(fresh)])[limits]
    return key[fresh], at, back


def _emit(width: int, buckets: int):
    def on_chunk(chunk, _, parts):
        docs = C.Documents(parts)
        for k, (a, b) in enumerate(docs.blocks(C.SLICE_BYTES)):
            _, _, _, one, two = _windows(docs, a, b, width)
            if len(one):
                key, at, _ = _unique(one, two, buckets)
                yield C.cell_batch([(chunk, 0, k, j, None, C.pack_keys(key[at[j] : at[j + 1]])) for j in range(buckets) if at[j + 1] > at[j]])

    return lambda batches: C.by_chunk(batches, on_chunk)


class _Again(C.Rule):
    """Which keys occurred in an earlier block."""

    def read(self, data):
        keys = C.unpack_keys(data)
        return keys, np.zeros(len(keys), np.uint8)

    def write(self, keys, counts):
        return C.pack_keys(keys)

    def top(self, counts):
        return np.zeros(len(counts), np.uint8)

    def own(self, first, said):
        return (~first | (said > 0)).astype(np.uint8)

    def encode(self, said):
        return C.pack(np.packbits(said).tobytes())

    def decode(self, data, n):
        return np.unpackbits(np.frombuffer(C.unpack(data), np.uint8), count=n)


def _apply(width: int, buckets: int, with_text: bool):
    def on_chunk(chunk, answers, parts):
        docs = C.Documents(parts)
        for k, (a, b) in enumerate(docs.blocks(C.SLICE_BYTES)):
            counts, first, at, one, two = _windows(docs, a, b, width)
            total = int(counts.sum())
            edge = np.zeros(total + 1, np.int32)
            if len(one):
                key, limit, back = _unique(one, two, buckets)
                bad = np.zeros(len(key), bool)
                for j in range(buckets):
                    if (k, j) in answers:
                        n = int(limit[j + 1] - limit[j])
                        bad[limit[j] : limit[j + 1]] = np.unpackbits(np.frombuffer(C.unpack(answers[k, j]), np.uint8), count=n).astype(bool)
                # within the block: held by a document of it with a smaller id
                owner = docs.ids[a:b][V.run_index(counts)[at]]
                least = np.full(len(key), C.NO_ID)
                np.minimum.at(least, back, owner)
                hit = at[bad[back] | (owner > least[back])]
                np.add.at(edge, hit, 1)
                np.add.at(edge, hit + width, -1)
            gone = np.cumsum(edge[:-1]) > 0
            cols = [[] for _ in range(6)]
            for i in range(b - a):
                x, y = int(first[i]), int(first[i + 1])
                words, off = docs.text(a + i).split(), gone[x:y]
                n = int(off.sum())
                kept = b" ".join(compress(words, (~off).tolist()) if n else words)
                spans = []
                if n and with_text:
                    step = np.flatnonzero(np.diff(np.concatenate([[0], off.astype(np.int8), [0]])))
                    spans = [{"first": p, "last": q - 1} for p, q in step.reshape(-1, 2).tolist()]
                ident = int(docs.ids[a + i])
                for c, v in zip(cols, (None if ident == C.NO_ID else ident, y - x, n, spans, kept.decode() if with_text else None, hashlib.sha256(kept).hexdigest())):
                    c.append(v)
            span = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())]))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), span, pa.string(), pa.string()))], names=["doc_id", "n_words", "n_removed", "removed_spans", "kept_text", "kept_sha256"])

    return lambda batches: C.by_chunk(batches, on_chunk)


def remove_repeats(docs: DataFrame, width: int = 13, id_col: str = "doc_id", text_col: str = "text", with_text: bool = True) -> DataFrame:
    """One row per document: word count, words removed, their spans, the kept text and its digest."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    n, chars = C.sizes(rows)
    chunks = max(1, -(-chars // C.CHUNK_CHARS))
    buckets = max(1, -(-chars // (6 * C.BUCKET_HASHES)))
    bounds = np.zeros(0, np.int64)
    if chunks > 1:
        shares = [i / chunks for i in range(1, chunks)]
        cuts = rows.agg(F.percentile_approx("id", shares, max(10_000, 20 * chunks))).first()[0]
        bounds = np.unique(np.array(cuts or [], np.int64))
    fan, n_tasks = C.fan_of(buckets), C.tasks(chunks)
    packed = rows.mapInArrow(_to_chunks(bounds), C.DOCS).repartition(n_tasks, "chunk")
    cells = packed.sortWithinPartitions("chunk", "kind").mapInArrow(_emit(width, fan), C.CELLS)
    answers = C.settle(cells, _Again(), chunks, buckets)
    both = packed.unionByName(answers.repartition(n_tasks, "chunk"))
    return both.repartition(n_tasks, "chunk").sortWithinPartitions("chunk", "kind").mapInArrow(_apply(width, fan, with_text), RESULT)


def op5_substring_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return remove_repeats(docs, with_text=False).select("doc_id", "n_words", "n_removed", "kept_sha256")


OP5_SQL = r"""
WITH w AS (
  SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS i
  FROM (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents)
), g AS (
  SELECT doc_id, i, word, list(word) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN CURRENT ROW AND 12 FOLLOWING) AS run FROM w
), f AS (
  SELECT doc_id, i, array_to_string(run, ' ') AS run FROM g WHERE len(run) = 13
), m AS (
  SELECT run, min(doc_id) AS least FROM f GROUP BY run
), bad AS (
  SELECT f.doc_id, f.i FROM f JOIN m USING (run) WHERE m.least < f.doc_id
), last AS (
  SELECT w.doc_id, w.i, w.word, max(bad.i) OVER (PARTITION BY w.doc_id ORDER BY w.i ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS b
  FROM w LEFT JOIN bad ON bad.doc_id = w.doc_id AND bad.i = w.i
), per AS (
  SELECT doc_id, count(*) AS n_words, count(*) FILTER (b IS NOT NULL AND i - b < 13) AS n_removed,
    coalesce(string_agg(word, ' ' ORDER BY i) FILTER (b IS NULL OR i - b >= 13), '') AS kept
  FROM last GROUP BY doc_id
)
SELECT d.doc_id, coalesce(n_words, 0)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM documents d LEFT JOIN per USING (doc_id)
"""
