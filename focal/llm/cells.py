"""Packed exchange of per-document hashes: chunk of documents x bucket of hashes.

Counting every window or shingle of a corpus by ``explode`` moves one row per
window.  Here a task sorts the hashes of one block of documents, cuts them by
bucket and moves one binary cell per (block, bucket): about five and a half bytes
a hash.  The task that owns a bucket answers with one short cell per cell it got
(a bit or a byte for each hash, in the same order), and the block is read again to
apply the answers.  A block is a deterministic function of the documents of its
chunk (sorted by id, cut by number of hashes), so a lost task can be run again.

A block is dealt into at most ``FAN`` cells.  Where the corpus needs more buckets
(above some 6 GB), a task merges the cells of ``FAN`` chunks and one bucket and deals
their distinct keys on, level by level, and the answers come back the same way
(``settle``): cells keep some hundreds of keys and their number grows with the input,
not with its square.

A key's rows never meet anywhere: a hash occurs once per block however often its
documents repeat it, so a window shared by a third of all documents is a cell
entry like any other.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import vectext as V

SLICE_BYTES = 4_000_000
CHUNK_CHARS = 16_000_000
BUCKET_HASHES = 1_000_000
FAN = 1024  # cells of a block, chunks merged by one task
MAX_TASKS = 20_000  # a task takes its chunks or buckets one after the other
DOCS = "chunk int, kind int, block int, bucket int, id long, data binary"
CELLS = DOCS
NO_ID = 2**63 - 1  # rows without an id: after all others, equal to none that has one


def release() -> None:
    """Gives freed memory back to the system: Spark keeps its workers, and what each of them holds counts beside the JVM."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim:
        trim(0)


def pack(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(data)


def unpack(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def pack_keys(keys: np.ndarray) -> bytes:
    """Sorted 56-bit keys, by byte plane: the upper planes hardly cost anything."""
    parts = keys.view(np.uint8).reshape(-1, 8)[:, :7].T
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(parts).tobytes())


def unpack_keys(data: bytes) -> np.ndarray:
    return planes(unpack(data))


def pack_docs(ids: np.ndarray, lengths: np.ndarray, raw: bytes, extra: np.ndarray | None = None) -> bytes:
    head = np.array([len(ids), 0 if extra is None else 1], np.int64)
    return pack(head.tobytes() + ids.astype(np.int64).tobytes() + lengths.astype(np.int64).tobytes() + (b"" if extra is None else extra.astype(np.uint64).tobytes()) + raw)


def unpack_docs(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]:
    whole = unpack(data)
    n, more = np.frombuffer(whole, np.int64, 2)
    ids, lengths = np.frombuffer(whole, np.int64, n, 16), np.frombuffer(whole, np.int64, n, 16 + 8 * n)
    at = 16 + 16 * n
    extra = np.frombuffer(whole, np.uint64, n, at) if more else None
    return ids, lengths, np.frombuffer(whole, np.uint8, -1, at + 8 * n * more), extra


class Documents:
    """The documents of one chunk, sorted by id, from its packed parts."""

    def __init__(self, parts: list[bytes]):
        got = [unpack_docs(p) for p in parts]
        ids = np.concatenate([g[0] for g in got])
        self.raw = np.concatenate([g[2] for g in got])
        lengths = np.concatenate([g[1] for g in got])
        self.extra = np.concatenate([g[3] for g in got]) if got[0][3] is not None else None
        begin = np.cumsum(lengths) - lengths
        # ties (repeated ids) are put in the order of their bytes: the order of arrival may differ when a task runs again
        order = np.argsort(ids, kind="stable")
        if len(ids) > 1 and (np.diff(ids[order]) == 0).any():
            order = np.array(sorted(range(len(ids)), key=lambda i: (ids[i], self.raw[begin[i] : begin[i] + lengths[i]].tobytes())))
        self.ids, self.begin, self.lengths, self.order = ids[order], begin[order], lengths[order], order
        if self.extra is not None:
            self.extra = self.extra[order]

    def text(self, i: int) -> bytes:
        return self.raw[self.begin[i] : self.begin[i] + self.lengths[i]].tobytes()

    def join(self, a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
        """Bytes and offsets of documents a..b-1, in the order of ids."""
        raw = np.concatenate([self.raw[x : x + n] for x, n in zip(self.begin[a:b].tolist(), self.lengths[a:b].tolist())]) if b > a else np.zeros(0, np.uint8)
        return raw, np.concatenate([[0], np.cumsum(self.lengths[a:b])])

    def blocks(self, limit_bytes: int):
        """Runs of documents; documents of one id stay in one run."""
        start = total = 0
        n, lengths = len(self.ids), self.lengths.tolist()
        for i in range(n):
            if i > start and total + lengths[i] > limit_bytes and self.ids[i] != self.ids[i - 1]:
                yield start, i
                start, total = i, 0
            total += lengths[i]
        if start < n:
            yield start, n


def by_chunk(batches, on_chunk):
    """Streams rows sorted by (chunk, kind): gathers the rows of one chunk, then calls on_chunk(chunk, answers, parts)."""
    now, answers, parts = None, {}, []
    for batch in batches:
        cols = [batch.column(i) for i in range(6)]
        for chunk, kind, block, bucket, data in zip(cols[0].to_pylist(), cols[1].to_pylist(), cols[2].to_pylist(), cols[3].to_pylist(), cols[5]):
            if chunk != now:
                if parts:
                    yield from on_chunk(now, answers, parts)
                now, answers, parts = chunk, {}, []
                release()
            if kind:
                parts.append(data.as_py())
            else:
                answers[block, bucket] = data.as_py()
    if parts:
        yield from on_chunk(now, answers, parts)
    del answers, parts
    release()


def cell_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["chunk", "kind", "block", "bucket", "id", "data"])


def cut(hashes: np.ndarray, side: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, bucket limits, keys): hashes sorted by bucket and 56-bit key; the bucket comes from the second hash."""
    bucket = ((side >> V.U64(32)) * V.U64(buckets)) >> V.U64(32)
    key = hashes & V.U64(2**56 - 1)
    order = np.lexsort((key, bucket)) if buckets > 1 else np.argsort(key, kind="stable")
    key, bucket = key[order], bucket[order]
    return order, np.searchsorted(bucket, np.arange(buckets + 1, dtype=np.uint64)), key


class Rule:
    """What is asked about keys: how cells are read and written, and what a key's holders are told (one byte each)."""

    none = 0  # the answer that is not sent

    def read(self, data: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Keys of a cell and their counts."""
        raise NotImplementedError

    def write(self, keys: np.ndarray, counts: np.ndarray) -> bytes:
        raise NotImplementedError

    def top(self, counts: np.ndarray) -> np.ndarray:
        """The answer for each distinct key of a whole bucket."""
        raise NotImplementedError

    def own(self, first: np.ndarray, said: np.ndarray) -> np.ndarray:
        """The answer for each holder, from being the first of its node and from what the level above said."""
        return said

    def encode(self, said: np.ndarray) -> bytes:
        return pack(said.tobytes())

    def decode(self, data: bytes, n: int) -> np.ndarray:
        return np.frombuffer(unpack(data), np.uint8)


def _gather(held: list[tuple], rule: Rule, fan: int, level: int):
    """Cells of a node in the order of their sources: lengths, distinct keys dealt into fan parts, counts, limits, each entry's key, first entries."""
    got = [rule.read(r["data"]) for r in held]
    whole, counts = np.concatenate([k for k, _ in got]), np.concatenate([c for _, c in got]).astype(np.int64)
    order, limits, key = cut(whole, V.mix(whole ^ V.U64(level << 56)), fan)
    fresh = np.ones(len(key), bool)
    fresh[1:] = key[1:] != key[:-1]
    spot = np.flatnonzero(fresh)
    back = np.empty(len(key), np.int64)
    back[order] = np.cumsum(fresh) - 1
    first = np.zeros(len(key), bool)
    first[order[spot]] = True
    return [len(k) for k, _ in got], key[spot], np.add.reduceat(counts[order], spot), np.concatenate([[0], np.cumsum(fresh)])[limits], back, first


def _by_node(batches, names: tuple[str, ...], on_node):
    """Streams rows sorted by names: gathers the rows of one node, then yields on_node(node, rows)."""
    now, held = None, []
    for batch in batches:
        for r in batch.to_pylist():
            node = tuple(r[x] for x in names)
            if node != now and held:
                yield cell_batch(on_node(now, held))
                held = []
            now = node
            held.append(r)
    if held:
        yield cell_batch(on_node(now, held))
    del held
    release()


def _replies(held: list[dict], lengths: list[int], said: np.ndarray, rule: Rule) -> list[tuple]:
    rows, at = [], 0
    for r, n in zip(held, lengths):
        part = said[at : at + n]
        at += n
        if (part > rule.none).any():
            rows.append((r["chunk"], 0, r["block"], r["bucket"], None, rule.encode(part)))
    return rows


def _judge(rule: Rule, level: int):
    def on_node(_, held):
        lengths, _, counts, _, back, first = _gather(held, rule, 1, level)
        return _replies(held, lengths, rule.own(first, rule.top(counts)[back]), rule)

    return lambda batches: _by_node(batches, ("bucket",), on_node)


def _merge(rule: Rule, fan: int, level: int):
    def on_node(node, held):
        _, key, counts, at, _, _ = _gather(held, rule, fan, level)
        return [(node[0], 0, 0, node[1] * fan + j, None, rule.write(key[at[j] : at[j + 1]], counts[at[j] : at[j + 1]])) for j in range(fan) if at[j + 1] > at[j]]

    return lambda batches: _by_node(batches, ("g", "p"), on_node)


def _spread(rule: Rule, fan: int, level: int):
    def on_node(_, held):
        answers = {r["bucket"] % fan: r["data"] for r in held if not r["kind"]}
        held = [r for r in held if r["kind"]]
        lengths, key, _, at, back, first = _gather(held, rule, fan, level)
        said = np.full(len(key), rule.none, np.uint8)
        for j, data in answers.items():
            said[at[j] : at[j + 1]] = rule.decode(data, int(at[j + 1] - at[j]))
        return _replies(held, lengths, rule.own(first, said[back]), rule)

    return lambda batches: _by_node(batches, ("g", "p"), on_node)


def tasks(n: int) -> int:
    return max(1, min(n, MAX_TASKS))


def fan_of(buckets: int) -> int:
    """Cells a block is dealt into."""
    return min(buckets, FAN)


def settle(cells: DataFrame, rule: Rule, chunks: int, buckets: int) -> DataFrame:
    """Answers to the cells of all blocks, dealt into fan_of(buckets) buckets each."""
    return _settle(cells, rule, chunks, fan_of(buckets), -(-buckets // fan_of(buckets)), 1)


def _settle(cells: DataFrame, rule: Rule, chunks: int, paths: int, wanted: int, level: int) -> DataFrame:
    if wanted <= 1:
        return cells.repartition(tasks(paths), "bucket").sortWithinPartitions("bucket", "chunk", "block").mapInArrow(_judge(rule, level), CELLS)
    fan, groups = min(wanted, FAN), -(-chunks // FAN)
    n = tasks(groups * paths)
    lower = cells.withColumn("kind", F.lit(1)).withColumn("g", F.floor(F.col("chunk") / FAN).cast("int")).withColumn("p", F.col("bucket")).repartition(n, "g", "p")
    merged = lower.sortWithinPartitions("g", "p", "chunk", "block").mapInArrow(_merge(rule, fan, level), CELLS)
    upper = _settle(merged, rule, groups, paths * fan, -(-wanted // fan), level + 1)
    back = upper.withColumn("g", F.col("chunk")).withColumn("p", F.floor(F.col("bucket") / fan).cast("int")).repartition(n, "g", "p")
    return lower.unionByName(back).repartition(n, "g", "p").sortWithinPartitions("g", "p", "kind", "chunk", "block").mapInArrow(_spread(rule, fan, level), CELLS)


def sizes(docs: DataFrame, text: str = "text") -> tuple[int, int]:
    """Rows and characters, by one scan."""
    row = docs.agg(F.count(F.lit(1)), F.sum(F.length(text))).first()
    return row[0], row[1] or 0


def shared_dir(spark) -> str:
    """A new folder under spark.checkpoint.dir (set here only where nothing is set, as in tests)."""
    import tempfile
    import uuid

    at = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        at = tempfile.mkdtemp(prefix="focal-")
        spark.sparkContext.setCheckpointDir(at)
    return f"{at}/focal-{uuid.uuid4().hex}"


def saved(frame: DataFrame, spark=None) -> DataFrame:
    """Writes to the shared folder and reads back: cuts lineage, survives lost executors."""
    spark = spark or frame.sparkSession
    at = shared_dir(spark)
    frame.write.parquet(at)
    return spark.read.schema(frame.schema).parquet(at)


def two_frames(data: bytes) -> tuple[bytes, bytes]:
    """The contents of two packed parts that follow each other."""
    first = zstandard.ZstdDecompressor().decompressobj()
    head = first.decompress(data)
    return head, unpack(first.unused_data)


def planes(whole: bytes) -> np.ndarray:
    """Keys from their byte planes."""
    parts = np.frombuffer(whole, np.uint8).reshape(7, -1)
    out = np.zeros((parts.shape[1], 8), np.uint8)
    out[:, :7] = parts.T
    return out.view(np.uint64).ravel()
