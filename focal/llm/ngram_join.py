"""N-gram Jaccard self-join with skipping by set relations; components of the links.

Sets are the distinct shingles of ``width`` lower-cased words.  Equal sets collapse to
one node first.  Shingles are ordered from rare to frequent (document frequencies over
all sets, counted through the packed exchange of ``cells``; the order is by the bit
length of the frequency, then by hash), and a set's prefix holds ``n - ceil(t n) + 1``
shingles: linked sets share one of them.  Prefix shingles of frequency 1 find nobody
and are not indexed.

Index lists are skipped in two ways.
* By position: a list is sorted by size and cut into blocks that carry their least
  position and size range; with a shingle at positions p and q at most
  ``min(|x| - p, |y| - q)`` shingles can be common, so whole blocks fall away.
* By relations: of every list one hub (the entry at the lowest position) is compared
  with all others, exactly.  Two entries x, y compared with the same hub h inherit
  bounds from its answers: ``|x & y| <= min(o_x, o_y) + min(|x| - o_x, |y| - o_y)`` and
  ``>= o_x + o_y - |h|``, with o the overlaps with h.  Pairs inside a component that the
  hub links have joined need no comparison at all: they cannot change the classes.
Only what neither decides is compared.  Every link between different components is
therefore found, and no group emits all its pairs.  (A list of many sets, none linked
with its hub and undecided by the bounds, is compared pair by pair, in blocks.)

Defined cases: null or empty text: no shingle, linked with nothing; fewer words than
``width``: the whole sequence is the one shingle; rows of one id are one document per
text; ``keep_one`` decides by row and leaves exactly one of a group; null ids come last and are returned as null; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V
from .components import components, extend

BLOCK = 64
PART_BYTES = 1_000_000  # of text whose words and windows are held at once
DIGEST = "doc_id long, rid long, n_shingles long, node long, side long"
ACTIVE = "node long, n int, grams binary, tokens array<long>, places array<int>"
PAIRS = "a long, b long, sure boolean"


def shingles(raw: np.ndarray, offsets: np.ndarray, width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every text."""
    out = []
    for a, b in V.row_slices(np.diff(offsets), PART_BYTES):
        out += _shingles(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], width)
    return out


def _shingles(raw: np.ndarray, offsets: np.ndarray, width: int) -> list[np.ndarray]:
    starts, ends, first = V.split_words(raw, offsets)
    h = V.word_hashes(V.LOWER[raw], starts, ends)
    wide = V.window_hashes(h, width)
    out = []
    for x, y in zip(first[:-1].tolist(), first[1:].tolist()):
        if y - x >= width:
            out.append(np.unique(wide[x : y - width + 1]))
        elif y > x:
            out.append(V.window_hashes(h[x:y], y - x) + np.uint64(y - x))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def set_hash(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two order-free 64-bit hashes of each set."""
    size = np.array([len(s) for s in sets])
    one, two = np.zeros(len(sets), np.uint64), np.zeros(len(sets), np.uint64)
    full = np.flatnonzero(size)
    if len(full):
        whole, at = np.concatenate([sets[i] for i in full.tolist()]), np.cumsum(size[full]) - size[full]
        one[full] = np.add.reduceat(V.mix(whole ^ np.uint64(0x5851F42D4C957F2D)), at)
        two[full] = np.add.reduceat(V.mix(whole ^ np.uint64(0x14057B7EF767814F)), at)
    return V.mix(one + size.astype(np.uint64)), two


def _digest(width: int):
    def run(batches):
        for batch in batches:
            raw, offsets = V.text_bytes(batch.column(1))
            for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
                sets = shingles(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], width)
                one, two = set_hash(sets)
                yield pa.RecordBatch.from_arrays([batch.column(0)[a:b], batch.column(2)[a:b], pa.array([len(s) for s in sets], pa.int64()), pa.array(one.view(np.int64)), pa.array(two.view(np.int64))], names=["doc_id", "rid", "n_shingles", "node", "side"])
                del sets
            C.release()

    return run


def _to_chunks(width: int, chunks: int):
    """Texts by set hash: equal sets meet in one chunk, once per slice."""

    def run(batches):
        for batch in batches:
            ids = batch.column(0).fill_null(C.NO_ID).to_numpy()
            raw, offsets = V.text_bytes(batch.column(1))
            nodes, sizes = np.zeros(len(ids), np.uint64), np.zeros(len(ids), np.int64)
            for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
                sets = shingles(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], width)
                nodes[a:b], sizes[a:b] = set_hash(sets)[0], [len(s) for s in sets]
                del sets
            for a, b in V.row_slices(np.diff(offsets), 4 * C.SLICE_BYTES):
                node, full = nodes[a:b], np.flatnonzero(sizes[a:b])
                order = full[np.lexsort((ids[a:b][full], node[full]))]
                order = order[np.concatenate([[True], node[order][1:] != node[order][:-1]])] if len(order) else order
                chunk = (((node[order] >> np.uint64(32)) * np.uint64(chunks)) >> np.uint64(32)).astype(np.int64)
                rows = []
                for c in np.unique(chunk).tolist():
                    at = order[chunk == c]
                    data = b"".join(raw[offsets[a + i] : offsets[a + i + 1]].tobytes() for i in at.tolist())
                    rows.append((c, 1, 0, 0, None, C.pack_docs(ids[a + at], offsets[a + at + 1] - offsets[a + at], data, node[at])))
                yield C.cell_batch(rows)
                del rows
            C.release()

    return run


def _sets(parts, width: int):
    """Blocks of (nodes, sets) of a chunk, each set once, in a fixed order."""
    docs = C.Documents(parts)
    _, keep = np.unique(docs.extra, return_index=True)  # docs are sorted by id: the first is the least id's
    keep.sort()
    docs.ids, docs.begin, docs.lengths, docs.extra = docs.extra[keep].view(np.int64), docs.begin[keep], docs.lengths[keep], docs.extra[keep]
    order = np.argsort(docs.ids)
    docs.ids, docs.begin, docs.lengths = docs.ids[order], docs.begin[order], docs.lengths[order]
    for k, (a, b) in enumerate(docs.blocks(C.SLICE_BYTES)):
        yield k, docs.ids[a:b], shingles(*docs.join(a, b), width)


def _unique(sets: list[np.ndarray], buckets: int):
    whole = np.concatenate(sets)
    order, limits, key = C.cut(whole, V.mix(whole), buckets)
    fresh = np.ones(len(key), bool)
    fresh[1:] = key[1:] != key[:-1]
    fresh[limits[(limits > 0) & (limits < len(key))]] = True
    spot = np.flatnonzero(fresh)
    back = np.empty(len(key), np.int64)
    back[order] = np.cumsum(fresh) - 1
    return key[spot], np.diff(np.append(spot, len(key))), np.concatenate([[0], np.cumsum(fresh)])[limits], back


def _emit(width: int, buckets: int):
    def on_chunk(chunk, _, parts):
        for k, _, sets in _sets(parts, width):
            key, count, at, _ = _unique(sets, buckets)
            count = np.minimum(count, 255).astype(np.uint8)
            yield C.cell_batch([(chunk, 0, k, j, int(at[j + 1] - at[j]), C.pack_keys(key[at[j] : at[j + 1]]) + C.pack(count[at[j] : at[j + 1]].tobytes())) for j in range(buckets) if at[j + 1] > at[j]])

    return lambda batches: C.by_chunk(batches, on_chunk)


class _Grade(C.Rule):
    """The bit length of every key's frequency."""

    none = 1

    def read(self, data):
        first, rest = C.two_frames(data)
        keys = C.planes(first)
        return keys, np.frombuffer(rest, np.uint8 if len(rest) == len(keys) else np.int64)  # of a block, of merged cells

    def write(self, keys, counts):
        return C.pack_keys(keys) + C.pack(counts.tobytes())

    def top(self, counts):
        return np.minimum(1 + np.floor(np.log2(counts)), 63).astype(np.uint8)


def _prefixes(width: int, buckets: int, percent: int):
    kinds = (pa.int64(), pa.int32(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int32()))

    def on_chunk(chunk, answers, parts):
        for k, nodes, sets in _sets(parts, width):
            _, _, at, back = _unique(sets, buckets)
            grade = np.ones(int(at[-1]), np.uint8)
            for j in range(buckets):
                if (k, j) in answers:
                    grade[at[j] : at[j + 1]] = np.frombuffer(C.unpack(answers[k, j]), np.uint8)
            grade, x, rows = grade[back], 0, []
            for node, s in zip(nodes.tolist(), sets):
                n = len(s)
                g = grade[x : x + n]
                x += n
                p = n - -(-percent * n // 100) + 1
                if int((g == 1).sum()) >= p:
                    continue
                order = np.lexsort((s, g))[:p]
                place = np.flatnonzero(g[order] > 1)
                rows.append((node, n, s.tobytes(), s[order[place]].view(np.int64).tolist(), place.tolist()))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=["node", "n", "grams", "tokens", "places"])

    return lambda batches: C.by_chunk(batches, on_chunk)


def _fits(percent: int, n: Column, p: Column, m: Column, q: Column) -> Column:
    """Size and position bounds of two entries of a list allow a link."""
    return F.least(n - p, m - q) * (100 + percent) >= percent * (n + m)


def _overlaps(batches):
    for batch in batches:
        a, b, x, y = (batch.column(i) for i in range(4))
        both = [len(np.intersect1d(np.frombuffer(p.as_py(), np.uint64), np.frombuffer(q.as_py(), np.uint64), assume_unique=True)) for p, q in zip(x, y)]
        yield pa.RecordBatch.from_arrays([a, b, pa.array([len(p.as_py()) // 8 for p in x], pa.int32()), pa.array([len(q.as_py()) // 8 for q in y], pa.int32()), pa.array(both, pa.int32())], names=["a", "b", "n_a", "n_b", "common"])


def compare(pairs: DataFrame, active: DataFrame) -> DataFrame:
    """(a, b, n_a, n_b, common): exact overlaps."""
    x = active.select(F.col("node").alias("b_"), F.col("grams").alias("y"))
    y = active.select(F.col("node").alias("a_"), F.col("grams").alias("x"))
    rows = pairs.join(x, F.col("b") == F.col("b_")).join(y, F.col("a") == F.col("a_")).select("a", "b", "x", "y")
    return rows.mapInArrow(_overlaps, "a long, b long, n_a int, n_b int, common int")


def _rest(percent: int):
    """Rows (token, n, place, node, comp, hub, common, hub_n) sorted by token and size: pairs that no relation decides."""

    def pairs_of(rows):
        n, place, node, comp, hub, common, hub_n = (np.array([r[i] for r in rows], np.int64) for i in range(1, 8))
        found = []
        for s in range(0, len(n), BLOCK):
            for b in range(s, len(n), BLOCK):
                i, j = slice(s, s + BLOCK), slice(b, b + BLOCK)
                # block skip: sizes ascend, so the later block's least size and both blocks' least positions decide
                if 100 * int(n[i].max()) < percent * int(n[j].min()):
                    break
                if int((n[i] - place[i]).max()) * (100 + percent) < percent * (int(n[i].min()) + int(n[j].min())):
                    continue
                u, v = np.meshgrid(np.arange(len(n))[i], np.arange(len(n))[j], indexing="ij")
                u, v = u.ravel(), v.ravel()
                ok = (u < v) & (comp[u] != comp[v]) & (np.minimum(n[u] - place[u], n[v] - place[v]) * (100 + percent) >= percent * (n[u] + n[v]))
                u, v = u[ok], v[ok]
                same = (hub[u] == hub[v]) & (common[u] >= 0)
                need = percent * (n[u] + n[v])
                most = np.minimum(common[u], common[v]) + np.minimum(n[u] - common[u], n[v] - common[v])
                least = common[u] + common[v] - hub_n[u]
                sure = same & (least * (100 + percent) >= need)
                open_ = ~(same & (most * (100 + percent) < need))
                for x, y, z in zip(node[u][open_].tolist(), node[v][open_].tolist(), sure[open_].tolist()):
                    found.append((min(x, y), max(x, y), z))
                if len(found) > 50_000:
                    yield found
                    found = []
        if found:
            yield found

    def batch_of(found):
        return pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.bool_()))], names=["a", "b", "sure"])

    def run(batches):
        now, held = None, []
        for batch in batches:
            for r in zip(*(c.to_pylist() for c in batch.columns)):
                if r[0] != now and held:
                    yield from map(batch_of, pairs_of(held))
                    held = []
                now = r[0]
                held.append(r)
        if held:
            yield from map(batch_of, pairs_of(held))

    return run


def similar_groups(docs: DataFrame, width: int = 3, percent: int = 90, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (least id reachable by links of Jaccard >= percent / 100)."""
    found = _classes(docs, width, percent, id_col, text_col)
    return found.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def _classes(docs: DataFrame, width: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, rid, n_shingles, component_id, component): every row, rid a hash of its id and text."""
    ident = F.col(f"`{id_col}`").cast("long")
    rows = docs.select(ident.alias("id"), F.col(f"`{text_col}`").alias("text"), F.xxhash64(ident, F.col(f"`{text_col}`")).alias("rid"))
    _, chars = C.sizes(rows)
    chunks, buckets = max(1, -(-chars // C.CHUNK_CHARS)), max(1, -(-chars // (6 * C.BUCKET_HASHES)))
    digest = C.saved(rows.mapInArrow(_digest(width), DIGEST))
    fan, n_tasks = C.fan_of(buckets), C.tasks(chunks)
    packed = rows.mapInArrow(_to_chunks(width, chunks), C.DOCS).repartition(n_tasks, "chunk")
    cells = packed.sortWithinPartitions("chunk", "kind").mapInArrow(_emit(width, fan), C.CELLS)
    both = packed.unionByName(C.settle(cells, _Grade(), chunks, buckets).repartition(n_tasks, "chunk"))
    active = C.saved(both.repartition(n_tasks, "chunk").sortWithinPartitions("chunk", "kind").mapInArrow(_prefixes(width, fan, percent), ACTIVE))

    lists = active.select("node", "n", F.explode(F.arrays_zip("tokens", "places")).alias("e")).select(F.col("e.tokens").alias("token"), F.col("e.places").alias("place"), "node", "n")
    hubs = lists.groupBy("token").agg(F.min(F.struct("place", "node", "n")).alias("hub"))
    first = lists.join(hubs, "token").where((F.col("node") != F.col("hub.node")) & _fits(percent, F.col("n"), F.col("place"), F.col("hub.n"), F.col("hub.place"))).select(F.col("hub.node").alias("a"), F.col("node").alias("b")).distinct()
    seen = C.saved(compare(first, active))
    is_link = F.col("common") * (100 + percent) >= percent * (F.col("n_a") + F.col("n_b"))
    links = seen.where(is_link).select("a", "b")
    joined = C.saved(components(links))

    # what the hubs left open: lists with entries of several components
    best = seen.groupBy(F.col("b").alias("b_")).agg(F.max(F.struct(F.col("common").alias("c"), F.col("a").alias("hub"), F.col("n_a").alias("hub_n"))).alias("h"))
    known = lists.join(joined, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    mixed = known.groupBy("token").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), F.max(F.col("n") - F.col("place")).alias("room"), F.min("n").alias("n0")).where((F.col("c0") != F.col("c1")) & (F.col("room") * (100 + percent) >= 2 * percent * F.col("n0"))).select("token")
    rest = known.join(mixed, "token", "left_semi").join(best, F.col("node") == F.col("b_"), "left").select("token", F.col("n").cast("long"), F.col("place").cast("long"), "node", "comp", F.coalesce("h.hub", F.lit(0)).alias("hub"), F.coalesce("h.c", F.lit(-1)).cast("long").alias("common"), F.coalesce("h.hub_n", F.lit(0)).cast("long").alias("hub_n"))
    open_ = C.saved(rest.repartition("token").sortWithinPartitions("token", "n", "node").mapInArrow(_rest(percent), PAIRS).groupBy("a", "b").agg(F.max("sure").alias("sure")))
    done = seen.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    later = compare(open_.where("not sure").join(done, ["a", "b"], "left_anti"), active).where(is_link).select("a", "b")
    more = C.saved(later.union(open_.where("sure").select("a", "b")))
    final = extend(joined, more) if more.limit(1).count() else joined

    ids = digest.groupBy("node").agg(F.min("doc_id").alias("least"))
    groups = ids.join(final, "node", "left").select("node", "least", F.coalesce("comp", "node").alias("comp"))
    least = groups.groupBy("comp").agg(F.min("least").alias("component_id"))
    named = groups.join(least, "comp").select(F.col("node").alias("g_node"), "component_id", F.col("comp").alias("component"))
    return digest.join(named, F.col("node") == F.col("g_node"), "left").select("doc_id", "rid", "n_shingles", "component_id", "component")


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of every group: the least id's, null ids last, of equal ids the least hash of the text, of rows
    alike in id and text any one.  Rows without a shingle stay."""
    found = C.saved(_classes(docs, width, percent, id_col, text_col).where("n_shingles > 0").select(F.coalesce("doc_id", F.lit(C.NO_ID)).alias("k_id"), F.col("rid").alias("k_rid"), "component"))
    rows = found.groupBy("k_id", "k_rid", "component").agg(F.count(F.lit(1)).alias("n"))
    keep = rows.groupBy("component").agg(F.min(F.struct("k_id", "k_rid")).alias("keep")).withColumnRenamed("component", "kept")
    judged = rows.join(keep, F.col("component") == F.col("kept")).withColumn("stays", (F.col("k_id") == F.col("keep.k_id")) & (F.col("k_rid") == F.col("keep.k_rid")))
    spots = C.saved(judged.where(~F.col("stays") | (F.col("n") > 1)).select("k_id", "k_rid", "stays"))
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("d"))
    ident = F.col(f"d.`{id_col}`").cast("long")
    tagged = whole.withColumn("i", F.coalesce(ident, F.lit(C.NO_ID))).withColumn("r", F.xxhash64(ident, F.col(f"d.`{text_col}`")))
    at = (F.col("i") == F.col("k_id")) & (F.col("r") == F.col("k_rid"))
    alone = tagged.join(spots, at, "left_anti")
    once = tagged.join(spots.where("stays"), at, "left_semi").dropDuplicates(["i", "r"])
    return alone.unionByName(once).select("d.*")


def op7_ngram_join(spark, sf_dir: str) -> DataFrame:
    return similar_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP7_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), s AS (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + 2], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 2, 1) + 1)) AS i FROM w WHERE len(ws) > 0)
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), c AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY ALL
), l AS (
  SELECT a, b FROM c JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * k >= 90 * (p.n + q.n - k)
), r AS (
  SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a
)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, (SELECT min(b) FROM r WHERE r.a = d.doc_id) AS component_id FROM documents d LEFT JOIN n USING (doc_id)
"""
