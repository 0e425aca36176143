"""Fuzzy line deduplication: SimHash blocks by classes of words, edit similarity, one occurrence a group.

A line is normalised (A-Z lower-cased, digits to 0, other ASCII signs to spaces, single
spaces) and takes part if it has a word.  Equal normalised lines are one node, by a
64-bit hash of their words in order.  The words of a line of ``SHORT`` characters or more
are dealt by hash into classes, about four words each (in lines under ``2 * SHORT`` in
three ways), and every class has a 64-bit SimHash of its own, each word once: the line's
signature is the row of these blocks.  A word replaced moves two classes at most, so c
replaced words leave a block untouched wherever there are more than 2c classes: lines meet
by equal blocks (the pigeonhole join).  The SimHash of the whole line and the length thin
the candidates.  (Blocks cut out of one SimHash of the whole line are moved by every edit:
measured, they find a fifth of the lines that are 90 percent alike.)

Shorter lines are searched without loss: cut into one part more than edits are allowed, a
part must stand unchanged near its place in any similar line, so lines meet by parts.
Every candidate is decided by the edit distance of the normalised lines, whatever their
length (``edits.py``: all pairs of an Arrow batch at once); components of the verified links are the groups,
and of every group the occurrence first in the order of (id, row, line number) stays.

Keys are exchanged in packed cells, one a slice of documents and bucket of keys, not as rows.
Runs of nodes under one key are compared completely, unless a run of more than ``RUN``
has more than ``RUN`` candidates a node.  Such a run first yields a spanning forest of its
candidates; once those are verified, its nodes are compared again across the components that
remain (``_cross``), with their texts at hand: the task measures the pairs itself and writes
only links that join two components, so nothing is lost and no
group emits all its pairs.  A class of one word, or of short words only (``INFO``), says too
little and makes no key.  Texts of candidates are fetched by a broadcast of the documents
wanted while these are at most ``MAX_BROADCAST_DOCS``, else by a sort-merge join.

Defined cases: null text stays null; lines without a word always stay, and lines under
10 characters go only if equal to another; a document may end up without words
(``drop_emptied`` removes it then).  A document is a row's id and text: rows of one id, or
without id, that differ in text are documents of their own, while rows alike in both count
as one (an occurrence kept in one is kept in its repeats).  Null ids come last, in the order
of a hash of the text; ``n_chars`` is recomputed where the table has it; other columns stay,
whatever their names.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V
from .components import components, extend
from .edits import Lines

HAMMING = (20, 17)  # of the sketch's 64 bits, for lines under 4 SHORT characters and from there
SIMILARITY = 90  # percent: edit distance at most a tenth of the longer line
SHORT = 30
REACH = 32  # the longest line that can be similar to one shorter than SHORT
FLAT = 4  # bits of the pair sketch that an edit can change
BLOCKS = (3, 5, 8, 12, 20)  # classes of lines from SHORT, 2 SHORT, 4 SHORT, ... characters; doubling beyond
INFO = 4  # bytes beyond two a word
WIDE = 24  # a longer word (scripts without spaces) stands for a quarter of its GRAM-byte grams
GRAM = 9
RUN = 8
PART_BYTES = 1_000_000  # of text whose lines are taken apart at once
PAIR_BYTES = 8_000_000  # of lines that are measured together
BUCKETS, BUCKET_BYTES = (256, 4096), 1 << 25  # of keys: least and most, and bytes of text for each
TRIED = 4096  # pairs of long runs measured between two looks at their components
TOGETHER = 8192  # rows of long runs whose pairs are measured together
LONG = 1000  # characters of a long line
MAX_BROADCAST_DOCS = 200_000
SEEN = 500_000  # lines a task remembers to have dealt
PAIRED = 1  # lowest bit of a key: 1 where the sketch is that of character pairs, 0 where it is the line's SimHash
WORD = r"[^\x09-\x0D\x20-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]"
LINES = "doc_id long, rid long, line int, node long, data binary"
CELLS = "bucket int, data binary"
PAIRS = "a long, b long, key long, sim long, chars int"

_NORMAL = V.LOWER.copy()
for _c in range(33, 127):
    if not chr(_c).isalnum():
        _NORMAL[_c] = 32
_NORMAL[48:58] = 48


def pair_sketches(lines: list[str]) -> np.ndarray:
    """Which of 64 classes of neighbouring characters each line has: an edit changes FLAT bits at most."""
    size = np.array([len(x) for x in lines], np.int64) + 1
    text = np.frombuffer((" " + " ".join(lines) + " ").encode("utf-32-le", "replace"), np.uint32).astype(np.uint64)
    bits = np.uint64(1) << (V.mix(text[:-1] << np.uint64(32) | text[1:]) >> np.uint64(58))
    return np.bitwise_or.reduceat(bits, np.cumsum(size) - size)


def _edits(n: int) -> int:
    return n * (100 - SIMILARITY) // 100


def cuts(line: str) -> list[int]:
    """Keys of a short line: any two similar lines, one of them below SHORT, share one.

    A part that stays whole with s characters gained before it and d in all costs at
    least abs(s) + abs(d - s) edits, which bounds the places to look at.
    """
    n, most, out = len(line), _edits(len(line)), set()
    for m in range(n - most, min(n, SHORT - 1) + 1):
        parts = max(_edits(k) for k in range(m, REACH + 1) if k - _edits(k) <= m) + 1
        for i in range(parts):
            a, b = i * m // parts, (i + 1) * m // parts
            for s in range(-((most - n + m) // 2), (most + n - m) // 2 + 1):
                if a + s >= 0 and b + s <= n:
                    out.add(zlib.crc32(f"{m},{i},{line[a + s : b + s]}".encode()) << 1 | PAIRED)
    return sorted(out)


def _features(plain: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Line, hash and bytes of every feature, lines ascending: words, and a fixed quarter of the grams of wide words."""
    size = ends - starts
    wide = np.flatnonzero(size > WIDE)
    if not len(wide):
        return of, h, size
    padded = np.zeros(len(plain) + 8, np.uint8)
    padded[: len(plain)] = plain
    eight = np.ndarray((len(plain) + 1,), "<u8", padded, 0, (1,))
    count = size[wide] - GRAM + 1
    at = np.repeat(starts[wide] - np.cumsum(count) + count, count) + np.arange(int(count.sum()))
    gram = V.mix(V.mix(eight[at]) + plain[at + GRAM - 1])
    some = np.flatnonzero(gram >> np.uint64(62) == 0)
    other = np.flatnonzero(size <= WIDE)
    line = np.concatenate([of[other], np.repeat(of[wide], count)[some]])
    order = np.argsort(line, kind="stable")
    return line[order], np.concatenate([h[other], gram[some]])[order], np.concatenate([size[other], np.full(len(some), GRAM)])[order]


def tier(chars: np.ndarray) -> np.ndarray:
    """0 for SHORT to 2 SHORT - 1 characters, 1 for twice as many, ..."""
    return np.maximum(np.frexp(np.maximum(chars, 1) / SHORT)[1] - 1, 0)


def blocks(tiers: np.ndarray) -> np.ndarray:
    last = len(BLOCKS) - 1
    return np.array(BLOCKS, np.int64)[np.minimum(tiers, last)] << np.maximum(tiers - last, 0)


def _sim_hash(h: np.ndarray, first: np.ndarray) -> np.ndarray:
    """SimHash of every run of hashes; runs begin at first."""
    edge = np.append(first, len(h))
    count, sim = np.diff(edge), np.zeros(len(first), np.uint64)
    for lane, least, most in ((8, 0, 1 << 7), (16, 1 << 7, 1 << 15), (32, 1 << 15, 1 << 31)):
        some = np.flatnonzero((count >= least) & (count < most))
        if not len(some):
            continue
        one = np.uint64(sum(1 << i for i in range(0, 64, lane)))
        n, of = count[some], h
        if len(some) < len(first):  # the hashes of these runs alone
            of = h[np.repeat(first[some] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))]
        at = np.append(0, np.cumsum(n))
        # a lane holds the votes of one bit, up to half its range: with what half the run lacks of it, its top bit is the majority
        lack = (most - 1 - (n >> 1)).astype(np.uint64) * one
        total, bits = np.zeros(len(of) + 1, np.uint64), np.zeros(len(some), np.uint64)
        for k in range(lane):
            np.cumsum(of >> np.uint64(k) & one, out=total[1:])  # sums may run over: their differences are right
            votes = total[at]
            bits |= ((votes[1:] - votes[:-1] + lack) >> np.uint64(lane - 1) & one) << np.uint64(k)
        sim[some] = bits
    return sim


def signatures(line: np.ndarray, h: np.ndarray, size: np.ndarray, tiers: np.ndarray, deal: int = 0, sketch: bool = False):
    """SimHash blocks of lines 0..len(tiers)-1, whose features come in the order of lines, in one dealing into classes.

    Returns line and key of every block that says enough, and the SimHash of each whole line if asked.
    """
    many = np.maximum(blocks(tiers) - deal // 2, 2)
    kind = ((V.mix(h ^ np.uint64(0x2545F4914F6CDD1D + deal)) >> np.uint64(32)) * many[line].astype(np.uint64) >> np.uint64(32)).astype(np.int64)
    begin = np.cumsum(many) - many
    group = begin[line] + kind
    # by class, each word once: a repeated one would outvote the others
    place = group.astype(np.uint64) << np.uint64(40) | h >> np.uint64(24)
    order = np.argsort(place)
    place = place[order]
    order = order[np.concatenate([[True], place[1:] != place[:-1]])]
    group, h, size, owner = group[order], h[order], size[order], line[order]
    sims = _sim_hash(h, np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))) if sketch else None
    first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
    says = (np.diff(np.append(first, len(group))) > 1) & (np.add.reduceat(np.maximum(size - 2, 0), first) >= INFO)
    block = _sim_hash(h, first)[says]
    first = first[says]
    owner = owner[first]
    name = (group[first] - begin[owner] + (tiers[owner].astype(np.int64) << 40) + (deal << 50)).astype(np.uint64)
    return owner, V.mix(V.mix(block) ^ V.mix(name + np.uint64(1))) & ~np.uint64(PAIRED), sims


def line_table(raw: np.ndarray, offsets: np.ndarray):
    """Of every line with a word: row, line number, node hash, characters, and spans of words; None without lines."""
    plain = _NORMAL[raw]
    starts, ends, first = V.split_words(plain, offsets)
    if not len(starts):
        return None
    h = V.word_hashes(plain, starts, ends)
    breaks = np.flatnonzero(raw == 10)
    row = V.run_index(np.diff(first))
    line = np.cumsum(np.bincount(np.searchsorted(starts, breaks), minlength=len(starts) + 1)[:-1]) - np.searchsorted(breaks, offsets)[row]
    at = np.flatnonzero(np.concatenate([[True], (row[1:] != row[:-1]) | (line[1:] != line[:-1])]))
    size = np.diff(np.append(at, len(starts)))
    place = np.arange(len(starts)) - np.repeat(at, size)
    node = V.mix(np.add.reduceat(V.mix(h ^ V.mix(place.astype(np.uint64) + np.uint64(1))), at) + size.astype(np.uint64))
    inner = np.searchsorted(np.flatnonzero((plain & 0xC0) == 0x80), np.concatenate([starts[at], ends[at + size - 1]]))
    chars = np.add.reduceat(ends - starts, at) + size - 1 - (inner[len(at) :] - inner[: len(at)])
    return row[at], line[at], node, chars, at, size, plain, starts, ends, h


def line_keys(table, fresh: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(line, key) of the lines marked fresh, lines ascending; SimHash and pair sketch of every line (0 where not used)."""
    _, _, _, chars, at, size, plain, starts, ends, h = table
    out, sims, flats = [], np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
    long = fresh & (chars >= SHORT)
    if long.any():
        words = np.repeat(long, size)
        of = np.repeat(np.arange(len(at)), size)[words]
        of, fh, fs = _features(plain, starts[words], ends[words], h[words], of)
        # a similar line may be a tenth shorter, and in the tier below
        least, own = -(-chars * SIMILARITY // 100), tier(chars)
        lower = long & (least >= SHORT) & (tier(least) < own)
        # the few classes of the first tier are dealt three times, the last time into larger ones
        again = [(x, down, deal) for deal in (1, 2) for x, down in ((long & (own == 0), 0), (lower & (own == 1), 1))]
        for chosen, down, deal in ((long, 0, 0), (lower, 1, 0), *again):
            which = np.flatnonzero(chosen)
            if len(which):
                mine = chosen[of]
                number = np.cumsum(chosen) - 1
                whole = not down and not deal
                owner, key, got = signatures(number[of[mine]], fh[mine], fs[mine], own[which] - down, deal, whole)
                if whole:
                    sims[which] = got
                out.append((which[owner], key.view(np.int64) | np.where(own[which][owner] == down, PAIRED, 0)))
    brief = np.flatnonzero(fresh & (chars < 2 * SHORT / SIMILARITY * 100))
    if len(brief):
        texts = [b" ".join([plain[starts[j] : ends[j]].tobytes() for j in range(x, x + k)]).decode("utf-8", "replace") for x, k in zip(at[brief].tolist(), size[brief].tolist())]
        flats[brief] = pair_sketches(texts)
        for i, one in zip(brief.tolist(), texts):
            if 100 // (100 - SIMILARITY) <= chars[i] <= REACH:
                key = np.array(cuts(one), np.int64)
                out.append((np.full(len(key), i), key))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), sims, flats
    of, key = (np.concatenate([o[k] for o in out]) for k in range(2))
    order = np.argsort(of, kind="stable")
    return of[order], key[order], sims, flats


def _packed(*arrays: np.ndarray) -> bytes:
    return b"".join([np.array([len(x) for x in arrays], np.int64).tobytes(), *(x.tobytes() for x in arrays)])


def _unpacked(data: bytes, *kinds: type) -> list[np.ndarray]:
    at, out = 8 * len(kinds), []
    for n, kind in zip(np.frombuffer(data, np.int64, len(kinds)).tolist(), kinds):
        out.append(np.frombuffer(data, kind, n, at))
        at += out[-1].nbytes
    return out


def _cells(buckets: int):
    """Slices of lines with keys to cells (bucket, data), one for each bucket that a slice has keys of.

    A key becomes its bucket and 32 bits: two keys that fall together only make more candidates.
    """

    def run(batches):
        for batch in batches:
            for data in batch.column(0):
                node, sim, flat, chars, count, key = _unpacked(data.as_py(), np.int64, np.uint64, np.uint64, np.int32, np.int32, np.uint64)
                mixed = V.mix(key)
                bucket = ((mixed >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.uint16)
                order = np.argsort(bucket, kind="stable")
                of, edge = np.repeat(np.arange(len(node)), count)[order], np.searchsorted(bucket[order], np.arange(buckets + 1))
                paired = key[order] & np.uint64(PAIRED)
                short = (mixed[order] & np.uint64(2**32 - 1 - PAIRED) | paired).astype(np.uint32)
                cols = (short, np.where(paired, flat[of], sim[of]), node[of], chars[of])
                full = np.flatnonzero(np.diff(edge))
                cells = [_packed(*(x[edge[k] : edge[k + 1]] for x in cols)) for k in full.tolist()]
                yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array(cells, pa.binary())], names=["bucket", "data"])

    return run


def _lines(batches):
    """Rows of lines (data null), and one row a slice (all else null, line its bytes of text) with the keys of its lines."""
    seen: set[int] = set()
    names = ["doc_id", "rid", "line", "node", "data"]
    for batch in batches:
        ids, rids = (batch.column(k).to_numpy() for k in (0, 1))
        raw, offsets = V.text_bytes(batch.column(2))
        for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
            dealt = []
            for c, d in V.row_slices(np.diff(offsets[a : b + 1]), PART_BYTES):
                c, d = a + c, a + d
                table = line_table(raw[offsets[c] : offsets[d]], offsets[c : d + 1] - offsets[c])
                if table is None:
                    continue
                row, line, node, chars = table[:4]
                # a line repeated in the task is dealt once
                fresh = np.zeros(len(node), bool)
                one, where = np.unique(node, return_index=True)
                new = np.array([x not in seen for x in one.tolist()], bool)
                fresh[where[new]] = True
                if len(seen) > SEEN:
                    seen.clear()
                seen.update(one[new].tolist())
                cols = [pa.array(ids[c:d][row]), pa.array(rids[c:d][row]), pa.array(line.astype(np.int32)), pa.array(node.view(np.int64)), pa.nulls(len(node), pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=names)
                of, key, sims, flats = line_keys(table, fresh)
                if len(of):
                    some, count = np.unique(of, return_counts=True)
                    dealt.append((node[some], sims[some], flats[some], chars[some].astype(np.int32), count.astype(np.int32), key))
            if dealt:
                data = _packed(*(np.concatenate(x) for x in zip(*dealt)))
                cols = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.array([offsets[b] - offsets[a]], pa.int32()), pa.nulls(1, pa.int64()), pa.array([data], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=names)
                del data, cols
        C.release()


def _near(x: np.ndarray, y: np.ndarray, key: np.ndarray, m: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Sketches x, y close enough for their kind, and lengths m, n for the edit similarity."""
    more = np.maximum(m, n)
    most = np.where(key & PAIRED, FLAT * (more * (100 - SIMILARITY) // 100), np.where(more < 4 * SHORT, *HAMMING))
    return (np.bitwise_count(x ^ y) <= most) & (100 * np.abs(m - n) <= (100 - SIMILARITY) * more)


def _candidates(batches):
    """Cells sorted by bucket to rows of pairs (a, b, null, 0, 0); of long runs with many pairs spanning forests and members (node, 0, key, sim, chars)."""

    def work(key, sim, node, chars):
        edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]]))
        size = np.diff(edge)
        out_a, out_b, members = [], [], []
        short = np.repeat(size <= RUN, size)
        run = np.repeat(np.arange(len(size)), size)
        for d in range(1, min(RUN, int(size.max()))):
            i = np.flatnonzero((run[d:] == run[:-d]) & short[:-d])
            if not len(i):
                break
            i = i[_near(sim[i], sim[i + d], key[i], chars[i], chars[i + d]) & (node[i] != node[i + d])]
            out_a.append(node[i])
            out_b.append(node[i + d])
        for r in np.flatnonzero(size > RUN).tolist():
            # by node: a group's members get the same center under every key
            at = slice(edge[r], edge[r + 1])
            s, n, k, c = sim[at], node[at], key[edge[r]], chars[at]
            every, total, a = [], 0, 0
            step = max(1, 65536 // len(n))
            while a < len(n) and total <= RUN * len(n):  # blocks of rows of the upper triangle
                near = _near(s[a : a + step, None], s[None, a:], k, c[a : a + step, None], c[None, a:])
                i, j = np.nonzero(np.triu(near, 1))
                every.append((n[a + i], n[a + j]))
                total += len(i)
                a += step
            if total <= RUN * len(n):  # few pairs: all of them
                out_a += [x for x, _ in every]
                out_b += [y for _, y in every]
                continue
            members.append((n, np.full(len(n), k), s.view(np.int64), c))
            left = np.arange(len(n))
            while len(left) > 1:  # stars: each takes away all that lie near its center, or the center alone
                hit = _near(s[left[0]], s[left[1:]], k, c[left[0]], c[left[1:]])
                out_a.append(np.full(int(hit.sum()), n[left[0]]))
                out_b.append(n[left[1:][hit]])
                left = left[1:][~hit]
        empty = np.zeros(0, np.int64)
        a, b = np.concatenate([*out_a, empty]), np.concatenate([*out_b, empty])
        # a pair found under several keys is written once
        pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1), axis=0) if len(a) else np.zeros((0, 2), np.int64)
        more = [np.concatenate([*(m[j] for m in members), empty]) for j in range(4)]
        none = np.zeros(len(pairs), np.int64)
        is_pair = np.arange(len(none) + len(more[0])) < len(none)
        cols = [np.concatenate(x) for x in ((pairs[:, 0], more[0]), (pairs[:, 1], np.zeros(len(more[0]), np.int64)), (none, more[1]), (none, more[2]))]
        arrays = [pa.array(cols[0]), pa.array(cols[1]), pa.array(cols[2], mask=is_pair), pa.array(cols[3]), pa.array(np.concatenate([none, more[3]]).astype(np.int32))]
        return pa.RecordBatch.from_arrays(arrays, names=["a", "b", "key", "sim", "chars"])

    def of_bucket(bucket, cells):
        parts = zip(*(_unpacked(x, np.uint32, np.uint64, np.int64, np.int32) for x in cells))
        key, sim, node, chars = (np.concatenate(x) for x in parts)
        order = np.argsort(key)
        same = key[order[1:]] == key[order[:-1]]
        order = order[np.append(same, False) | np.append(False, same)]  # a key of its own gives no pair
        order = order[np.lexsort((node[order], key[order]))]
        key, node = key[order], node[order]
        # a line dealt by several tasks is one node
        once = np.append(True, (key[1:] != key[:-1]) | (node[1:] != node[:-1]))[: len(key)]
        key, node, order = key[once], node[once], order[once]
        if len(key):
            yield work(np.int64(bucket << 32) | key.astype(np.int64), sim[order], node, chars[order])

    now, held = None, []
    for batch in batches:
        for bucket, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if bucket != now and held:
                yield from of_bucket(now, held)
                held = []
            now = bucket
            held.append(data)
    if held:
        yield from of_bucket(now, held)
    C.release()


def _most(lines: Lines, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The edits that the similarity allows."""
    return np.maximum(lines.size[a], lines.size[b]) * (100 - SIMILARITY) // 100


def _cross(batches):
    """Rows (key, sim, node, comp, chars, line_text) of long runs sorted by key: verified links between different components.

    Components that a link has joined are one from then on, so a run writes fewer links than it has components.
    """

    def work(rows):
        key, sim, comp, chars = (np.array([r[i] for r in rows], np.int64) for i in (0, 1, 3, 4))
        node, first, of = np.unique(np.array([r[2] for r in rows], np.int64), return_index=True, return_inverse=True)
        sim, label, lines = sim.view(np.uint64), np.unique(comp[first], return_inverse=True)[1], Lines([rows[k][5] for k in first.tolist()])
        failed, waiting, out = np.zeros(0, np.int64), [], []

        def measure():
            nonlocal failed
            open_ = np.unique(np.concatenate([np.zeros(0, np.int64), *waiting]))
            waiting.clear()
            while len(open_):
                pairs, open_ = open_[:TRIED], open_[TRIED:]
                x, y = np.divmod(pairs, len(node))
                apart = (label[x] != label[y]) & ~np.isin(pairs, failed)
                pairs, x, y = pairs[apart], x[apart], y[apart]
                hit = lines.within(x, y, _most(lines, x, y))
                failed = np.concatenate([failed, pairs[~hit]])
                for i, j in zip(x[hit].tolist(), y[hit].tolist()):
                    if label[i] != label[j]:
                        label[label == label[j]] = label[i]
                        out.append((node[i], node[j]))

        edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]])).tolist()
        for a, b in zip(edge, edge[1:]):
            step = max(1, 65536 // (b - a))
            for s in range(a, b, step):
                t = min(s + step, b)
                near = _near(sim[s:t, None], sim[None, s:b], key[a], chars[s:t, None], chars[None, s:b])
                i, j = np.nonzero(np.triu(near & (label[of[s:t], None] != label[None, of[s:b]]), 1))
                i, j = of[i + s], of[j + s]
                waiting.append(np.minimum(i, j) * len(node) + np.maximum(i, j))
                if sum(map(len, waiting)) > TRIED:
                    measure()
        measure()
        if out:
            a, b = np.array(out, np.int64).T
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    now, held = None, []
    for batch in batches:
        for r in zip(*(c.to_pylist() for c in batch.columns)):
            if r[0] != now and len(held) >= TOGETHER:
                yield from work(held)
                held = []
            now = r[0]
            held.append(r)
    if held:
        yield from work(held)
    C.release()


def _texts(ends: DataFrame, nodes: DataFrame, rows: DataFrame) -> DataFrame:
    """(node, line_text): the normalised lines of the nodes in ends (p_node)."""
    where = C.saved(ends.join(nodes, F.col("p_node") == F.col("node")).groupBy(F.col("first.doc_id").alias("w_id"), F.col("first.rid").alias("w_rid")).agg(F.collect_list(F.struct("first.line", "node")).alias("wanted")))
    ask = F.broadcast(where) if where.count() <= MAX_BROADCAST_DOCS else where
    found = rows.join(ask, (F.col("id") == F.col("w_id")) & (F.col("rid") == F.col("w_rid"))).select("wanted", "text")
    return C.saved(found.mapInArrow(_wanted, "node long, line_text string").dropDuplicates(["node"]))


def _wanted(batches):
    """Rows (wanted array<struct<line, node>>, text) to (node, line_text), normalised as in ``line_table``."""
    table = _NORMAL.tobytes()
    for batch in batches:
        nodes, out = [], []
        for wanted, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            lines = text.encode("utf-8", "surrogatepass").split(b"\n")
            for one in wanted:
                nodes.append(one["node"])
                out.append(b" ".join(lines[one["line"]].translate(table).split()).decode("utf-8", "replace"))
        yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(out, pa.string())], names=["node", "line_text"])


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Pairs whose lines reach the edit similarity."""
    x = texts.select(F.col("node").alias("a"), F.col("line_text").alias("x"))
    y = texts.select(F.col("node").alias("b"), F.col("line_text").alias("y"))
    return pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").mapInArrow(_similar, "a long, b long")


def _similar(batches):
    for batch in batches:
        length = sum(np.diff(V.text_bytes(batch.column(k))[1]) for k in (2, 3))
        for s, t in V.row_slices(length, PAIR_BYTES):
            n, part = t - s, batch.slice(s, t - s)
            lines, a = Lines(part.column(2).to_pylist() + part.column(3).to_pylist()), np.arange(n)
            keep = pa.array(lines.within(a, a + n, _most(lines, a, a + n)))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1)], names=["a", "b"]).filter(keep)
            del lines
        C.release()


def _replaced(x: str, y: str) -> int:
    """An upper bound of the edit distance of two short strings: what is left without their common ends."""
    n = min(len(x), len(y))
    i = j = 0
    while i < n and x[i] == y[i]:
        i += 1
    while j < n - i and x[-1 - j] == y[-1 - j]:
        j += 1
    return max(len(x), len(y)) - i - j


def alignment_cost(x: str, y: str, most: int, ahead: int = 8) -> int:
    """Cost of a greedy word alignment, an upper bound of the edit distance (or more than most, when it gives up)."""
    p, q = x.split(" "), y.split(" ")
    i = j = cost = 0
    while i < len(p) and j < len(q) and cost <= most:
        if p[i] == q[j]:
            i, j = i + 1, j + 1
            continue
        d = e = 1
        for total in range(1, 2 * ahead + 1):  # the nearest place where the words agree again, an equal number left out first
            for d in sorted(range(max(0, total - ahead), min(ahead, total) + 1), key=lambda d: abs(2 * d - total)):
                e = total - d
                if i + d < len(p) and j + e < len(q) and p[i + d] == q[j + e]:
                    break
            else:
                continue
            break
        else:
            d, e = (1, 1) if i + ahead < len(p) and j + ahead < len(q) else (len(p) - i, len(q) - j)
        if d and e:
            cost += _replaced(" ".join(p[i : i + d]), " ".join(q[j : j + e]))
        else:
            cost += sum(map(len, p[i : i + d])) + d + sum(map(len, q[j : j + e])) + e
        i, j = i + d, j + e
    return cost + max(sum(map(len, p[i:])) + len(p) - i, sum(map(len, q[j:])) + len(q) - j)


def identified(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, rid, text) of every row: null ids are NO_ID, rid is a hash of id and text."""
    ident = F.coalesce(F.col(id_col).cast("long"), F.lit(C.NO_ID))
    return docs.select(ident.alias("id"), F.xxhash64(ident, F.col(text_col)).alias("rid"), F.col(text_col).alias("text"))


def removals(rows: DataFrame) -> DataFrame:
    """rows (id, rid, text) -> (g_id, g_rid, gone array<int>): the lines to take out of each document."""
    dealt = C.saved(rows.mapInArrow(_lines, LINES))
    size = dealt.where("doc_id is null").agg(F.sum("line")).first()[0] or 0
    lines = dealt.where("doc_id is not null").select("doc_id", "rid", "line", "node")
    nodes = C.saved(lines.groupBy("node").agg(F.min(F.struct("doc_id", "rid", "line")).alias("first"), F.count(F.lit(1)).alias("n")))
    buckets = min(max(size // BUCKET_BYTES, BUCKETS[0]), BUCKETS[1])
    cells = dealt.where("doc_id is null").select("data").mapInArrow(_cells(buckets), CELLS).repartition("bucket").sortWithinPartitions("bucket")
    found = C.saved(cells.mapInArrow(_candidates, PAIRS))
    pairs = C.saved(found.where("key is null").select("a", "b").distinct())
    long_runs = found.where("key is not null").select("key", "sim", F.col("a").alias("node"), "chars")
    # texts of all lines that are compared, in one reading of the documents
    ends = pairs.select(F.explode(F.array("a", "b")).alias("p_node")).union(long_runs.select("node")).distinct()
    texts = _texts(ends, nodes, rows)
    groups = components(C.saved(_verified(pairs, texts)))
    if long_runs.limit(1).count():
        known = long_runs.join(groups, "node", "left").select("key", "sim", "node", F.coalesce("comp", "node").alias("comp"), "chars")
        open_ = C.saved(known.join(known.groupBy("key").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 <> c1").select("key"), "key", "left_semi"))
        if open_.limit(1).count():
            met = open_.join(texts, "node").select("key", "sim", "node", "comp", "chars", "line_text")
            more = C.saved(met.repartition("key").sortWithinPartitions("key").mapInArrow(_cross, "a long, b long"))
            groups = extend(groups, more)
    named = nodes.join(groups.withColumnRenamed("node", "c_node"), F.col("node") == F.col("c_node"), "left").select("node", "first", "n", "comp")
    lone = named.where("comp is null and n > 1").select("node", F.col("first").alias("keep"))
    tied = named.where("comp is not null")
    kept = tied.groupBy("comp").agg(F.min("first").alias("keep"))
    judged = lone.union(tied.select("node", "comp").join(kept, "comp").select("node", "keep"))
    spots = lines.join(judged, "node")
    gone = spots.where((F.col("doc_id") != F.col("keep.doc_id")) | (F.col("rid") != F.col("keep.rid")) | (F.col("line") != F.col("keep.line")))
    return C.saved(gone.groupBy(F.col("doc_id").alias("g_id"), F.col("rid").alias("g_rid")).agg(F.collect_set("line").alias("gone")))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", drop_emptied: bool = False, count_col: str | None = None) -> DataFrame:
    """docs with their repeated lines taken out (and ``count_col``: number of lines taken)."""
    gone = removals(identified(docs, id_col, text_col))
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("d")  # no column of docs can clash with ours
    own = F.col(f"d.`{text_col}`")
    ident = F.coalesce(F.col(f"d.`{id_col}`").cast("long"), F.lit(C.NO_ID))
    # one way at every size: the texts meet the removals by a sort-merge join
    both = docs.select(row).join(gone.hint("merge"), (ident == F.col("g_id")) & (F.xxhash64(ident, own) == F.col("g_rid")), "left")
    left = F.array_join(F.filter(F.split(own, "\n", -1), lambda _, i: ~F.array_contains(F.col("gone"), i)), "\n")
    new = both.withColumn("new", F.when(F.col("gone").isNull(), own).otherwise(left))
    if drop_emptied:
        new = new.where(F.col("gone").isNull() | F.col("new").rlike(WORD))
    cols = []
    for c in docs.columns:
        if c == text_col:
            cols.append(F.col("new").alias(c))
        elif c == "n_chars":
            cols.append(F.when(F.col("gone").isNull(), F.col(f"d.`{c}`")).otherwise(F.length("new").cast(docs.schema[c].dataType)).alias(c))
        else:
            cols.append(F.col(f"d.`{c}`").alias(c))
    if count_col:
        cols.append(F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias(count_col))
    return new.select(*cols)


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    done = dedup_lines(docs, count_col="n_removed")
    breaks = F.octet_length("text") - F.octet_length(F.replace("text", F.lit("\n"), F.lit("")))
    lines_left = F.coalesce(breaks.cast("long") + 1, F.lit(0))
    return done.select("doc_id", lines_left.alias("n_lines_left"), "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
