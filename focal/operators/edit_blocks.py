"""Edit distances of a block of texts to a block of queries: one bit a character of the query, one step a character of the texts.

A column of the distance table is kept as its rises and falls, one bit for each character of
the query, in as many machine words as the query needs; a step moves the columns of all
pairs of the block at once.  Texts of a block are equally long.  Queries that are too long or
too short for them, or whose balls miss the box of their coordinates, are left out before.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

LONGEST = 256  # characters; longer texts are compared pair by pair
BYTES = 1 << 16  # of one array of a block
ROWS = 1 << 18  # of a record batch
KINDS = (np.uint16, np.uint32, np.uint64)


def codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points of all texts in one array; begin and length of each."""
    code = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    size = np.array([len(x) for x in texts], np.int64)
    return code, np.cumsum(size) - size, size


class Queries:
    """Places of every character in queries of one number of machine words."""

    def __init__(self, texts: list[str], kind: type, known: np.ndarray):
        code, _, size = codes(texts)
        self.size, self.kind, bits = size, kind, 8 * np.dtype(kind).itemsize
        words = max(1, -(-int(size.max()) // bits))
        owner, place = np.repeat(np.arange(len(texts)), size), np.arange(len(code)) - np.repeat(np.cumsum(size) - size, size)
        # the last row is for characters of no query
        self.places = np.zeros((len(known) + 1, words, len(texts)), kind)
        bit = np.left_shift(np.ones(len(code), kind), (place % bits).astype(kind))
        np.bitwise_or.at(self.places, (np.searchsorted(known, code), place // bits, owner), bit)
        left = np.clip(size[None, :] - bits * np.arange(words)[:, None], 0, bits)
        full = np.iinfo(kind).max
        self.mask = np.where(left == 0, 0, full >> np.where(left == 0, 0, bits - left).astype(kind)).astype(kind)


def distances(texts: np.ndarray, places: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """(texts, queries): edit distances of texts (n, length), as rows of places (characters, words, queries)."""
    kind, words, top = places.dtype.type, places.shape[1], places.dtype.itemsize * 8 - 1
    shape = (len(texts), places.shape[2])
    rise = [np.full(shape, np.iinfo(kind).max, kind) for _ in range(words)]
    fall = [np.zeros(shape, kind) for _ in range(words)]
    eq, down, flat, up, low = (np.empty(shape, kind) for _ in range(5))
    parts = [np.ascontiguousarray(places[:, w]) for w in range(words)]
    for j in range(texts.shape[1]):
        more = less = None  # carried from the word before
        for w in range(words):
            pv, mv = rise[w], fall[w]
            np.take(parts[w], texts[:, j], axis=0, out=eq, mode="clip")
            np.bitwise_or(eq, mv, out=down)
            if less is not None:
                eq |= less
            np.bitwise_and(eq, pv, out=flat)
            flat += pv
            flat ^= pv
            flat |= eq
            np.bitwise_or(flat, pv, out=up)
            np.invert(up, out=up)
            up |= mv
            np.bitwise_and(pv, flat, out=low)
            carry = (up >> kind(top), low >> kind(top)) if w + 1 < words else (None, None)
            up <<= kind(1)
            low <<= kind(1)
            up |= kind(1) if more is None else more
            if less is not None:
                low |= less
            more, less = carry
            np.bitwise_or(down, up, out=pv)
            np.invert(pv, out=pv)
            pv |= low
            np.bitwise_and(up, down, out=mv)
    out = np.full(shape, texts.shape[1], np.int32)
    for w in range(words):
        out += np.bitwise_count(rise[w] & mask[w])
        out -= np.bitwise_count(fall[w] & mask[w])
    return out


def near(texts: list[str], asked: list[str], r: np.ndarray, c: np.ndarray | None = None, y: np.ndarray | None = None):
    """Places (text, query) and distances of all pairs within the radius of each query, in parts."""
    code, begin, size = codes(texts)
    own, _, long = codes(asked)
    known = np.unique(own)
    code = np.where(np.isin(code, known), np.searchsorted(known, code), len(known)).astype(np.int32)
    order = np.lexsort((*(c.T[::-1] if c is not None else ()), size))
    edge = np.flatnonzero(np.append(True, size[order][1:] != size[order][:-1])).tolist() + [len(order)]
    words = -(-np.maximum(long, 1) // 64)
    group = np.where(long <= 16, 0, np.where(long <= 32, 1, 1 + words))
    for g in np.unique(group).tolist():
        mine = np.flatnonzero(group == g)
        queries = Queries([asked[k] for k in mine.tolist()], KINDS[min(g, 2)], known)
        reach = r[mine]
        for a, b in zip(edge, edge[1:]):
            length = int(size[order[a]])
            fit = np.flatnonzero(np.abs(queries.size - length) <= reach)
            step = max(1, BYTES // (max(1, len(fit)) * np.dtype(queries.kind).itemsize))
            for s in range(a, b if len(fit) else a, step):
                some, one = order[s : min(s + step, b)], fit
                if c is not None:
                    own_y, ball = y[mine[fit]], reach[fit][:, None]
                    one = fit[((own_y + ball >= c[some].min(0)) & (own_y - ball <= c[some].max(0))).all(1)]
                if not len(one):
                    continue
                found = distances(code[begin[some][:, None] + np.arange(length)], queries.places[:, :, one], queries.mask[:, one])
                i, j = np.nonzero(found <= reach[one])
                if len(i):
                    yield some[i], mine[one[j]], found[i, j].astype(np.float64)


def batches(items: pa.StructArray, asked: pa.StructArray, c: np.ndarray | None, y: np.ndarray | None):
    """Record batches (qid, oid, dist) of the pairs within the radius."""
    r = np.asarray(asked.field("r").to_numpy(zero_copy_only=False), np.float64)
    held, n = [], 0

    def batch():
        i, j, dist = map(np.concatenate, zip(*held))
        return pa.RecordBatch.from_arrays([asked.field("qid").take(pa.array(j)), items.field("oid").take(pa.array(i)), pa.array(dist)], names=["qid", "oid", "dist"])

    for part in near(items.field("payload").to_pylist(), asked.field("q").to_pylist(), r, c, y):
        held.append(part)
        n += len(part[0])
        if n >= ROWS:
            yield batch()
            held, n = [], 0
    if held:
        yield batch()
