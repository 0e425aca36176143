"""Vectorised word splitting and hashing over the UTF-8 bytes of Arrow columns.

A word is a run of bytes outside 0x20 and 0x09-0x0D, which is the pattern
``[^\\x20\\x09-\\x0D]+`` on the decoded text (all other bytes of UTF-8 are >= 0x80
or printable).  Everything works on slices of a few megabytes, so memory is
bounded by the slice or by one document, whichever is longer.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Of eight bytes the first 0, 1, ..., 8.
FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def mix(h: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (public constants of the splitmix generator)."""
    h = h ^ (h >> U64(30))
    h *= U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets of length n+1) of a string column; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, where, data = column.buffers()
    offsets = np.frombuffer(where, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def row_slices(lengths: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Cuts rows into runs whose summed length stays under limit (a longer row stands alone)."""
    start = total = 0
    for i, n in enumerate(lengths.tolist()):
        if i > start and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(lengths):
        yield start, len(lengths)


def split_words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the index of each row's first word (n+1 entries)."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    word = ~SPACE[raw]
    begin = word.copy()
    begin[1:] &= ~word[:-1]
    first = offsets[:-1][offsets[:-1] < len(raw)]
    begin[first] = word[first]
    end = word.copy()
    end[:-1] &= ~word[1:] | begin[1:]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of every byte range; equal ranges get equal hashes."""
    padded = np.zeros(len(raw) + 8, np.uint8)
    padded[: len(raw)] = raw
    eight = np.ndarray((len(raw) + 1,), "<u8", padded, 0, (1,))
    size = ends - starts
    # every word's first eight bytes, then those of the longer ones
    h = mix(size.astype(np.uint64) * U64(0x9E3779B97F4A7C15) * U64(0xD6E8FEB86659FD93) ^ eight[starts] & FIRST[np.minimum(size, 8)])
    todo, at = np.flatnonzero(size > 8), 8
    while len(todo):
        left = size[todo] - at
        h[todo] = mix(h[todo] * U64(0xD6E8FEB86659FD93) ^ eight[starts[todo] + at] & FIRST[np.minimum(left, 8)])
        todo, at = todo[left > 8], at + 8
    return h


def window_hashes(h: np.ndarray, width: int, base: int = 0x9FB21C651E98DF25) -> np.ndarray:
    """Rolling polynomial hash (mod 2^64) of every window of width entries, by doubling."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done, power, size, scale = None, 0, h, 1, base & (2**64 - 1)
    rest = width
    with np.errstate(over="ignore"):
        while rest:
            if rest & 1:
                if out is None:
                    out, done = power, size
                else:
                    m = min(len(out) - size, len(power))
                    out = power[:m] * U64(pow(base, done, 2**64)) + out[size : size + m]
                    done += size
            rest >>= 1
            if rest:
                power = power[:-size] * U64(scale) + power[size:]
                size, scale = size * 2, scale * scale % 2**64
    return mix(out[:n])


def run_index(counts: np.ndarray) -> np.ndarray:
    """0, 0, 1, 2, 2, ... : the row number of every element, given elements per row."""
    return np.repeat(np.arange(len(counts)), counts)
