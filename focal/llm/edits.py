"""Which of many pairs of lines are within their edit distance: furthest-reaching points of all pairs at once.

A pair is within k edits if the point furthest along its last diagonal is reached with at most k
(diagonals are extended by eight bytes at a time), so a pair costs its length and the square of its
distance, or of k where it is not similar.  Before that, counts of neighbouring characters rule out
pairs of long lines without a measurement: an edit changes two of them at most on either side.
"""

from __future__ import annotations

import numpy as np

GRAMS = 256  # counters of neighbouring characters a line
STRIDE = 8  # words compared at once where lines have agreed for one
CELLS = 1 << 17  # points of the pairs measured together
COUNTED = 100  # edits allowed from which counters are looked at first
GATHER = 1 << 11  # pairs whose counters are compared together
ENDS = 2  # signs that end texts

_ONE = np.uint64(1)


class Lines:
    """Texts, each as small integers of one width, in one buffer and, as partners, in another: a text ends with a sign
    of its buffer's own that no other place has, so texts that are slid along each other stop at the end of either."""

    def __init__(self, texts: list[str]):
        code = np.frombuffer("".join(t + "\0" for t in texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        self.size = np.array([len(t) for t in texts], np.int64)
        self.begin = np.cumsum(self.size + 1) - self.size - 1
        if len(code) and int(code.max()) > 255 - ENDS:
            known = np.unique(code)
            code = np.searchsorted(known, code) if len(known) <= (1 << 16) - ENDS else code
        top, n = int(code.max()) + ENDS if len(code) else ENDS, len(code)
        kind = np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32
        self.shift = {np.uint8: 3, np.uint16: 4, np.uint32: 5}[kind]
        width = np.dtype(kind).itemsize
        self.buffer = np.zeros(n + 8 * STRIDE, kind)
        self.buffer[:n] = code
        self.buffer[:n] += kind(ENDS)
        self.buffer[self.begin + self.size] = 0
        self.partner = self.buffer.copy()
        self.partner[self.begin + self.size] = 1
        self.eight, self.other = (np.ndarray((n + 1,), "<u8", x, 0, (width,)) for x in (self.buffer, self.partner))
        self.strides, self.others = (np.ndarray((n + 1, STRIDE), "<u8", x, 0, (width, 8)) for x in (self.buffer, self.partner))

    def _counts(self, some: np.ndarray) -> np.ndarray:
        """How often each class of neighbouring characters occurs in each of some lines."""
        size = np.maximum(self.size[some] - 1, 0)
        of = np.repeat(np.arange(len(some)), size)
        at = np.arange(len(of)) + np.repeat(self.begin[some] - np.cumsum(size) + size, size)
        pair = (self.buffer[at].astype(np.uint64) << np.uint64(32) | self.buffer[at + 1]) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(56)
        return np.bincount(of * GRAMS + pair.astype(np.int64), minlength=GRAMS * len(some)).reshape(-1, GRAMS)

    def possible(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """False where lengths, or neighbouring characters of long lines, prove that a and b are more than most edits apart."""
        fine = np.abs(self.size[a] - self.size[b]) <= most
        long = np.flatnonzero(fine & (most >= COUNTED))
        for s in range(0, len(long), GATHER):
            at = long[s : s + GATHER]
            some, of = np.unique(np.concatenate([a[at], b[at]]), return_inverse=True)
            grams = self._counts(some)
            apart = grams[of[: len(at)]] - grams[of[len(at) :]]
            fine[at] = (np.abs(apart).sum(1) + np.abs(apart.sum(1))) // 2 <= 2 * most[at]
        return fine

    def within(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Whether lines a and b are at most so many edits apart."""
        out = np.zeros(len(a), bool)
        at = np.flatnonzero(self.possible(a, b, most))
        a, b = np.where(self.size[a] > self.size[b], (b, a), (a, b))
        # alike in bound and difference of lengths: their diagonals are the same
        at = at[np.lexsort((self.size[b[at]] - self.size[a[at]], most[at]))]
        s = 0
        while s < len(at):
            n = max(1, CELLS // (2 * int(most[at[s]]) + 3))
            n = min(n, max(1, CELLS // (2 * int(most[at[min(s + n, len(at)) - 1]]) + 3)))
            some = at[s : s + n]
            out[some] = self._reached(a[some], b[some], most[some])
            s += n
        return out

    def _slide(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """How many characters agree from buffer places x and partner places y on."""
        shift, lanes = self.shift, 64 >> self.shift
        got = np.zeros(len(x), np.int32)
        at = np.flatnonzero(self.buffer.take(x) == self.partner.take(y))  # most points end where they are
        apart = self.eight[x[at]] ^ self.other[y[at]]
        got[at] = np.bitwise_count((apart & (~apart + _ONE)) - _ONE) >> shift
        at = at[apart == 0]
        while len(at):
            done = got[at]
            apart = self.strides[x[at] + done] ^ self.others[y[at] + done]
            first = (apart != 0).argmax(1)
            word = apart[np.arange(len(at)), first]
            got[at] = done + np.where(word == 0, STRIDE * lanes, first * lanes + (np.bitwise_count((word & (~word + _ONE)) - _ONE) >> shift))
            at = at[word == 0]
        return got

    def _reached(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        x, y, m, n = self.begin[a], self.begin[b], self.size[a].astype(np.int32), self.size[b].astype(np.int32)
        top, out, rows = int(most.max()), np.zeros(len(a), bool), np.arange(len(a))
        last = n - m
        mid = top + 1
        far = np.full((len(a), 2 * top + 3), -(1 << 30), np.int32)
        far[:, mid] = self._slide(x, y)
        roof = np.minimum(m[:, None], n[:, None] - np.arange(-mid, mid + 1, dtype=np.int32))
        for e in range(top + 1):
            if e:
                low, high = max(-e, int((last - most).min()) + e), min(e, int((last + most).max()) - e)
                if low <= high:
                    p, q = mid + low, mid + high + 1
                    new = np.maximum(far[:, p:q], far[:, p + 1 : q + 1])
                    new += 1
                    np.maximum(new, far[:, p - 1 : q - 1], out=new)
                    np.minimum(new, roof[:, p:q], out=new)
                    new += self._slide((x[:, None] + new).ravel(), (y[:, None] + np.arange(low, high + 1) + new).ravel()).reshape(new.shape)
                    far[:, p:q] = new
            there = (far[np.arange(len(rows)), mid + last] >= m) & (most >= e)
            out[rows[there]] = True
            over = there | (most <= e)
            if over.all():
                break
            if 8 * np.count_nonzero(over) >= len(over):
                keep = ~over
                rows, x, y, m, n, last, most, far, roof = rows[keep], x[keep], y[keep], m[keep], n[keep], last[keep], most[keep], far[keep], roof[keep]
        return out
