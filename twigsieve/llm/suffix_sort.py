"""Hash-compared suffix sort: many small groups of strings at once, in numpy.

A comparison of two suffixes finds their common extension by binary search over prefix polynomial hashes (mod 2^64,
random byte values, odd base, so position factors divide out), then looks at one byte: logarithmic in the length. The
sort is a bottom-up mergesort in which every element finds its rank in the sibling run by binary search. Common
extensions of neighbours are verified on the bytes; a group in which a hash lied is sorted again on plain bytes.
"""

from __future__ import annotations

import numpy as np

_rng = np.random.default_rng(41_77)
BYTE_VALUES = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)


def powers(base: int, n: int) -> np.ndarray:
    p = np.full(n, base, np.uint64)
    if n:
        p[0] = 1
        np.multiply.accumulate(p, out=p)
    return p


_back = powers(INVERSE, 1)


def back_powers(n: int) -> np.ndarray:
    """Powers of the inverse base, shared by all buffers of a process."""
    global _back
    if len(_back) < n:
        _back = powers(INVERSE, n + n // 4)
    return _back


class PrefixHashes:
    """Hash of any stretch of a buffer in O(1)."""

    def __init__(self, buf: np.ndarray):
        n = len(buf)
        self.buf, self.back = buf, back_powers(n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        terms = powers(BASE, n)
        terms *= BYTE_VALUES[buf]
        np.cumsum(terms, out=self.sums[1:])

    def of(self, at: np.ndarray, length) -> np.ndarray:
        return (self.sums[at + length] - self.sums[at]) * self.back[at]

    def common(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Length of the common extension of the suffixes at a and b, up to most, by binary search."""
        lo, hi = np.zeros_like(most), most.copy()
        while True:
            open_ = lo < hi
            if not open_.any():
                return lo
            mid = (lo + hi + 1) >> 1
            same = self.of(a, mid) == self.of(b, mid)
            lo = np.where(open_ & same, mid, lo)
            hi = np.where(open_ & ~same, mid - 1, hi)


class Sides:
    """Strings cut at an anchor, to be sorted by what follows it (or, on the reversed buffer, by what precedes it)."""

    def __init__(self, hashes: PrefixHashes, at: np.ndarray, length: np.ndarray):
        self.h, self.at, self.length = hashes, at, length

    def common(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        return self.h.common(self.at[i], self.at[j], np.minimum(self.length[i], self.length[j]))

    def less(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Is string i before string j? Pads (-1) come last; equal strings order by number."""
        out = i < j
        out = np.where((i < 0) | (j < 0), (i >= 0) & (j < 0), out)
        k = np.flatnonzero((i >= 0) & (j >= 0) & (i != j))
        if len(k):
            a, b = i[k], j[k]
            n = self.common(a, b)
            inside = (n < self.length[a]) & (n < self.length[b])
            last = len(self.h.buf) - 1
            ca, cb = self.h.buf[np.minimum(self.at[a] + n, last)], self.h.buf[np.minimum(self.at[b] + n, last)]
            out[k] = np.where(inside, ca < cb, np.where(self.length[a] != self.length[b], self.length[a] < self.length[b], a < b))
        return out

    def sort(self, groups: np.ndarray) -> np.ndarray:
        """groups: rows of string numbers, padded with -1 to a power of two; each row sorted."""
        rows, width = groups.shape
        w = 1
        while w < width:
            v = groups.reshape(rows, width // (2 * w), 2, w)
            out = np.empty_like(v).reshape(rows, width // (2 * w), 2 * w)
            r, p, k = np.meshgrid(np.arange(rows), np.arange(width // (2 * w)), np.arange(w), indexing="ij")
            for side in (0, 1):
                own, other = v[:, :, side, :], v[:, :, 1 - side, :]
                lo, hi = np.zeros(own.shape, np.int64), np.full(own.shape, w, np.int64)
                while True:
                    open_ = lo < hi
                    if not open_.any():
                        break
                    mid = np.minimum((lo + hi) >> 1, w - 1)
                    them = other[r, p, mid]
                    before = self.less(them.ravel(), own.ravel()).reshape(own.shape)
                    if side == 1:  # equal pads: the left run's come first
                        before |= (them < 0) & (own < 0)
                    lo = np.where(open_ & before, mid + 1, lo)
                    hi = np.where(open_ & ~before, mid, hi)
                out[r, p, k + lo] = own
            groups = out.reshape(rows, width)
            w *= 2
        return groups

    def neighbours(self, order: np.ndarray) -> np.ndarray:
        """Common extension of each string with the next of its row; -1 beside a pad."""
        a, b = order[:, :-1], order[:, 1:]
        out = np.full(a.shape, -1, np.int64)
        there = (a >= 0) & (b >= 0)
        out[there] = self.common(a[there], b[there])
        return out

    def verified(self, order: np.ndarray, lcp: np.ndarray) -> np.ndarray:
        """Rows whose neighbours' common extensions hold on the bytes."""
        ok = np.ones(len(order), bool)
        raw = self.h.buf.tobytes()
        for r, c in zip(*np.nonzero(lcp > 0)):
            x, y, n = int(self.at[order[r, c]]), int(self.at[order[r, c + 1]]), int(lcp[r, c])
            if raw[x : x + n] != raw[y : y + n]:
                ok[r] = False
        return ok


def plain_sort(strings: list[bytes], row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same order and common extensions from bytes alone."""
    own = sorted((int(i) for i in row if i >= 0), key=lambda i: (strings[i], i))
    lcp = np.full(len(row) - 1, -1, np.int64)
    for k in range(len(own) - 1):
        a, b = strings[own[k]], strings[own[k + 1]]
        n, most = 0, min(len(a), len(b))
        while n < most and a[n] == b[n]:
            n += 1
        lcp[k] = n
    return np.array(own + [-1] * (len(row) - len(own))), lcp


def shared_windows(strings: list[bytes], anchors: np.ndarray, groups: list[np.ndarray], window: int, least_left: np.ndarray, most_left: np.ndarray) -> np.ndarray:
    """bool[strings, most + 1]: does the window with l bytes before the anchor occur in another string of its group?

    A string is looked at for l from its least_left to its most_left. Two strings share that window exactly if they
    agree on l bytes before and window - l bytes after the anchor: they fall in one cluster of the order by what
    follows, cut where neighbours agree on less than window - l bytes, and in one of the order by what precedes.
    """
    lens = np.array([len(s) for s in strings], np.int64)
    starts = np.cumsum(lens) - lens
    buf = np.frombuffer(b"".join(strings), np.uint8)
    at = starts + anchors
    right = Sides(PrefixHashes(buf), at, lens - anchors)
    left = Sides(PrefixHashes(buf[::-1].copy()), len(buf) - at, anchors)
    top = int(most_left.max(initial=0))
    out = np.zeros((len(strings), top + 1), bool)
    sizes = np.array([len(g) for g in groups])
    width = 2
    while width < 2 * max(2, int(sizes.max(initial=0))):
        rows = [g for g in groups if width // 2 < len(g) <= width]
        if rows:
            m = np.full((len(rows), width), -1, np.int64)
            for i, g in enumerate(rows):
                m[i, : len(g)] = g
            orders = []
            for side in (right, left):
                order = side.sort(m)
                lcp = side.neighbours(order)
                for r in np.flatnonzero(~side.verified(order, lcp)):
                    cut = [s[a:] if side is right else s[:a][::-1] for s, a in zip(strings, anchors)]
                    order[r], lcp[r] = plain_sort(cut, m[r])
                orders.append((order, lcp))
            (ro, rl), (lo_, ll) = orders
            line = np.arange(len(rows))[:, None]
            place = np.zeros((2, len(strings)), np.int64)
            for l in range(top + 1):
                for k, (order, lcp, need) in enumerate(((ro, rl, window - l), (lo_, ll, l))):
                    cluster = np.zeros(order.shape, np.int64)
                    np.cumsum(lcp < need, axis=1, out=cluster[:, 1:])
                    there = order >= 0
                    place[k, order[there]] = cluster[there]
                safe = np.maximum(m, 0)
                on = (m >= 0) & (least_left[safe] <= l) & (l <= most_left[safe])
                if not on.any():
                    continue
                key = np.where(on, (line * width + place[0][safe]) * width + place[1][safe], -1)
                flat = key[on]
                _, inv, n = np.unique(flat, return_inverse=True, return_counts=True)
                out[m[on], l] = n[inv] > 1
        width *= 2
    return out
