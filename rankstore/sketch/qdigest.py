"""Quantile digest: counts on a binary tree over the universe, small ones folded into their parents."""

from __future__ import annotations

import math

import numpy as np

from ..operators.bounds import Source


class QDigest:
    """Nodes (level, index, count) over values shifted to [0, 2^bits); level 0 holds single values."""

    def __init__(self, eps: float, bits: int, shift: int = 0):
        if not 0 < eps <= 1:
            raise ValueError("eps must be in (0, 1]")
        self.eps, self.bits, self.shift = eps, bits, shift
        self.n = 0
        self.level = np.zeros(0, np.int64)
        self.index = np.zeros(0, np.int64)
        self.count = np.zeros(0, np.int64)

    @classmethod
    def of(cls, values: np.ndarray, eps: float, bits: int, shift: int = 0) -> QDigest:
        s = cls(eps, bits, shift)
        v, c = np.unique(np.asarray(values, np.int64) - shift, return_counts=True)
        if len(v) and (v[0] < 0 or v[-1] >= 1 << bits):
            raise ValueError("value outside the universe")
        s.level, s.index, s.count, s.n = np.zeros(len(v), np.int64), v, c.astype(np.int64), len(values)
        s.compress()
        return s

    def merge(self, other: QDigest) -> None:
        if (self.bits, self.shift) != (other.bits, other.shift):
            raise ValueError("digests of different universes")
        level, index, count = (np.concatenate([a, b]) for a, b in ((self.level, other.level), (self.index, other.index), (self.count, other.count)))
        key = level << np.int64(self.bits) | index if self.bits < 56 else None
        if key is not None:
            u, at = np.unique(key, return_inverse=True)
            self.count = np.bincount(at, count, len(u)).astype(np.int64)
            self.level, self.index = u >> self.bits, u & ((1 << self.bits) - 1)
        else:
            both, at = np.unique(np.stack([level, index]), axis=1, return_inverse=True)
            self.count = np.bincount(at.ravel(), count, both.shape[1]).astype(np.int64)
            self.level, self.index = both
        self.n += other.n
        self.compress()

    def compress(self) -> None:
        """Bottom up: a pair of siblings and their parent become the parent while they hold at most n eps / bits."""
        limit = math.floor(self.n * self.eps / max(1, self.bits))
        levels = {int(k): (self.index[self.level == k], self.count[self.level == k]) for k in np.unique(self.level)}
        empty = (np.zeros(0, np.int64), np.zeros(0, np.int64))
        for k in range(self.bits):
            index, count = levels.get(k, empty)
            if not len(index):
                continue
            parent, at = np.unique(index >> 1, return_inverse=True)
            pair = np.bincount(at, count, len(parent)).astype(np.int64)
            up_i, up_c = levels.get(k + 1, empty)
            where = np.searchsorted(up_i, parent)
            there = (where < len(up_i)) & (up_i[np.minimum(where, max(len(up_i) - 1, 0))] == parent) if len(up_i) else np.zeros(len(parent), bool)
            own = np.where(there, up_c[np.minimum(where, max(len(up_c) - 1, 0))] if len(up_c) else 0, 0)
            fold = pair + own <= limit
            stay = ~fold[at]
            levels[k] = (index[stay], count[stay])
            i = np.concatenate([up_i, parent[fold]])
            c = np.concatenate([up_c, pair[fold]])
            u, at = np.unique(i, return_inverse=True)
            levels[k + 1] = (u, np.bincount(at, c, len(u)).astype(np.int64))
        keep = [(np.full(len(i), k), i, c) for k, (i, c) in sorted(levels.items()) if len(i)]
        self.level, self.index, self.count = (np.concatenate([x[j] for x in keep]) if keep else np.zeros(0, np.int64) for j in range(3))

    def _ordered(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        top = ((self.index + 1) << self.level) - 1
        order = np.lexsort((self.level, top))
        return top[order], (self.index << self.level)[order], self.count[order]

    def query(self, r: int) -> int:
        """A value whose rank is within eps n of r."""
        if not self.n:
            raise ValueError("empty digest")
        top, _, count = self._ordered()
        k = int(np.searchsorted(np.cumsum(count), r, "left"))
        return int(top[min(k, len(top) - 1)]) + self.shift

    def source(self) -> Source:
        """Bounds at the tops of nodes: surely counted are nodes that end there, possibly those that begin by then."""
        top, low, count = self._ordered()
        if not len(top):
            return Source(top, top, top, 0, live=True)
        x = np.unique(top)
        ends, begins = np.argsort(top, kind="stable"), np.argsort(low, kind="stable")
        rmin = np.cumsum(count[ends])[np.searchsorted(top[ends], x, "right") - 1]
        rmax = np.cumsum(count[begins])[np.searchsorted(low[begins], x, "right") - 1] + 1
        under = low.min() - 1  # nothing lies there; all nodes begin above
        return Source(np.append(under, x) + self.shift, np.append(0, rmin), np.append(1, rmax), self.n, live=True).monotone()

    def words(self) -> int:
        return 2 * len(self.level)
