"""Deterministic rank sketch: sorted tuples with honest rank bounds, built by batches and mergeable."""

from __future__ import annotations

import numpy as np

from ..operators.bounds import Source


class GKSketch:
    """Entries (value, rmin, rmax); the gap rmax[i+1] - rmin[i] stays within 2 eps n, so any rank is found within eps n.

    Merging adds the neighbours' ranks of the other sketch to both bounds, which keeps the gap within the
    sum of both allowances; folding drops an entry only while the gap stays within the allowance, so it
    adds no error.
    """

    def __init__(self, eps: float):
        if not 0 < eps <= 1:
            raise ValueError("eps must be in (0, 1]")
        self.eps = eps
        self.n = 0
        self.value = np.zeros(0, np.int64)
        self.rmin = np.zeros(0, np.int64)
        self.rmax = np.zeros(0, np.int64)

    @classmethod
    def of(cls, values: np.ndarray, eps: float) -> GKSketch:
        s = cls(eps)
        s.insert(values)
        return s

    def insert(self, values: np.ndarray) -> None:
        """Add a batch in any order."""
        if not len(values):
            return
        other = GKSketch(self.eps)
        other.value = np.sort(np.asarray(values, np.int64))
        other.n = len(values)
        other.rmin = np.arange(1, other.n + 1)
        other.rmax = other.rmin.copy()  # exact, so left whole until it is merged
        self.merge(other)

    def merge(self, other: GKSketch) -> None:
        """Take in another sketch; equal values of the other count as smaller."""
        if not other.n:
            return
        if not self.n:
            self.value, self.rmin, self.rmax, self.n = other.value.copy(), other.rmin.copy(), other.rmax.copy(), other.n
            self.fold()
            return

        def shifted(a: GKSketch, b: GKSketch, side: str):
            k = np.searchsorted(b.value, a.value, side)
            low = np.where(k > 0, b.rmin[np.maximum(k - 1, 0)], 0)
            high = np.where(k < len(b.value), b.rmax[np.minimum(k, len(b.value) - 1)] - 1, b.n)
            return a.rmin + low, a.rmax + high

        a_min, a_max = shifted(self, other, "right")
        b_min, b_max = shifted(other, self, "left")
        value = np.concatenate([other.value, self.value])
        order = np.argsort(value, kind="stable")
        self.value = value[order]
        self.rmin = np.concatenate([b_min, a_min])[order]
        self.rmax = np.concatenate([b_max, a_max])[order]
        self.n += other.n
        self.fold()

    def fold(self, eps: float | None = None) -> None:
        """Drop entries while every gap stays within twice the allowance; the first and the last stay."""
        allow = int(2 * (self.eps if eps is None else eps) * self.n)
        if len(self.value) < 3:
            return
        keep, i, last = [0], 0, len(self.value) - 1
        while i < last:
            j = int(np.searchsorted(self.rmax, self.rmin[i] + allow, "right")) - 1
            i = min(max(j, i + 1), last)
            keep.append(i)
        k = np.array(keep)
        self.value, self.rmin, self.rmax = self.value[k], self.rmin[k], self.rmax[k]

    def shrink(self, tuples: int) -> float:
        """Fold to at most ``tuples`` entries; the error share that is left."""
        eps = self.eps
        while len(self.value) > max(2, tuples):
            eps *= 1.05
            self.fold(eps)
        self.eps = max(self.eps, self.error())
        return self.error()

    def error(self) -> float:
        """Largest half gap, as a share of n."""
        if self.n == 0 or len(self.value) < 2:
            return 0.0
        return float((self.rmax[1:] - self.rmin[:-1]).max()) / (2 * self.n)

    def rank_bounds(self, x) -> tuple[np.ndarray, np.ndarray]:
        return self.source().bounds(np.atleast_1d(np.asarray(x, np.int64)))

    def query(self, r: int) -> int:
        """An element whose rank is within eps n of r."""
        if not self.n:
            raise ValueError("empty sketch")
        worst = np.maximum(r - self.rmin, self.rmax - r)
        return int(self.value[int(np.argmin(worst))])

    def summary(self, eps2) -> list[int]:
        """Elements of rank about i eps2 n, the least and the greatest among them."""
        count = int(np.ceil(1 / float(eps2)))
        ranks = [1] + [min(self.n, int(np.ceil(i * float(eps2) * self.n))) for i in range(1, count + 1)]
        return [self.query(r) for r in ranks]

    def source(self) -> Source:
        return Source(self.value, self.rmin, self.rmax, self.n, live=True).monotone()

    def words(self) -> int:
        return 3 * len(self.value)

    def dump(self) -> dict:
        return {"eps": self.eps, "n": self.n, "value": self.value.tolist(), "rmin": self.rmin.tolist(), "rmax": self.rmax.tolist()}

    @classmethod
    def load(cls, d: dict) -> GKSketch:
        s = cls(d["eps"])
        s.n = d["n"]
        s.value, s.rmin, s.rmax = (np.array(d[k], np.int64) for k in ("value", "rmin", "rmax"))
        return s
