"""Ranks, fractions and error budgets in exact integer arithmetic."""

from __future__ import annotations

import math
from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction

PHIS = tuple(Decimal(x) for x in ("0.01", "0.05", "0.25", "0.5", "0.75", "0.95", "0.99", "1"))


def fraction(x) -> Fraction:
    """Exact value of a decimal string, Decimal, int or Fraction; a float counts by its shortest decimal form."""
    return Fraction(str(x)) if isinstance(x, float) else Fraction(x)


def target_rank(phi, n: int) -> int:
    """Rank of the phi-quantile among n elements: ceil(phi n)."""
    f = fraction(phi)
    if not 0 < f <= 1:
        raise ValueError(f"phi must be in (0, 1], not {phi}")
    return max(1, math.ceil(f * n))


def check_epsilon(eps) -> Fraction:
    f = fraction(eps)
    if not 0 < f <= 1:
        raise ValueError(f"epsilon must be in (0, 1], not {eps}")
    return f


def picks(size: int, eps: Fraction) -> list[int]:
    """Ranks that a summary keeps of ``size`` sorted elements: the first, then every eps-th share, the last at most ``size``."""
    if size <= 0:
        return []
    beta = math.ceil(1 / eps + 1)
    return [1] + [min(size, math.ceil(i * eps * size)) for i in range(1, beta)]


@dataclass(frozen=True)
class ErrorBudget:
    """Shares of the error: eps1 for history's summaries, eps2 for the stream's sketch."""

    eps: Fraction
    eps1: Fraction
    eps2: Fraction

    @classmethod
    def from_epsilon(cls, eps) -> ErrorBudget:
        e = check_epsilon(eps)
        return cls(e, e / 2, e / 4)

    @property
    def beta1(self) -> int:
        return math.ceil(1 / self.eps1 + 1)

    @property
    def beta2(self) -> int:
        return math.ceil(1 / self.eps2 + 1)


def levels(kappa: int, steps: int) -> int:
    """ceil(log_kappa steps), at least 1, by multiplication."""
    k, p = 0, 1
    while p < steps:
        p *= kappa
        k += 1
    return max(1, k)


def gk_words(eps: float, m: int) -> float:
    """Published worst case of the sketch, in words: three a tuple."""
    return 3 * 11 / (2 * eps) * math.log2(max(2.0, 2 * eps * m))


@dataclass(frozen=True)
class MemoryPlan:
    """Sizes of both summaries from a number of words, ``split`` of it for the stream."""

    words: int
    beta1: int
    eps1: Fraction
    eps2: float
    partitions: int

    @classmethod
    def from_words(cls, words: int, kappa: int, steps: int, m: int, split: Fraction = Fraction(1, 2)) -> MemoryPlan:
        parts = min(steps, kappa * levels(kappa, steps))
        beta1 = max(2, int((1 - split) * words) // (2 * parts))
        share = float(split * words)
        lo, hi = 1e-12, 1.0
        for _ in range(100):
            mid = math.sqrt(lo * hi)
            lo, hi = (lo, mid) if gk_words(mid, m) + math.ceil(1 / mid + 1) <= share else (mid, hi)
        return cls(words, beta1, Fraction(1, beta1 - 1), hi, parts)

    @classmethod
    def from_bytes(cls, size: int, kappa: int, steps: int, m: int, split: Fraction = Fraction(1, 2)) -> MemoryPlan:
        return cls.from_words(size // 8, kappa, steps, m, split)
