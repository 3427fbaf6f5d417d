"""The combined summary of history and stream, with bounds on the rank of each entry."""

from __future__ import annotations

import math
from dataclasses import dataclass
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

MODES = ("tracked", "paper", "figure")


@dataclass
class Source:
    """A sorted list of (value, least rank, greatest rank) over ``size`` elements; ``live`` for the stream."""

    value: np.ndarray
    rmin: np.ndarray
    rmax: np.ndarray
    size: int
    live: bool = False

    def monotone(self) -> Source:
        """Ranks made non-decreasing (a sketch may give looser ones), one entry a value."""
        rmin = np.maximum.accumulate(self.rmin) if len(self.rmin) else self.rmin
        rmax = np.minimum.accumulate(self.rmax[::-1])[::-1] if len(self.rmax) else self.rmax
        return Source(self.value, rmin, rmax, self.size, self.live)

    def bounds(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Least and greatest number of elements <= each x."""
        k = np.searchsorted(self.value, x, "right")
        low = np.where(k > 0, self.rmin[np.maximum(k - 1, 0)] if len(self.value) else 0, 0)
        high = np.where(k < len(self.value), (self.rmax[np.minimum(k, len(self.value) - 1)] - 1) if len(self.value) else 0, self.size)
        first = self.value[0] if len(self.value) else None
        if first is not None:
            high = np.where(x < first, 0, high)
        return low.astype(np.int64), high.astype(np.int64)

    def estimate(self, x: np.ndarray) -> np.ndarray:
        """Integer midpoint of the bounds: 0 below the least element, ``size`` from the greatest on."""
        low, high = self.bounds(x)
        return (low + high) // 2


def from_summary(value, rank, size: int, live: bool = False) -> Source:
    return Source(np.asarray(value, np.int64), np.asarray(rank, np.int64), np.asarray(rank, np.int64), size, live)


@dataclass
class Combined:
    """Entries in order of value with bounds L, U on their ranks in everything."""

    value: np.ndarray
    src: np.ndarray
    low: np.ndarray
    high: np.ndarray


def combine(sources: list[Source], mode: str = "tracked", eps1: Fraction = Fraction(1), eps2: Fraction = Fraction(1), clamp: bool = True, counted: list[int] | None = None) -> Combined:
    """Merge the summaries.

    tracked: sums of the sources' own bounds.  paper: each summary entry stands for its share of the
    source, one more share on top for history and for the stream.  figure: as paper, but the stream's
    extra share only at entries that are not the stream's.  ``clamp`` keeps each source's part within its size.
    """
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    value = np.concatenate([s.value for s in sources]) if sources else np.zeros(0, np.int64)
    src = np.concatenate([np.full(len(s.value), i) for i, s in enumerate(sources)]) if sources else np.zeros(0, np.int64)
    order = np.lexsort((src, value))
    value, src = value[order], src[order]
    low, high = np.zeros(len(value)), np.zeros(len(value))
    for i, s in enumerate(sources):
        if mode == "tracked":
            a, b = s.bounds(value)
        else:
            k = np.searchsorted(s.value, value, "right")
            share = float(eps2 if s.live else eps1) * s.size
            extra = (1 if mode == "paper" else np.where(src == i, 0, 1)) if s.live else 0
            a, b = share * (k - 1), share * (k + extra)
            if clamp:
                a, b = np.clip(a, 0, s.size), np.clip(b, 0, s.size)
            a, b = np.where(k > 0, a, 0), np.where(k > 0, b, 0)
        low, high = low + a, high + b
    if mode == "tracked":
        low, high = low.astype(np.int64), high.astype(np.int64)
    return Combined(value, src, low, high)


def filters(ts: Combined, r: int, below: int, top: int, strict: bool = False) -> tuple[int, int]:
    """Greatest value whose U is at most r (``strict``: less than r; else ``below``), least value whose L is at least r (else ``top``)."""
    u = ts.value[ts.high < r if strict else ts.high <= r]
    v = ts.value[ts.low >= r]
    return (int(u.max()) if len(u) else below), (int(v.min()) if len(v) else top)


def bounds_frame(entries: DataFrame) -> DataFrame:
    """(value, src, l, u) from entries (src, size, value, rank), tracked bounds, as one plan.

    Each source's bounds change at its own entries only; the changes are summed over all entries in
    order of value, equal values together.  The entries are the summaries, so one task is enough.
    """
    own = W.partitionBy("src").orderBy("value")
    e = entries.groupBy("src", "size", "value").agg(F.max("rank").alias("last"), F.min("rank").alias("first"))
    e = e.withColumn("below", F.coalesce(F.lag("last").over(own), F.lit(0)))
    e = e.withColumn("dl", F.col("last") - F.col("below"))
    upto = F.coalesce(F.lead("first").over(own) - 1, F.col("size"))
    e = e.withColumn("cap", upto)
    e = e.withColumn("du", F.col("cap") - F.coalesce(F.lag("cap").over(own), F.lit(0)))
    run = W.orderBy("value").rangeBetween(W.unboundedPreceding, W.currentRow)
    sums = e.select("value", "src", F.sum("dl").over(run).alias("l"), F.sum("du").over(run).alias("u"))
    return sums


