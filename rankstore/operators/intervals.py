"""Counting in disjoint intervals of values: what narrowing searches share."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Segment:
    """Values in (lo, hi], in cells of ``width``."""

    lo: int
    hi: int
    width: int

    @property
    def cells(self) -> int:
        return -(-(self.hi - self.lo) // self.width)

    def ends(self) -> np.ndarray:
        """Last value of each cell."""
        return np.minimum(self.lo + self.width * np.arange(1, self.cells + 1), self.hi)


def segments(intervals: list[tuple[int, int]], probes: int) -> list[Segment]:
    """The intervals (lo, hi] cut at each other's ends, in order; each of them gets about ``probes`` cells."""
    ends = sorted({x for lo, hi in intervals for x in (lo, hi)})
    out = []
    for a, b in zip(ends, ends[1:]):
        own = [hi - lo for lo, hi in intervals if lo <= a and b <= hi]
        if own:
            out.append(Segment(a, b, max(1, -(-min(own) // probes))))
    return out


def place(parts: list[Segment], column: str = "value") -> tuple[Column, Column]:
    """(number of the segment, number of the cell in it) of a value that is in one: a balanced tree of comparisons."""

    def node(lo: int, hi: int, leaf) -> Column:
        if lo == hi:
            return leaf(lo)
        mid = (lo + hi) // 2
        return F.when(F.col(column) <= parts[mid].hi, node(lo, mid, leaf)).otherwise(node(mid + 1, hi, leaf))

    cell = lambda k: F.expr(f"({column} - ({parts[k].lo}L) - 1L) div {parts[k].width}L")
    return node(0, len(parts) - 1, F.lit), node(0, len(parts) - 1, cell)


def count_cells(df: DataFrame, parts: list[Segment], column: str = "value") -> list[np.ndarray]:
    """Rows in every cell of the disjoint segments; rows outside are not counted.  One scan, only counts are shuffled."""
    out = [np.zeros(s.cells, np.int64) for s in parts]
    if not parts:
        return out
    hit = None
    for s in parts:
        one = (F.col(column) > s.lo) & (F.col(column) <= s.hi)
        hit = one if hit is None else hit | one
    seg, cell = place(parts, column)
    for s, b, c in df.where(hit).groupBy(seg.alias("s"), cell.alias("b")).count().collect():
        out[s][b] = c
    return out
