"""Exact ranks and quantiles without a global sort."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.budget import target_rank
from .intervals import count_cells, segments

CELLS = 4096


def rank_of(df: DataFrame, values: list[int], column: str = "value") -> DataFrame:
    """(value, rank_lt, rank_le) of the given values: one scan, conditional counts, no shuffle of rows."""
    spark = df.sparkSession
    values = sorted(set(values))
    if not values:
        return spark.createDataFrame([], "value bigint, rank_lt bigint, rank_le bigint")
    aggs = [F.struct(F.lit(v).cast("bigint").alias("value"), F.count_if(F.col(column) < v).alias("rank_lt"), F.count_if(F.col(column) <= v).alias("rank_le")) for v in values]
    return df.agg(F.array(*aggs).alias("a")).select(F.inline("a"))


def exact_quantiles(df: DataFrame, phis, column: str = "value", cells: int = CELLS) -> DataFrame:
    """(phi, target_rank, value): the smallest element with rank >= ceil(phi n), for every phi.

    Radix selection on the values: each round counts about ``cells`` equal cells of each open interval in one
    scan and keeps the cell that holds the rank; 64 bits take at most six rounds, a cell of one value is
    the answer.  The open intervals are disjoint ranges that reach the scan as filters.  No row is shuffled, only counts of cells.
    """
    spark = df.sparkSession
    low, high, n = df.agg(F.min(column), F.max(column), F.count(column)).first()
    schema = "phi decimal(9,6), target_rank bigint, value bigint"
    if not n:
        return spark.createDataFrame([], schema)
    state = {i: [phi, target_rank(phi, n), int(low) - 1, int(high), 0] for i, phi in enumerate(phis)}
    v = df.select(F.col(column).cast("bigint").alias("v"))
    while todo := [i for i, s in state.items() if s[3] - s[2] > 1]:
        for a in range(0, len(todo), 32):
            parts = segments(sorted({(state[i][2], state[i][3]) for i in todo[a : a + 32]}), cells)
            counts = count_cells(v, parts, "v")
            for i in todo[a : a + 32]:
                _, r, lo, hi, below = state[i]
                for p, c in zip(parts, counts):
                    if p.lo < lo or p.hi > hi:
                        continue
                    upto = below + c.cumsum()
                    if upto[-1] >= r:
                        k = int((upto < r).sum())
                        state[i][2:] = [p.lo + k * p.width, min(p.lo + (k + 1) * p.width, p.hi), int(upto[k] - c[k])]
                        break
                    below = int(upto[-1])
    return spark.createDataFrame([(s[0], s[1], s[3]) for s in state.values()], schema)


def string_quantiles(df: DataFrame, phis, column: str = "value", residual: int = 10_000, step: int = 3) -> DataFrame:
    """(phi, target_rank, value) of strings, in the order of their bytes.

    Strings have no midpoint, so the interval narrows by elements: each round counts the prefixes that are
    ``step`` characters longer than the one that holds the rank, in one scan, until at most ``residual`` rows
    are left, which are counted by value.
    """
    spark = df.sparkSession
    v = df.select(F.col(column).cast("string").alias("v")).where("v is not null")
    n = v.count()
    seen: dict = {}

    def counts(prefix: str, whole: bool) -> list:
        """Counts by longer prefix (or by value) below a prefix; quantiles share them."""
        if (prefix, whole) not in seen:
            own = v.where(F.col("v").startswith(prefix)) if prefix else v
            by = F.col("v") if whole else F.substring("v", 1, len(prefix) + step)
            seen[prefix, whole] = sorted(own.groupBy(by.alias("p")).count().collect(), key=lambda x: x[0].encode())
        return seen[prefix, whole]

    rows = []
    for phi in phis if n else ():
        r = target_rank(phi, n)
        prefix, below, size = "", 0, n
        while True:
            whole = size <= residual
            for p, c in counts(prefix, whole):
                if below + c >= r:
                    break
                below += c
            size = c
            done = whole or len(p) < len(prefix) + step  # a shorter one is a whole value
            prefix = p
            if done:
                break
        rows.append((phi, r, prefix))
    return spark.createDataFrame(rows, "phi decimal(9,6), target_rank bigint, value string")
