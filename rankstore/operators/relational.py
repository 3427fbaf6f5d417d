"""Operators that quantile work needs around it: cells, as-of joins, run lengths, grouped medians."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.warehouse import tile


def between(df: DataFrame, lo, hi, column: str = "value") -> DataFrame:
    """Rows with lo < column <= hi; reaches a Parquet scan as pushed filters."""
    return df.where((F.col(column) > lo) & (F.col(column) <= hi))


def cell(column, low: int, width: int) -> Column:
    """Number of the equal-width cell (low + c width, low + (c + 1) width] of an integer; plain arithmetic, so it stays in generated code."""
    return F.expr(f"({column} - {low} - 1) div {width}")


def to_cells(df: DataFrame, cuts: list[int], column: str = "value") -> DataFrame:
    """Add ``cell``: how many of the sorted cuts are below the value.  A literal array, no nested-loop join."""
    array = F.array(*(F.lit(c).cast("bigint") for c in sorted(cuts)))
    return df.withColumn("cell", F.size(F.filter(array, lambda c: c < F.col(column))))


def run_lengths(df: DataFrame, column: str = "value") -> DataFrame:
    """(value, mult): discrete columns shrink by orders of magnitude."""
    return df.groupBy(F.col(column).alias("value")).agg(F.count("*").alias("mult"))


def cuts_of(df: DataFrame, column: str, parts: int) -> list[int]:
    """At most ``parts`` - 1 values that cut the column into about equal shares."""
    got = df.agg(F.percentile_approx(column, [k / parts for k in range(1, parts)], 10 * parts)).first()[0] if parts > 1 else None
    return sorted({int(x) for x in got or ()})


def running_total(counts: DataFrame, value: str = "value", count: str = "mult", name: str = "le", parts: int = 64) -> DataFrame:
    """Add the sum of ``count`` over all rows up to each value, equal values together.

    Rows are tiled by value; a window runs inside a tile, and the tiles' totals, few, are added: no task gets everything.
    """
    tiled = counts.withColumn("__tile", tile(cuts_of(counts, value, parts), value))
    totals = sorted(tiled.groupBy("__tile").agg(F.sum(count)).collect())
    before, rows = 0, []
    for t, n in totals:
        rows.append((t, before))
        before += n or 0
    base = counts.sparkSession.createDataFrame(rows or [(-1, 0)], "__tile int, __before bigint")
    own = W.partitionBy("__tile").orderBy(value).rangeBetween(W.unboundedPreceding, W.currentRow)
    return tiled.join(F.broadcast(base), "__tile").withColumn(name, F.sum(count).over(own) + F.col("__before")).drop("__tile", "__before")  # a row a tile


def first_at_least(ranks: DataFrame, bounds: DataFrame, parts: int = 64) -> DataFrame:
    """As-of join: for every r of ``ranks`` the least value of (value, l) with l >= r (null: none).

    Both sides are tiled by l and sorted inside the tiles; a rank whose tile has no such entry takes the least value of the later tiles, which are few.
    """
    cuts = cuts_of(bounds, "l", parts)
    both = ranks.select("r", F.lit(None).cast("bigint").alias("value"), F.lit(0).alias("kind")).unionAll(bounds.select(F.col("l").alias("r"), "value", F.lit(1).alias("kind")))
    both = both.withColumn("tile", tile(cuts, "r"))
    least = dict(both.where("kind = 1").groupBy("tile").agg(F.min("value")).collect())
    rows, after = [], None
    for t in range(len(cuts), -1, -1):
        rows.append((t, after))
        after = min((x for x in (after, least.get(t)) if x is not None), default=None)
    later = ranks.sparkSession.createDataFrame(rows, "tile int, after bigint")
    own = W.partitionBy("tile").orderBy("r", "kind").rowsBetween(W.currentRow, W.unboundedFollowing)
    got = both.withColumn("value", F.min("value").over(own)).where("kind = 0")
    return got.join(F.broadcast(later), "tile").select("r", F.least("value", "after").alias("value"))  # a row a tile


def grouped_quantile(df: DataFrame, keys: list[str], num: int, den: int, value: str = "value", name: str = "q", cells: int = 4096) -> DataFrame:
    """Exact num/den-quantile of every group, of integers.

    All groups narrow together: a round counts ``cells`` equal cells of each group's interval and keeps the one that holds the
    rank, so what is sorted is at most ``cells`` rows a group, however large the groups are, and a range of 64 bits takes six rounds of one plan.
    """
    kind = df.schema[value].dataType
    ks = [f"__k{i}" for i in range(len(keys))]
    v = df.select(*(F.col(k).alias(a) for k, a in zip(keys, ks)), F.col(value).cast("bigint").alias("__v")).where("__v is not null")
    low, high = v.agg(F.min("__v"), F.max("__v")).first()
    state = v.groupBy(*ks).agg(F.count("*").alias("n"), F.lit((low or 0) - 1).cast("bigint").alias("lo"), F.lit(0).cast("bigint").alias("below"))
    state = state.withColumn("r", F.expr(f"(n * {num} + {den - 1}) div {den}")).drop("n")
    span = (high - low + 1) if low is not None else 1
    width = max(1, -(-span // cells))
    while True:
        s = state.select(*(F.col(a).alias(f"{a}s") for a in ks), "lo", "below", "r")
        same = None
        for a in ks:
            one = F.col(a).eqNullSafe(F.col(f"{a}s"))
            same = one if same is None else same & one
        open_ = v.join(s, same).where((F.col("__v") > F.col("lo")) & (F.col("__v") <= F.col("lo") + span))
        count = open_.groupBy(*ks, "lo", "below", "r", F.expr(f"(__v - lo - 1) div {width}").alias("b")).agg(F.count("*").alias("c"))
        upto = F.col("below") + F.sum("c").over(W.partitionBy(*ks).orderBy("b"))
        hit = count.withColumn("upto", upto).where("upto >= r and upto - c < r")
        state = hit.select(*ks, (F.col("lo") + F.col("b") * width).alias("lo"), (F.col("upto") - F.col("c")).alias("below"), "r")
        if width == 1:
            return state.select(*(F.col(a).alias(k) for a, k in zip(ks, keys)), (F.col("lo") + 1).cast(kind).alias(name))
        span, width = width, max(1, -(-width // cells))


def plan_facts(df: DataFrame) -> dict[str, int]:
    """Counts of what matters in the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: text.count(v) for k, v in {"exchanges": "Exchange", "pushed": "PushedFilters: [Is", "broadcast_joins": "BroadcastHashJoin", "nested_loops": "BroadcastNestedLoopJoin", "cartesian": "CartesianProduct", "python": "Python"}.items()}
