"""Sorted history of strings: levelled runs as for numbers, narrowed by prefixes."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.budget import ErrorBudget, picks, target_rank
from ..plans.layout import Layout
from . import scratch


class StringWarehouse:
    """Runs of sorted strings, in the order of their UTF-8 bytes, merged by the same schedules; kept for the session.

    Files carry least and greatest strings, so a prefix reaches the scan as a pushed filter that skips them.
    """

    def __init__(self, spark: SparkSession, path: str, kappa: int = 10, policy: str = "make_room", rows_per_file: int = 4_000_000):
        self.spark, self.path, self.rows_per_file = spark, path.rstrip("/"), rows_per_file
        self.layout = Layout(kappa, policy)
        self.runs: dict[tuple[int, int], str] = {}

    def _write(self, df: DataFrame) -> str:
        out = scratch.fresh(self.spark, "strings-run")
        df.select("value").where("value is not null").repartitionByRange("value").sortWithinPartitions("value").write.option("maxRecordsPerFile", self.rows_per_file).parquet(out)
        return out

    def append(self, values: DataFrame, step: int) -> int:
        """Add the batch of a step; the number of merges that it set off."""
        merges = self.layout.append(step)
        self.runs[step, step] = self._write(values)
        for op in merges:
            paths = [self.runs.pop((p.first, p.last)) for p in op.inputs]
            self.runs[op.output.first, op.output.last] = self._write(self.spark.read.schema("value string").parquet(*paths))
        return len(merges)

    def scan(self) -> DataFrame:
        if not self.runs:
            return self.spark.createDataFrame([], "value string")
        return self.spark.read.schema("value string").parquet(*self.runs.values())

    def accurate(self, live: DataFrame, phis, eps, residual: int = 10_000, step: int = 3) -> list[tuple]:
        """(phi, target, value): the least known string whose estimated rank, history's plus the midpoint of the live step's picks, reaches the target.

        Each round counts history by the prefixes ``step`` characters longer than the one that holds the rank;
        at most ``residual`` rows are counted by value.  Quantiles share the counts.
        """
        eps2 = ErrorBudget.from_epsilon(eps).eps2
        live = live.where("value is not null")
        past = self.scan()
        n, m = past.count(), live.count()
        entries = _picks(live, m, eps2)
        seen: dict = {}

        def counts(prefix: str, whole: bool) -> list:
            if (prefix, whole) not in seen:
                own = past.where(F.col("value").startswith(prefix)) if prefix else past
                by = F.col("value") if whole else F.substring("value", 1, len(prefix) + step)
                got = {r[0]: r[1] for r in own.groupBy(by.alias("p")).count().collect()}
                for v, _, _ in entries:  # the stream's strings are places too
                    if v.startswith(prefix):
                        got.setdefault(v if whole else v[: len(prefix) + step], 0)
                seen[prefix, whole] = sorted(got.items(), key=lambda x: x[0].encode())
            return seen[prefix, whole]

        out = []
        for phi in phis if n + m else ():
            r = target_rank(phi, n + m)
            prefix, below, size = "", 0, n
            while True:
                whole = size <= residual
                own = counts(prefix, whole)
                p, c = own[-1]
                for i, (p, c) in enumerate(own):
                    last = p if whole or len(p) < len(prefix) + step else p + "\U0010ffff" * 8  # the end of what has the prefix
                    if below + c + _estimate(entries, last, m) >= r:
                        break
                    below += c
                done = whole or len(p) < len(prefix) + step
                size, prefix = c, p
                if done:
                    break
            out.append((phi, r, prefix))
        return out


def _picks(live: DataFrame, m: int, eps2: Fraction) -> list[tuple[str, int, int]]:
    """(value, first rank, last rank) of the live step's picks: a sort of one step, its ranks from counts of files."""
    if not m:
        return []
    want = sorted(set(picks(m, eps2)))
    ordered = live.orderBy("value").rdd.map(lambda r: r[0]).zipWithIndex().toDF("value string, k bigint")
    table = live.sparkSession.createDataFrame([(k - 1,) for k in want], "w bigint")
    got: dict = {}
    for v, k in ordered.join(F.broadcast(table), F.col("k") == F.col("w")).select("value", "k").collect():  # at most 1 / eps2 + 1 rows
        a, b = got.get(v, (k + 1, k + 1))
        got[v] = (min(a, k + 1), max(b, k + 1))
    return sorted(((v, a, b) for v, (a, b) in got.items()), key=lambda x: x[0].encode())


def _estimate(entries: list, x: str, m: int) -> int:
    """Midpoint of the bounds on the live step's strings <= x."""
    low, high = 0, m
    key = x.encode("utf-8", "surrogatepass")
    for i, (v, a, b) in enumerate(entries):
        if v.encode() <= key:
            low = b
        else:
            high = a - 1 if i else 0
            break
    return (low + high) // 2
