"""Connected components of an edge table, by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .storage import discard, materialise


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(id, root) of every vertex of ``edges`` (a, b): root is the least id of its component.

    Each round links the neighbours of a vertex to their least member, first those above it, then
    those below; every round is a table in the shared folder.  Rounds grow with the logarithm of the
    longest path.  Raises if they don't settle.
    """
    now = materialise(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    state = _state(now)
    for _ in range(max_rounds):
        both = now.unionAll(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.withColumn("m", F.least("a", F.min("b").over(W.partitionBy("a"))))
        large = low.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.withColumn("m", F.min("b").over(W.partitionBy("a")))
        small = low.select("a", F.col("m").alias("b")).unionAll(low.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))).distinct()
        new = materialise(small, "edges")
        discard(now)
        now, before, state = new, state, _state(new)
        if state == before:
            return now.select(F.col("a").alias("id"), F.col("b").alias("root")).unionAll(now.select(F.col("b").alias("id"), F.col("b").alias("root")).distinct())
    raise RuntimeError(f"components didn't settle in {max_rounds} rounds")


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("a", "b") % 1_000_003)).first())
