"""Sketches of a column in two phases: one a task, merged in groups, then on the driver."""

from __future__ import annotations

import json
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .gk import GKSketch
from .qdigest import QDigest


def gk(df: DataFrame, eps: float, column: str = "value", groups: int | None = None, whole: bool = False) -> GKSketch:
    """Sketch of all values at error eps n: tasks and groups fold at eps / 2, the last fold is at eps.

    What reaches the driver is one small sketch a group, the square root of the number of tasks.  ``whole``: one
    sketch at eps sees all rows in turn, in one task.
    """

    def sketch(batches):
        s = GKSketch(eps if whole else eps / 2)
        for b in batches:
            s.insert(b.column(0).drop_null().to_numpy(zero_copy_only=False))
        yield pa.RecordBatch.from_arrays([pa.array([json.dumps(s.dump())])], ["s"])

    def join(batches):
        s = GKSketch(eps / 2)
        for b in batches:
            for x in b.column(0).to_pylist():
                s.merge(GKSketch.load(json.loads(x)))
        yield pa.RecordBatch.from_arrays([pa.array([json.dumps(s.dump())])], ["s"])

    values = df.select(F.col(column).cast("bigint").alias("v"))
    if whole:
        row = values.coalesce(1).mapInArrow(sketch, "s string").first()
        return GKSketch.load(json.loads(row[0])) if row else GKSketch(eps)
    parts = values.mapInArrow(sketch, "s string")
    n = groups or max(1, math.isqrt(max(1, df.rdd.getNumPartitions())))
    out = GKSketch(eps)
    for r in parts.repartition(n).mapInArrow(join, "s string").collect():
        out.merge(GKSketch.load(json.loads(r[0])))
    return out


def gk_by_step(df: DataFrame, eps: float) -> dict[int, GKSketch]:
    """Sketches at error eps n of every step of (value, step), in one job: each task sends one small sketch a step."""

    def sketch(batches):
        held: dict[int, GKSketch] = {}
        for b in batches:
            step, v = (b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("step", "value"))
            for k in np.unique(step).tolist():
                held.setdefault(k, GKSketch(eps / 2)).insert(v[step == k])
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64()), pa.array([json.dumps(s.dump()) for s in held.values()], pa.string())], ["step", "s"])

    out: dict[int, GKSketch] = {}
    for step, text in df.select("step", "value").mapInArrow(sketch, "step bigint, s string").orderBy("step").collect():
        out.setdefault(step, GKSketch(eps)).merge(GKSketch.load(json.loads(text)))
    return out


def qdigest(df: DataFrame, eps: float, column: str = "value", universe: tuple[int, int] | None = None) -> QDigest:
    """Digest of all values; the universe is their range unless it is given."""
    low, high = universe or df.agg(F.min(column), F.max(column)).first()
    if low is None:
        return QDigest(eps, 1)
    bits = max(1, int(high - low).bit_length())

    def digest(batches):
        s = QDigest(eps, bits, low)
        for b in batches:
            s.merge(QDigest.of(b.column(0).drop_null().to_numpy(zero_copy_only=False), eps, bits, low))
        yield pa.RecordBatch.from_arrays([pa.array(s.level), pa.array(s.index), pa.array(s.count), pa.array(np.full(len(s.level), s.n))], ["level", "index", "count", "n"])

    parts = df.select(F.col(column).cast("bigint").alias("v")).mapInArrow(digest, "level bigint, index bigint, count bigint, n bigint")
    out = QDigest(eps, bits, low)
    rows = parts.groupBy("level", "index").agg(F.sum("count")).collect()  # nodes are few, whatever the data
    if rows:
        out.level, out.index, out.count = (np.array(x, np.int64) for x in zip(*rows))
        out.n = int(out.count.sum())
        out.compress()
    return out
