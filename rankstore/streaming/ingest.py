"""Live data into the warehouse: a sketch and staged rows for every open step, a sorted partition for every closed one."""

from __future__ import annotations

import json
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.answers import View, open_view
from ..sketch import build
from ..sketch.gk import GKSketch
from ..sources import scratch
from ..sources.warehouse import Report, Warehouse


def read_stream(spark: SparkSession, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream, in order of arrival."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def demo_stream(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """(ts, value) without a source; for Kafka use format("kafka") with kafka.bootstrap.servers and subscribe."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().select(F.col("timestamp").alias("ts"), "value")


def event_time(df: DataFrame, column: str = "ts", delay: str = "1 day") -> DataFrame:
    """A watermark on a column that may be a timestamp without time zone."""
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


class StreamIngest:
    """foreachBatch sink.  State is a small file a batch: sketches of the open steps, where their rows are staged.

    A step closes once a later step has arrived ``lag`` steps on.  Rows of closed steps are dropped
    (``late="drop"``) or counted with the oldest open step (``late="next_step"``).  A batch id that was
    applied before changes nothing; a crash between the partition and the state repeats both harmlessly.
    """

    def __init__(self, warehouse: Warehouse, step_expr: str, value_expr: str, eps, late: str = "drop", lag: int = 1):
        if late not in ("drop", "next_step"):
            raise ValueError('late must be "drop" or "next_step"')
        self.warehouse, self.step_expr, self.value_expr = warehouse, step_expr, value_expr
        self.eps, self.late, self.lag = Fraction(str(eps)), late, lag
        self.spark = warehouse.spark
        self.folder = f"{warehouse.path}/stream"
        self.reports: list[Report] = []
        found = [n for n in scratch.names(self.spark, self.folder) if n.endswith(".json")]
        self.state = json.loads(scratch.read_text(self.spark, f"{self.folder}/{found[-1]}")) if found else {"batch": -1, "open": {}, "closed": -1, "dropped": 0}

    def start(self, df: DataFrame, checkpoint: str, **trigger) -> StreamingQuery:
        return df.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()

    def batch(self, df: DataFrame, batch_id: int) -> None:
        if batch_id <= self.state["batch"]:
            return
        state = json.loads(json.dumps(self.state))
        rows = df.select(F.expr(self.step_expr).cast("bigint").alias("step"), F.expr(self.value_expr).cast("bigint").alias("value")).where("step is not null and value is not null")
        path = f"{self.folder}/staged/{batch_id:012d}"
        first_open = state["closed"] + 1
        state["dropped"] += rows.where(F.col("step") < first_open).count() if self.late == "drop" else 0
        rows = rows.where(F.col("step") >= first_open) if self.late == "drop" else rows.withColumn("step", F.greatest("step", F.lit(first_open)))
        rows.write.mode("overwrite").partitionBy("step").parquet(path)
        staged = self.spark.read.schema("value bigint, step bigint").parquet(path)
        for step, sketch in build.gk_by_step(staged, float(self.eps) / 2).items():
            own = state["open"].setdefault(str(step), {"sketch": None, "staged": []})
            if own["sketch"] is not None:
                old = GKSketch.load(own["sketch"])
                old.merge(sketch)
                sketch = old
            own["sketch"] = sketch.dump()
            own["staged"].append(path)
        for step in sorted(map(int, state["open"])):
            if step <= max(map(int, state["open"])) - self.lag:
                self._close(step, state)
        state["batch"] = batch_id
        self.state = state
        scratch.write_once(self.spark, f"{self.folder}/{batch_id:012d}.json", json.dumps(state))
        self._tidy(state)

    def _tidy(self, state: dict, keep: int = 2) -> None:
        """Delete older states, and staged rows that no open step needs."""
        for n in sorted(n for n in scratch.names(self.spark, self.folder) if n.endswith(".json"))[:-keep]:
            scratch.remove(self.spark, f"{self.folder}/{n}")
        needed = {p.split("/")[-1] for own in state["open"].values() for p in own["staged"]}
        for n in scratch.names(self.spark, f"{self.folder}/staged"):
            if n not in needed and int(n) <= state["batch"]:
                scratch.remove(self.spark, f"{self.folder}/staged/{n}")

    def _close(self, step: int, state: dict) -> None:
        own = state["open"].pop(str(step))
        parts = [self.spark.read.schema("value bigint, step bigint").parquet(p).where(F.col("step") == step).select("value") for p in own["staged"]]
        rows = parts[0]
        for p in parts[1:]:
            rows = rows.unionAll(p)
        self.reports.append(self.warehouse.append(rows, step, token=f"step-{step}"))
        state["closed"] = max(state["closed"], step)

    def sketch(self) -> GKSketch | None:
        """One sketch of all open steps: the live stream."""
        out = None
        for own in self.state["open"].values():
            s = GKSketch.load(own["sketch"])
            if out is None:
                out = s
            else:
                out.merge(s)
        return out

    def view(self) -> View:
        """History of the current manifest with the sketch of the open steps; a step is in one of them, never in both."""
        s = self.sketch()
        return open_view(self.warehouse, self.eps, s.source() if s is not None else None, live=s is not None)


def step_counts(df: DataFrame, width: str = "1 day", slide: str | None = None, column: str = "ts") -> DataFrame:
    """(start, n, total) by tumbling or sliding window; on a stream add a watermark first."""
    w = F.window(column, width, slide) if slide else F.window(column, width)
    return df.groupBy(w).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(df: DataFrame, gap: str = "6 hours", key: str = "user_id", column: str = "ts") -> DataFrame:
    """(key, start, end, n) by bursts of activity."""
    return df.groupBy(key, F.session_window(column, gap)).agg(F.count("*").alias("n")).select(key, F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def enriched(df: DataFrame, side: DataFrame, key: str, side_key: str) -> DataFrame:
    """A stream joined with a table that is read anew in every batch."""
    return df.join(side, F.col(key) == F.col(side_key))


def deduplicated(df: DataFrame, key: str = "event_id") -> DataFrame:
    """One row a key while it is within the watermark."""
    return df.dropDuplicatesWithinWatermark([key])


def sketch_stream(df: DataFrame, eps: float, step: str = "step", value: str = "value", shards: int = 8) -> DataFrame:
    """(step, shard, n, sketch): a sketch kept in the state store for every step and shard, sent on after every batch.

    For steps too large for one task; merge the shards' sketches to read a step.  Needs the RocksDB state store.
    """
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class Keep(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.kept = handle.getValueState("sketch", "s string")

        def handleInputRows(self, key, rows, timers):
            old = self.kept.get() if self.kept.exists() else None
            s = GKSketch.load(json.loads(old[0])) if old else GKSketch(eps)
            for pdf in rows:
                s.insert(pdf[value].to_numpy(np.int64))
            text = json.dumps(s.dump())
            self.kept.update((text,))
            yield pd.DataFrame({"step": [key[0]], "shard": [key[1]], "n": [s.n], "sketch": [text]})

        def close(self) -> None:
            pass

    keyed = df.select(F.col(step).cast("bigint").alias("step"), F.col(value).cast("bigint").alias(value), F.pmod(F.xxhash64(value), F.lit(shards)).cast("int").alias("shard"))
    return keyed.groupBy("step", "shard").transformWithStateInPandas(Keep(), "step bigint, shard int, n bigint, sketch string", "Update", "None")
