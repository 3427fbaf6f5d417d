"""Streams: replay equals the batch path, retries change nothing, state lives in the store."""

import datetime as dt

import numpy as np
import pytest

from rankstore.functions.budget import PHIS
from rankstore.operators.answers import accurate
from rankstore.sketch.gk import GKSketch
from rankstore.sources import scratch, tables
from rankstore.sources.warehouse import Warehouse
from rankstore.streaming import ingest

STEP, VALUE = "datediff(ts, date'2024-01-01')", "round(value * 100)"


@pytest.fixture(scope="module")
def days(spark, sf, tmp_path_factory):
    folder = tmp_path_factory.mktemp("days")
    e = tables.read(spark, sf, "events").select("event_id", "ts", "value").toPandas()
    e["day"] = e.ts.dt.date
    import os

    for k, (day, own) in enumerate(sorted(e.groupby("day"), key=lambda x: x[0])):
        path = folder / f"{day}.parquet"
        own.drop(columns="day").astype({"ts": "datetime64[us]"}).to_parquet(path)
        os.utime(path, (1_700_000_000 + k * 60,) * 2)
    return folder, e


def run(spark, days, name, **kw):
    w = Warehouse(spark, scratch.fresh(spark, name), 10)
    s = ingest.StreamIngest(w, STEP, VALUE, "0.05", **kw)
    stream = ingest.read_stream(spark, str(days), "event_id long, ts timestamp_ntz, value double", 6)
    s.start(stream, scratch.fresh(spark, "checkpoint")).awaitTermination()
    return w, s


def test_replay_equals_batch(spark, sf, days):
    folder, e = days
    w, s = run(spark, folder, "replay")
    bulk = Warehouse(spark, scratch.fresh(spark, "bulk"), 10).bulk(tables.frame(spark, sf, "events"), 29)
    assert [(r.first, r.last, r.rows) for r in w.manifest.runs] == [(r.first, r.last, r.rows) for r in bulk.manifest.runs]
    assert s.sketch().n == bulk.manifest.live.rows and s.state["closed"] == 28
    every = np.sort(np.round(e.value * 100).astype(np.int64))
    for a in accurate(s.view(), PHIS):
        lt, le = np.searchsorted(every, a.value, "left"), np.searchsorted(every, a.value, "right")
        assert max(0, lt + 1 - a.target, a.target - le) <= 0.05 * s.sketch().n + 1
    before = w.manifest.version
    s.batch(tables.read(spark, sf, "events"), s.state["batch"])  # delivered again
    assert w.manifest.version == before
    again = ingest.StreamIngest(w, STEP, VALUE, "0.05")
    assert again.state == s.state


@pytest.mark.parametrize("late,dropped,extra", [("drop", 1, 0), ("next_step", 0, 1)])
def test_late_rows(spark, late, dropped, extra):
    w = Warehouse(spark, scratch.fresh(spark, "late"), 3)
    s = ingest.StreamIngest(w, "step", "value", "0.1", late=late)
    frame = lambda rows: spark.createDataFrame(rows, "step long, value double")
    s.batch(frame([(0, 1.0), (0, 2.0), (1, 3.0)]), 0)
    s.batch(frame([(2, 4.0), (0, 9.0), (None, 1.0), (2, None)]), 1)
    assert s.state["dropped"] == dropped
    assert w.rows == 3 + extra if late == "next_step" else w.rows == 3
    with pytest.raises(ValueError):
        ingest.StreamIngest(w, "step", "value", "0.1", late="keep")


def test_empty_batch(spark):
    w = Warehouse(spark, scratch.fresh(spark, "none"), 3)
    s = ingest.StreamIngest(w, "step", "value", "0.1")
    s.batch(spark.createDataFrame([], "step long, value double"), 0)
    assert s.sketch() is None and accurate(s.view(), PHIS) == []


def test_windows_of_a_stream(spark, days):
    folder, e = days
    stream = ingest.event_time(ingest.read_stream(spark, str(folder), "event_id long, ts timestamp_ntz, value double", 5), delay="1 hour")
    q = ingest.step_counts(ingest.deduplicated(stream)).writeStream.format("memory").queryName("steps").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    got = dict(spark.sql("SELECT cast(start AS date), n FROM steps").collect())
    want = e.groupby("day").size().to_dict()
    assert got == {d: n for d, n in want.items() if d < dt.date(2024, 1, 30)}


def test_state_store_sketch(spark, days):
    folder, e = days
    stream = ingest.read_stream(spark, str(folder), "event_id long, ts timestamp_ntz, value double", 10).selectExpr(f"{STEP} AS step", f"cast({VALUE} AS bigint) AS value")
    kept = {}

    def keep(df, _):
        import json

        for step, shard, n, text in df.collect():
            kept[step, shard] = GKSketch.load(json.loads(text))

    q = ingest.sketch_stream(stream, 0.05, shards=2).writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", scratch.fresh(spark, "tws")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sum(s.n for s in kept.values()) == len(e)
