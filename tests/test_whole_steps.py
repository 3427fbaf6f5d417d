"""The registered update runs over every step of the table."""

from rankstore import queries as q
from rankstore.sources import tables


def test_update_runs_over_all_steps(spark, sf, monkeypatch):
    seen = {}
    monkeypatch.setattr(q.wl, "update_time", lambda spark, sf, **k: seen.update(k) or spark.createDataFrame([(0, 0, 0)], "step int, merges int, blocks bigint"))
    q.queries()["update_steps"](spark, sf)
    last = tables.frame(spark, sf, "lineitem").agg({"step": "max"}).first()[0]
    assert seen["steps"] == last + 1
