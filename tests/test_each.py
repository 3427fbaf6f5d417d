"""Several layouts written by one job."""

from rankstore import workloads as wl
from rankstore.sources import footers, scratch, tables, warehouse
from rankstore.sources.warehouse import Warehouse, bulk_each


def test_layouts_of_one_job_are_those_of_single_loads(spark, sf, monkeypatch):
    monkeypatch.setattr(warehouse, "TILE_ROWS", 400)
    df = tables.frame(spark, sf, "lineitem")
    probes = [r[0] for r in df.select("value").orderBy("value").limit(6000).collect()][::500]
    each = bulk_each(spark, scratch.fresh(spark, "each"), df, 100, [2, 10])
    for kappa, w in each.items():
        own = Warehouse(spark, scratch.fresh(spark, "own"), kappa).bulk(df, 100)
        shape = lambda x: [(r.level, r.first, r.last, r.rows, r.files[0].vmin, r.files[-1].vmax) for r in [*x.manifest.runs, x.manifest.live]]
        assert shape(w) == shape(own) and any(len(r.files) > 1 for r in w.manifest.runs)
        assert all(a.start + a.rows == b.start and a.vmax <= b.vmin for r in w.manifest.runs for a, b in zip(r.files, r.files[1:]))
        assert (w.run_ranks(w.manifest.runs, probes) == own.run_ranks(own.manifest.runs, probes)).all()


def test_cost_by_kappa_loads_each_table_once(spark, sf, monkeypatch):
    loads = []
    whole = wl.tables.frame
    monkeypatch.setattr(wl.tables, "frame", lambda *a: loads.append(a) or whole(*a))
    monkeypatch.setattr(wl, "_cost", lambda *a: (1, 1, 8, 0.0))
    monkeypatch.setattr(wl, "at_words", lambda *a: None)
    monkeypatch.setattr(wl, "_built", {})
    assert wl.query_cost(spark, sf, ("lineitem", "docs"), (2, 3, 10), (2000,)).count() == 6
    assert len(loads) == 2


def test_page_index_is_read_as_a_whole(spark):
    out = scratch.fresh(spark, "pages")
    spark.range(-5000, 45_000, numPartitions=1).selectExpr("id * 3 as value").write.option("parquet.page.row.count.limit", 500).parquet(out)
    path = footers.totals(spark, f"{out}/*.parquet")[0][0]
    got, slow = footers._index(spark, path), None
    table, footers._table = footers._table, lambda *a: []
    try:
        slow = footers._index(spark, path)
    finally:
        footers._table = table
    assert len(got.first) > 50 and footers._table(type("T", (), {"toString": lambda s: "another head\npage-0 1 2 3"})(), "null count min max") == []
    assert all((getattr(got, k) == getattr(slow, k)).all() for k in ("first", "low", "high"))
    calls = []
    footers._table = lambda *a: calls.append(len(table(*a))) or table(*a)
    try:
        footers._index(spark, path)
    finally:
        footers._table = table
    assert calls[0] == len(got.first) == calls[1]
