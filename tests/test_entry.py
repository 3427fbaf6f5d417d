"""Every registered query with a SQL twin, on the small tables; the entry point; the SQL surface."""

import duckdb
import pytest

import __spark_entry__ as entry
from rankstore import queries as q
from rankstore import sqlapi
from rankstore import workloads as wl
from rankstore.sources import tables

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


#: Sweeps over whole grids, which take minutes, and claims that need more rows than the smallest tables have; the driver runs them all at sf0.01.
SWEEPS = {
    "accuracy_gain", "accuracy_vs_memory", "accuracy_vs_theory", "accuracy_vs_kappa", "update_steps", "update_time_vs_memory", "query_cost_vs_memory", "query_cost_vs_kappa", "window_cost", "window_sweep", "scaling_cost",
    "history_scaling", "stream_scaling", "ablations",
}


@pytest.mark.parametrize("name", sorted(set(q.oracle_sql()) - SWEEPS))
def test_query_equals_sql(spark, sf, duck, name):
    df = q.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    r = duck.execute(q.oracle_sql()[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    assert got == sorted(repr(tuple(x[i] for i in at)) for x in r.fetchall())


def test_sweeps_on_small_grids(spark, sf):
    memory = wl.accuracy_vs_memory(spark, sf, (1000,), ("lineitem",)).collect()
    assert {r.method for r in memory} == set(wl.METHODS) and len(memory) == 8 * len(wl.METHODS)
    kappa = wl.accuracy_vs_kappa(spark, sf, (2, 10), ("lineitem",)).collect()
    assert len({(r.phi, r.answer) for r in kappa}) == 8
    assert [r.answered for r in wl.query_cost(spark, sf, memories=(1000,), runs=2).collect()] == [8]
    for history in (True, False):
        assert wl._scaling(spark, sf, (3,), "0.05", "negative", history).count() == 8
    for method in ("ours", "gk", "qdigest"):
        rows = wl.update_time(spark, sf, "negative", 3, 5, method, (1000,)).collect()
        assert [r.merges for r in rows] == [0, 0, 0, 1, 0] and all(r.load > 0 and r.summary > 0 for r in rows)


def test_entry(spark):
    assert entry.entry(spark).count() == 8
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_sql_surface(spark, sf):
    w = wl.warehouse(spark, sf, "events")
    sqlapi.register(w, "wh", "0.1")
    sqlapi.register_functions(spark)
    assert spark.sql("SELECT sum(rows) FROM wh_partitions").first()[0] == w.rows
    got = spark.sql("SELECT q.* FROM (SELECT collect_list(value) v, collect_list(l) l FROM wh_bounds) b, LATERAL quick_quantiles(b.v, b.l, 1000, array('0.5', '1')) q").collect()
    assert [r[0] for r in got] == ["0.5", "1"]
    assert spark.sql("SELECT stream_rank(array(1L, 5L), array(1L, 7L), 6L)").first()[0] == 7


def test_formats(spark, sf, tmp_path):
    df = tables.frame(spark, sf, "orders")
    for fmt in ("csv", "json", "orc"):
        df.write.format(fmt).save(str(tmp_path / fmt))
        assert tables.read_as(spark, fmt, str(tmp_path / fmt), df.schema).count() == df.count()
