"""Answers on small warehouses against brute force, in every mode, and edge cases."""

from decimal import Decimal
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rankstore import workloads as wl
from rankstore.functions.budget import PHIS
from rankstore.operators import exact
from rankstore.operators.answers import accurate, answer, compare, element_at_or_below, history_ranks, open_view, quick
from rankstore.operators.bounds import from_summary
from rankstore.plans.cost import BlockLedger, PhysicalLedger, scan_metrics
from rankstore.sources import scratch, warehouse
from rankstore.sources.warehouse import Warehouse


def build(spark, rows, steps, kappa=3, policy="make_room", **kw):
    df = spark.createDataFrame(rows, "step bigint, value bigint")
    return Warehouse(spark, scratch.fresh(spark, "test"), kappa, policy, **kw).bulk(df, steps)


@pytest.fixture(scope="module")
def data():
    rng = np.random.default_rng(3)
    return [(int(s), int(v)) for s in range(13) for v in rng.normal(0, 1000, 60 + 5 * s)]


@pytest.fixture(scope="module")
def wh(spark, data):
    return build(spark, data, 12, rows_per_file=100)


def true_error(values, v, r):
    s = np.sort(values)
    lt, le = np.searchsorted(s, v, "left"), np.searchsorted(s, v, "right")
    return max(0, lt + 1 - r, r - le)


@pytest.mark.parametrize("stop", ["converge", "strict", "printed"])
@pytest.mark.parametrize("probes", [1, 7, 4096])
def test_accurate(wh, data, stop, probes):
    view = open_view(wh, "0.1")
    every = [v for _, v in data]
    m = sum(s == 12 for s, _ in data)
    ledger = BlockLedger(block_bytes=160)
    for a in accurate(view, PHIS, stop=stop, probes=probes, ledger=ledger if probes == 1 else None):
        allowed = {"converge": 0.025 * m + 1, "strict": 0.1 * m + 0.05 * m, "printed": 0.125 * m + 0.05 * m}[stop]
        assert true_error(every, a.value, a.target) <= allowed
        assert a.value in every
    if probes == 1:
        assert ledger.reads > 0


def test_all_finishes_agree(wh):
    view = open_view(wh, "0.1")
    want = [a.value for a in accurate(view, PHIS)]
    assert want == [a.value for a in accurate(view, PHIS, finish="none", probes=16)]
    assert want == [a.value for a in accurate(view, PHIS, probes=1)]


def test_quick_and_ranks(wh, data):
    view = open_view(wh, "0.1")
    every = [v for _, v in data]
    for a in quick(view, PHIS):
        assert true_error(every, a.value, a.target) <= 1.5 * 0.1 * len(every)
    hist = np.sort([v for s, v in data if s < 12])
    got = history_ranks(view, [-10_000, -50, 0, 777, 10_000])
    assert got == {v: int(np.searchsorted(hist, v, "right")) for v in got}
    assert element_at_or_below(view, 10**6) == max(every) and element_at_or_below(view, -(10**6)) is None
    by_rank = accurate(view, ranks=[0, 1, len(every)])
    assert by_rank[0].target == 1 and by_rank[2].value == max(every)
    with pytest.raises(ValueError):
        accurate(view, ranks=[len(every) + 1])
    assert accurate(view, [Decimal("0.5")], max_rounds=0)[0].rounds == 0


def test_bulk_equals_appends(spark, data):
    df = spark.createDataFrame(data, "step bigint, value bigint")
    for policy in ("make_room", "overflow", "single"):
        bulk = Warehouse(spark, scratch.fresh(spark, "a"), 3, policy).bulk(df, 12, live=False)
        step = Warehouse(spark, scratch.fresh(spark, "b"), 3, policy)
        for s in range(12):
            step.append(df.where(F.col("step") == s).select("value"), s, token=f"t{s}")
        assert not step.append(df.where("step = 11").select("value"), 11, token="t11").merges
        shape = lambda w: [(r.level if policy != "single" else 0, r.first, r.last, r.rows) for r in w.manifest.runs]
        assert shape(bulk) == shape(step)
        assert sorted(map(tuple, bulk.ranked(bulk.manifest.runs).select("value", "rank").collect())) == sorted(map(tuple, step.ranked(step.manifest.runs).select("value", "rank").collect()))
        again = Warehouse(spark, step.path)
        assert again.manifest.version == step.manifest.version and again.rows == step.rows
        with pytest.raises(ValueError):
            step.append(df.select("value"), 3)


def test_windows(wh, data):
    sizes = wh.window_sizes()
    assert sizes[-1] == 12
    runs = wh.last_steps(sizes[1])
    lo = min(r.first for r in runs)
    every = [v for s, v in data if s >= lo]
    m = sum(s == 12 for s, _ in data)
    for a in accurate(open_view(wh, "0.1", runs=runs), PHIS):
        assert true_error(every, a.value, a.target) <= 0.025 * m + 1
    missing = next(s for s in range(1, 12) if s not in sizes)
    with pytest.raises(ValueError):
        wh.last_steps(missing)
    assert wh.last_steps(missing, "down") and wh.last_steps(missing, "up")


def test_edges(spark):
    one = build(spark, [(0, 5)], 1)
    assert [a.value for a in accurate(open_view(one, "0.5"), [1])] == [5]
    same = build(spark, [(s, 7) for s in range(4) for _ in range(9)], 3)
    assert {a.value for a in accurate(open_view(same, "0.2"), PHIS)} == {7}
    only_live = build(spark, [(3, v) for v in range(100)], 3)
    got = accurate(open_view(only_live, "0.2"), PHIS)
    assert all(abs(a.value + 1 - a.target) <= 0.05 * 100 + 1 for a in got)
    no_live = build(spark, [(s, v) for s in range(3) for v in range(50)], 3)
    assert [a.value for a in accurate(open_view(no_live, "0.2"), [Decimal("0.5"), 1])] == [24, 49]
    empty = build(spark, [], 3)
    assert accurate(open_view(empty, "0.2"), PHIS) == [] and quick(open_view(empty, "0.2"), PHIS) == []
    two = build(spark, [(0, -5)] * 3 + [(1, 9)] * 4, 1)
    assert [a.value for a in accurate(open_view(two, "0.5"), [Decimal("0.4"), 1])] == [-5, 9]


def test_history_and_live_compared(wh):
    view, past = open_view(wh, "0.1"), open_view(wh, "0.1", live=False)
    rows = compare(view, past, [Decimal("0.5")])
    assert len(rows) == 1 and rows[0][0] == Decimal("0.5")


def test_exact_quantiles(spark):
    rng = np.random.default_rng(1)
    v = [int(x) for x in rng.integers(-(10**15), 10**15, 5000)]
    df = spark.createDataFrame([(x,) for x in v], "value bigint")
    s = np.sort(v)
    for phi, r, x in exact.exact_quantiles(df, PHIS, cells=64).collect():
        assert x == s[r - 1]
    assert exact.exact_quantiles(df.limit(0), PHIS).count() == 0
    assert exact.rank_of(df, []).count() == 0


def test_sketch_as_stream(wh, data):
    from rankstore.sketch import build as sk

    live = wh.scan([wh.manifest.live])
    s = sk.gk(live, 0.025)
    view = open_view(wh, "0.1", s.source())
    every = [v for _, v in data]
    for a in accurate(view, PHIS):
        assert true_error(every, a.value, a.target) <= 0.1 * view.m
    q = sk.qdigest(live, 0.025)
    for a in accurate(open_view(wh, "0.1", q.source()), PHIS):
        assert true_error(every, a.value, a.target) <= 0.1 * view.m


def test_answers_ignore_kappa(spark, data):
    got = []
    for kappa in (2, 5):
        w = build(spark, data, 12, kappa)
        got.append([a.value for a in accurate(open_view(w, "0.1"), PHIS)])
    assert got[0] == got[1]


def test_scan_is_pruned_and_pushed(wh):
    from rankstore.operators.relational import plan_facts

    runs = wh.manifest.runs
    df = wh.scan(runs, [(-99, 100)])
    assert len(df.inputFiles()) < sum(len(r.files) for r in runs)
    facts = plan_facts(df)
    assert facts["pushed"] >= 1 and facts["exchanges"] == 0 and facts["python"] == 0
    assert plan_facts(wh.ranked(runs))["cartesian"] == 0


def test_memory_split_views(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    view = wl.at_words(w, 2000, Fraction(1, 2))
    assert 3 * len(view.stream.value) <= 1000 + 6
    assert sum(2 * len(s.value) for s in view.sources()[:-1]) <= 1000 + 80


def test_bounds_plan_equals_driver(spark):
    from rankstore.operators.bounds import bounds_frame, combine

    src = [from_summary([1, 5, 5, 9], [1, 4, 6, 10], 10), from_summary([0, 5, 7], [1, 2, 3], 3)]
    rows = [(i, s.size, int(v), int(r)) for i, s in enumerate(src) for v, r in zip(s.value, s.rank if hasattr(s, "rank") else s.rmin)]
    got = sorted(map(tuple, bounds_frame(spark.createDataFrame(rows, "src int, size bigint, value bigint, rank bigint")).collect()))
    ts = combine(src)
    want = sorted({(int(v), int(s), int(a), int(b)) for v, s, a, b in zip(ts.value, ts.src, ts.low, ts.high)})
    assert got == want


@pytest.fixture(scope="module")
def big(spark):
    """Twelve steps of 40,000 distinct values and a live one, small files and pages."""
    pages, warehouse.PAGE_ROWS = warehouse.PAGE_ROWS, 500
    df = spark.range(520_000).select((F.col("id") % 13).alias("step"), (F.col("id") * 7919 % 520_019 * 1000 + F.col("id") % 1000).alias("value"))
    yield Warehouse(spark, scratch.fresh(spark, "big"), 3, rows_per_file=200_000).bulk(df, 12, eps1=Fraction(1, 2000), eps2=Fraction(1, 4000)), df
    warehouse.PAGE_ROWS = pages


def test_reads_stay_in_the_intervals(big):
    w, df = big
    view = open_view(w, "0.001")
    view.physical = PhysicalLedger()
    got = accurate(view, PHIS)
    want = {r.phi: r.value for r in exact.exact_quantiles(df, PHIS).collect()}
    values = np.sort(np.array([r[0] for r in df.select("value").collect()]))
    for a in got:
        assert true_error(values, a.value, a.target) <= 0.001 * view.m / 4 + 1 and abs(a.value - want[a.phi]) < 10**6
    read = view.physical.totals()
    files = sum(len(r.files) for r in w.manifest.runs)
    pages = 2 * 500 * len(PHIS) * len(w.manifest.runs)  # where an interval begins and ends in a run
    assert 0 < read["rows"] <= (pages + 0.002 * w.rows * len(PHIS)) * read["scans"] and read["rows"] < 0.5 * w.rows and read["scans"] <= 2
    assert read["files"] <= files * read["scans"]
    for df in view.physical.plans:
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "PushedFilters: [Or" in plan


def test_a_fresh_session_answers_quick_without_a_job(big):
    w, _ = big
    w2 = Warehouse(w.spark, w.path)
    tracker = w.spark.sparkContext.statusTracker()
    w.spark.sparkContext.setJobGroup("quick", "")
    got = quick(open_view(w2, "0.001"), PHIS)
    jobs = tracker.getJobIdsForGroup("quick")
    w.spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(got) == len(PHIS) and not jobs
    assert [a.value for a in got] == [a.value for a in quick(open_view(w, "0.001"), PHIS)]


def test_pages_give_ranks_and_picks(big):
    w, df = big
    values = [-1, 0, 5_000, 77_777_777, 333_333_333, 519_999_999, 10**9]
    past = np.sort(np.array([r[0] for r in df.where("step < 12").select("value").collect()]))
    got = history_ranks(open_view(w, "0.001"), values)
    assert [got[v] for v in values] == np.searchsorted(past, values, "right").tolist()
    picked = w.picks_frame(w.manifest.runs, Fraction(1, 7))
    ranked = {(r.run, r.rank): r.value for r in w.ranked(w.manifest.runs).collect()}
    rows = picked.collect()
    assert rows and all(ranked[r.run, r.rank] == r.value for r in rows) and len(rows) == 8 * len(w.manifest.runs)
    assert scan_metrics(picked)["rows"] < 0.6 * w.rows
    assert w.last_at_most(w.manifest.runs, 77_777_777) == int(past[np.searchsorted(past, 77_777_777, "right") - 1])


def test_append_reads_the_batch_once(spark, tmp_path):
    spark.range(50_000).select((F.col("id") * 31 % 50_021).alias("value")).write.parquet(str(tmp_path / "in"))
    w = Warehouse(spark, scratch.fresh(spark, "once"), 2, rows_per_file=20_000)
    for step in range(5):
        spark.sparkContext.setJobGroup(f"append-{step}", "")
        eps1 = None if step == 1 else Fraction(1, 50)
        report = w.append(spark.read.parquet(str(tmp_path / "in")), step, rows=50_000, eps1=eps1)
        assert report.merges == (step in (2, 4)) and report.load > 0 and (report.summary > 0) == (eps1 is not None)
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert w.rows == 250_000 and all(len(r.files) > 1 for r in w.manifest.runs)
    for r in w.manifest.runs:
        assert all(a.vmax <= b.vmin and a.start + a.rows == b.start for a, b in zip(r.files, r.files[1:]))
        assert max(f.rows for f in r.files) < 3 * 20_000
    # a second append finds its cuts in the first: one job writes, none samples
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup("append-1"))
    assert jobs <= 3  # the first is that of spark.read, for the schema
    before = len(scratch.names(spark, f"{w.path}/data"))
    assert w.vacuum(1) > 0 and len(scratch.names(spark, f"{w.path}/data")) < before
    assert sum(w.scan([r]).count() for r in w.manifest.runs) == 250_000 and Warehouse(spark, w.path).rows == 250_000


def test_early_stops_tell_their_error(wh, data):
    view = open_view(wh, "0.1")
    every = [v for _, v in data]
    for options in ({"max_rounds": 0}, {"max_rounds": 2, "probes": 1}, {"max_blocks": 5, "probes": 1, "ledger": BlockLedger(block_bytes=160)}, {}, {"probes": 1}):
        for a in accurate(view, PHIS, **options):
            assert true_error(every, a.value, a.target) <= a.bound and a.value in every
    for rule in ("first", "middle"):
        got = quick(view, PHIS, rule=rule)
        assert all(true_error(every, a.value, a.target) <= a.bound for a in got)
    with pytest.raises(ValueError):
        accurate(view, PHIS, max_blocks=5)
    both = answer(view, PHIS, kind="both")
    assert [a.kind for a in both] == ["quick"] * 8 + ["accurate"] * 8


@settings(max_examples=8, deadline=None, suppress_health_check=list(HealthCheck))
@given(st.lists(st.tuples(st.sampled_from(["a", "b", None]), st.integers(-(2**40), 2**40)), min_size=1, max_size=40), st.sampled_from([(1, 2), (95, 100), (1, 1), (1, 100)]))
def test_grouped_quantile(spark, rows, phi):
    from rankstore.operators.relational import grouped_quantile

    num, den = phi
    got = {r.k: r.q for r in grouped_quantile(spark.createDataFrame(rows, "k string, value bigint"), ["k"], num, den, cells=64 * 64 * 64 * 64).collect()}
    for k in {k for k, _ in rows}:
        own = sorted(v for a, v in rows if a == k)
        assert got[k] == own[max(1, -(-num * len(own) // den)) - 1]


def test_as_of_and_running_totals(spark):
    from rankstore.operators.relational import first_at_least, running_total

    rng = np.random.default_rng(4)
    rows = [(int(v), int(c)) for v, c in zip(rng.integers(0, 300, 500), rng.integers(1, 9, 500))]
    counts = spark.createDataFrame(rows, "value bigint, mult bigint")
    got = running_total(counts, parts=7).collect()
    assert len(got) == 500 and all(r.le == sum(c for v, c in rows if v <= r.value) for r in got)
    bounds = spark.createDataFrame([(v, sum(c for w, c in rows if w <= v)) for v in sorted({v for v, _ in rows})], "value bigint, l bigint")
    table = bounds.collect()
    ranks = [0, 1, 17, 400, 1200, 2400, 10**6]
    found = {r.r: r.value for r in first_at_least(spark.createDataFrame([(r,) for r in ranks], "r bigint"), bounds, parts=7).collect()}
    assert found == {r: min((x.value for x in table if x.l >= r), default=None) for r in ranks}
