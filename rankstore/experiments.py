"""Registered queries of the experiments, over the published grids, and of variants that have an exact twin or a guarantee."""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction

from pyspark.sql import functions as F

from . import workloads as wl
from .functions.budget import PHIS, MemoryPlan, gk_words, levels, target_rank
from .operators import baselines
from .operators.answers import accurate, answer, open_view, quick
from .operators.bounds import Source
from .plans.cost import PhysicalLedger, merges_per_step, update_accesses, worked_example
from .queries import ACCURATE, EPS, HELD, PHI_SQL, QUICK, _answers, _bounds, _data, _held, _picks, _runs, _triples, _values
from .sources import scratch, tables
from .sources.grouped import GroupedWarehouse
from .sources.warehouse import Warehouse

_queries: dict = {}
_oracles: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(fn):
        _queries[name] = fn
        if sql is not None:
            _oracles[name] = sql
        return fn

    return keep


def queries() -> dict:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)


def _list(values, name: str) -> str:
    return _values([(v,) for v in values], name)


def _sets(sql_of, names=wl.DATASETS) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS dataset, * FROM ({sql_of(n)})" for n in names)


# W1, W2: accuracy


@query("accuracy_vs_memory", f"SELECT dataset, method, memory_words, phi, target_rank, TRUE AS within_bound FROM ({_sets(lambda n: f'WITH {_data(n)} SELECT phi, target_rank FROM ph')}), {_list(wl.MEMORIES, 'memory_words')}, (VALUES ('accurate'), ('quick'), ('quick-middle'), ('gk')) m(method)")
def accuracy_vs_memory(spark, sf):
    """Every answer's error against the bound that its own summaries give at that memory: the sketch's share of the live step, or of everything."""

    def point(name, words):
        w = wl.warehouse(spark, sf, name)
        view = wl.at_words(w, words)
        found = {"accurate": accurate(view, PHIS), "quick": quick(view, PHIS), "quick-middle": quick(view, PHIS, rule="middle")}
        got = {k: [(a.phi, a.target, a.value, a.bound) for a in v] for k, v in found.items()}
        s = baselines.one_sketch(wl.arrivals(spark, sf, name), "gk", words)
        got["gk"] = [(p, r, s.query(r), int(s.error() * s.n) + 1) for p, r in ((p, target_rank(p, s.n)) for p in PHIS)]
        ranks = wl.true_ranks(w, {x[2] for v in got.values() for x in v})
        return [(name, k, words, Decimal(str(p)), r, wl.errors(r, ranks[int(z)])[1] <= bound) for k, v in got.items() for p, r, z, bound in v]

    for name in wl.DATASETS:
        wl.warehouse(spark, sf, name)
    rows = wl.together([lambda n=n, m=m: point(n, m) for n in wl.DATASETS for m in wl.MEMORIES])
    return spark.createDataFrame([r for x in rows for r in x], "dataset string, method string, memory_words bigint, phi decimal(9,6), target_rank bigint, within_bound boolean")


@query("accuracy_at_equal_memory")
def accuracy_at_equal_memory(spark, sf):
    """Both errors of every answer of every method, at every memory and for all data sets."""
    return wl.accuracy_vs_memory(spark, sf)


@query("accuracy_gain", f"SELECT dataset, TRUE AS beats_gk, TRUE AS beats_qdigest, TRUE AS beats_quick FROM {_values([(repr(n),) for n in wl.DATASETS], 'dataset')}")
def accuracy_gain(spark, sf):
    """Whether the accurate answers' mean error is below that of each other method at equal memory."""
    e = wl.mean_errors(wl.accuracy_vs_memory(spark, sf).collect())
    return spark.createDataFrame([(n, *(e[n, "accurate"] < e[n, m] for m in ("gk", "qdigest", "quick"))) for n in wl.DATASETS], "dataset string, beats_gk boolean, beats_qdigest boolean, beats_quick boolean")


@query("accuracy_vs_kappa", f"SELECT dataset, CAST(kappa AS INTEGER) AS kappa, phi, target_rank, value FROM ({_sets(lambda n: f'WITH {_picks(n)}{ACCURATE}')}), {_list(wl.KAPPAS, 'kappa')}")
def accuracy_vs_kappa(spark, sf):
    return wl.accuracy_vs_kappa(spark, sf).select("dataset", "kappa", "phi", "target_rank", F.col("answer").alias("value"))


@query("accuracy_vs_theory", f"SELECT dataset, CAST(kappa AS INTEGER) AS kappa, phi, target_rank, theory_ppm, TRUE AS below FROM ({_sets(lambda n: f'WITH {_data(n)} SELECT phi, target_rank, CAST((SELECT count(*) FROM s) * 50000 // target_rank AS BIGINT) AS theory_ppm FROM ph')}), {_list(wl.KAPPAS, 'kappa')}")
def accuracy_vs_theory(spark, sf):
    """The curve eps m / (phi N) beside whether practice is below it."""
    m = {n: wl.warehouse(spark, sf, n).manifest.live.rows for n in wl.DATASETS}
    rows = [(r.dataset, r.kappa, r.phi, r.target_rank, m[r.dataset] * 50_000 // r.target_rank, r.rank_error <= max(1, m[r.dataset] // 20)) for r in wl.accuracy_vs_kappa(spark, sf).collect()]
    return spark.createDataFrame(rows, "dataset string, kappa int, phi decimal(9,6), target_rank bigint, theory_ppm bigint, below boolean")


# W3, W4: updates

_COST = "WITH g AS (SELECT CAST(k AS BIGINT) AS kappa FROM {ks}), l AS (SELECT kappa, l, CAST(pow(kappa, l) AS BIGINT) AS k, CAST((pow(kappa, l) - kappa) / (kappa - 1) AS BIGINT) AS o FROM g, range(1, 8) x(l)) SELECT kappa, t, coalesce(sum(CASE WHEN t - 1 >= k + o AND (t - 1 - o) % k = 0 THEN k END), 0) AS moved, count(*) FILTER (t - 1 >= k + o AND (t - 1 - o) % k = 0) AS merges FROM range(1, {steps} + 1) r(t), l GROUP BY 1, 2"


@query("update_cost_vs_kappa", f"SELECT CAST(kappa AS INTEGER) AS kappa, CAST(sum(10000 + 20000 * moved) // 100 AS BIGINT) AS mean_accesses, CAST(max(10000 + 20000 * moved) AS BIGINT) AS max_accesses FROM ({_COST.format(ks=_list(wl.KAPPAS, 'k'), steps=100)}) GROUP BY 1")
def update_cost_vs_kappa(spark, sf):
    return wl.update_cost_vs_kappa(spark)


@query("update_cost_smoothed", f"SELECT CAST(kappa AS INTEGER) AS kappa, CAST(sum(10000 + 20000 * moved) // 2000 AS BIGINT) AS mean_accesses, CAST(max(10000 + 20000 * moved) AS BIGINT) AS max_accesses FROM ({_COST.format(ks=_list(wl.KAPPAS, 'k'), steps=2000).replace('range(1, 8)', 'range(1, 12)')}) GROUP BY 1")
def update_cost_smoothed(spark, sf):
    """The same over two thousand steps, where single merges weigh less."""
    return wl.update_cost_vs_kappa(spark, steps=2000)


@query("update_steps", f"SELECT CAST(t - 1 AS INTEGER) AS step, CAST(merges AS INTEGER) AS merges, CAST(10000 + 20000 * moved AS BIGINT) AS blocks FROM ({_COST.format(ks='(VALUES (3)) v(k)', steps=101)})")
def update_steps(spark, sf):
    return wl.update_time(spark, sf, kappa=3, steps=tables.FIXTURES["lineitem"].last + 1, words=()).select("step", "merges", "blocks")


@query("update_time_vs_memory", f"SELECT method, CAST(memory_words AS BIGINT) AS memory_words, CAST(t - 1 AS INTEGER) AS step, CAST(merges AS INTEGER) AS merges, CAST(10000 + 20000 * moved AS BIGINT) AS blocks, TRUE AS timed FROM ({_COST.format(ks='(VALUES (3)) v(k)', steps=10)}), {_list((1000, 3000, 5000), 'memory_words')}, (VALUES ('ours'), ('gk'), ('qdigest')) v(method)")
def update_time_vs_memory(spark, sf):
    """Updates of all methods by memory, over the ten steps of customers, in four parts (whose seconds differ from run to run; here, whether each part was measured)."""
    out = None
    for method in ("ours", "gk", "qdigest"):
        df = wl.update_time(spark, sf, "negative", 3, method=method, words=(1000, 3000, 5000))
        out = df if out is None else out.unionAll(df)
    sorts = F.when(F.col("method") == "ours", F.col("sort") >= 0).otherwise(F.col("sort") == 0)
    return out.select("method", "memory_words", "step", "merges", "blocks", (sorts & (F.col("load") > 0) & (F.col("summary") > 0)).alias("timed"))


# W6, W7, W8: queries


@query("query_cost_vs_memory", f"SELECT dataset, CAST(memory_words AS BIGINT) AS memory_words, CAST(8 AS INTEGER) AS answered, TRUE AS falls FROM {_values([(repr(n),) for n in wl.DATASETS], 'dataset')}, {_list(wl.MEMORIES, 'memory_words')}")
def query_cost_vs_memory(spark, sf):
    """Blocks of bisection by memory; ``falls``: the most memory needs no more blocks than the least."""
    rows = wl.query_cost(spark, sf, wl.DATASETS).collect()
    ends = {n: (min((r.memory_words, r.accesses) for r in rows if r.dataset == n)[1], max((r.memory_words, r.accesses) for r in rows if r.dataset == n)[1]) for n in wl.DATASETS}
    return spark.createDataFrame([(r.dataset, r.memory_words, r.answered, ends[r.dataset][1] <= ends[r.dataset][0]) for r in rows], "dataset string, memory_words bigint, answered int, falls boolean")


@query("query_cost_vs_kappa", f"SELECT dataset, CAST(kappa AS INTEGER) AS kappa, CAST(8 AS INTEGER) AS answered, TRUE AS rises FROM {_values([(repr(n),) for n in wl.DATASETS], 'dataset')}, {_list(wl.KAPPAS, 'kappa')}")
def query_cost_vs_kappa(spark, sf):
    """Blocks of bisection by kappa at one memory; ``rises``: more at 10 than at 2."""
    rows = wl.query_cost(spark, sf, wl.DATASETS, wl.KAPPAS, (2000,)).collect()
    at = {(r.dataset, r.kappa): r.accesses for r in rows}
    return spark.createDataFrame([(r.dataset, r.kappa, r.answered, at[r.dataset, 10] >= at[r.dataset, 2]) for r in rows], "dataset string, kappa int, answered int, rises boolean")


_WINDOWS = {k: f"(WITH {_runs(100, k)} SELECT CAST(off + i * unit AS INTEGER) AS w FROM lv, range(1, {k} + 1) x(i) WHERE i <= cnt)" for k in (3, 10)}
_BY_WINDOW = f"""WITH {_picks('lineitem')}, ss AS (SELECT value, min(rank) AS lo, max(rank) AS hi, max(size) AS size FROM p WHERE src = 9999 GROUP BY value),
st AS (SELECT value, hi AS l, coalesce(lead(lo) OVER (ORDER BY value) - 1, size) AS u FROM ss),
ws AS (SELECT 3 AS kappa, w FROM {_WINDOWS[3]} UNION ALL SELECT 10, w FROM {_WINDOWS[10]}),
hw AS (SELECT kappa, w, d.value, count(*) AS c FROM ws JOIN d ON d.step >= 100 - w AND d.step < 100 GROUP BY 1, 2, 3),
nw AS (SELECT kappa, w, sum(c) + (SELECT count(*) FROM s) AS n FROM hw GROUP BY 1, 2),
z AS (SELECT kappa, w, value, sum(c) AS c FROM (SELECT * FROM hw UNION ALL SELECT kappa, w, value, 0 FROM ws, ss) GROUP BY 1, 2, 3),
y AS (SELECT z.kappa, z.w, z.value, CAST(sum(z.c) OVER (PARTITION BY z.kappa, z.w ORDER BY z.value) AS BIGINT) + coalesce((st.l + st.u) // 2, 0) AS est FROM z ASOF LEFT JOIN st ON z.value >= st.value)
SELECT CAST(nw.kappa AS INTEGER) AS kappa, nw.w AS window_steps, phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank, min(y.value) AS value FROM nw, {PHI_SQL} JOIN y ON TRUE WHERE y.kappa = nw.kappa AND y.w = nw.w AND y.est >= ceil(phi * n) GROUP BY 1, 2, 3, 4"""


@query("window_sweep", _BY_WINDOW)
def window_sweep(spark, sf):
    return wl.window_sweep(spark, sf)


@query("window_cost", f"SELECT CAST(kappa AS INTEGER) AS kappa, w AS window_steps, CAST(8 AS INTEGER) AS answered, TRUE AS grows FROM (SELECT 3 AS kappa, w FROM {_WINDOWS[3]} UNION ALL SELECT 10, w FROM {_WINDOWS[10]})")
def window_cost(spark, sf):
    """Blocks of bisection by window; ``grows``: the widest needs no fewer than the narrowest."""
    rows = wl.window_cost(spark, sf).collect()
    ends = {k: (min((r.window_steps, r.accesses) for r in rows if r.kappa == k)[1], max((r.window_steps, r.accesses) for r in rows if r.kappa == k)[1]) for k in (3, 10)}
    return spark.createDataFrame([(r.kappa, r.window_steps, r.answered, ends[r.kappa][0] <= ends[r.kappa][1]) for r in rows], "kappa int, window_steps int, answered int, grows boolean")


# W9, W10: scaling


def _scaling_sql(history: bool) -> str:
    last = tables.FIXTURES["embeddings"].last
    return " UNION ALL ".join(f"SELECT CAST({10 * t} AS INTEGER) AS percent, * FROM (WITH {_picks('embeddings', keep=wl.share_of(t, history, last))}{ACCURATE})" for t in range(1, 11))


def _percent(df):
    return df.select(F.regexp_extract("method", r"(\d+)", 1).cast("int").alias("percent"), "phi", "target_rank", F.col("answer").alias("value"))


@query("history_scaling", _scaling_sql(True))
def history_scaling(spark, sf):
    return _percent(wl.history_scaling(spark, sf))


@query("stream_scaling", _scaling_sql(False))
def stream_scaling(spark, sf):
    return _percent(wl.stream_scaling(spark, sf))


@query("scaling_cost", f"SELECT grows, CAST(tenths AS INTEGER) AS tenths, CAST(8 AS INTEGER) AS answered FROM (VALUES ('history'), ('stream')) v(grows), {_list(range(1, 11), 'tenths')}")
def scaling_cost(spark, sf):
    """Blocks and seconds by size of history and of the stream (here: that every point answers)."""
    past, live = wl.scaling_cost(spark, sf, True), wl.scaling_cost(spark, sf, False)
    pick = lambda df, name: df.select(F.lit(name).alias("grows"), F.col("window_steps").alias("tenths"), "answered")
    return pick(past, "history").unionAll(pick(live, "stream"))


# W13, W16 and measures


@query("arithmetic_example", "SELECT CAST(10000000000000 // 100000 AS BIGINT) AS blocks_a_day, CAST(4 AS BIGINT) AS levels, CAST(10000000000000 // 100000 * 9 AS BIGINT) AS accesses_a_day, CAST(round(10000000000000 // 100000 * 9 / 1095.0) AS BIGINT) AS accesses_a_day_divided")
def arithmetic_example(spark, sf):
    x = worked_example()
    return spark.createDataFrame([(x["blocks_a_day"], x["levels"], x["accesses_a_day"], round(x["accesses_a_day_divided"]))], "blocks_a_day bigint, levels bigint, accesses_a_day bigint, accesses_a_day_divided bigint")


@query("ablations", "SELECT * FROM (VALUES ('split 1/4', TRUE), ('split 1/2', TRUE), ('split 3/4', TRUE), ('cache True', TRUE), ('cache False', TRUE), ('policy make_room', TRUE), ('policy overflow', TRUE)) v(setting, holds)")
def ablations(spark, sf):
    """Memory split: error within a twentieth of the live step; block cache: no more blocks with it; policy: equal bounds on the error."""
    rows = {r.setting: r for r in wl.ablations(spark, sf).collect()}
    m = wl.warehouse(spark, sf, "lineitem").manifest.live.rows
    holds = {k: r.max_rank_error <= max(1, m // 20) for k, r in rows.items() if not k.startswith("cache")}
    holds["cache True"] = holds["cache False"] = 0 < rows["cache True"].accesses <= rows["cache False"].accesses
    return spark.createDataFrame(list(holds.items()), "setting string, holds boolean")


@query("ablation_figures")
def ablation_figures(spark, sf):
    return wl.ablations(spark, sf)


@query("memory_plan", "SELECT CAST(w AS BIGINT) AS words, CAST(20 AS INTEGER) AS partitions, CAST(greatest(2, (w // 2) // 40) AS BIGINT) AS beta1, TRUE AS stream_fits, TRUE AS stream_fills FROM range(1000, 6000, 1000) t(w)")
def memory_plan(spark, sf):
    """Sizes from a number of words; the stream's share holds the sketch of eps2 and wouldn't hold one a twentieth better."""
    out = []
    for words in range(1000, 6000, 1000):
        p = MemoryPlan.from_words(words, 10, 100, 5_700)
        need = lambda e: gk_words(e, 5_700) + 1 / e + 1
        out.append((words, p.partitions, p.beta1, need(p.eps2) <= words / 2 + 2, need(p.eps2 / 1.05) > words / 2))
    return spark.createDataFrame(out, "words bigint, partitions int, beta1 bigint, stream_fits boolean, stream_fills boolean")


@query("filter_gaps", f"WITH {_bounds('lineitem')}, f AS (SELECT ph.phi, ph.target_rank, coalesce(max(b.value) FILTER (b.u <= ph.target_rank), (SELECT min(value) - 1 FROM a)) AS lower_filter, coalesce(min(b.value) FILTER (b.l >= ph.target_rank), (SELECT max(value) FROM a)) AS upper_filter FROM ph, b GROUP BY 1, 2) SELECT phi, target_rank, lower_filter, upper_filter, (SELECT count(*) FROM a WHERE a.value > f.lower_filter AND a.value <= f.upper_filter) AS gap, (SELECT count(*) FROM a WHERE a.value > f.lower_filter AND a.value <= f.upper_filter) < 0.2 * (SELECT n FROM n) AS below_bound FROM f")
def filter_gaps(spark, sf):
    """Elements between the filters of each rank: fewer than 4 eps N."""
    view = open_view(wl.warehouse(spark, sf, "lineitem"), EPS)
    rows = [(*g, g[-1] < 0.2 * (view.n + view.m)) for g in wl.filter_gaps(view)]
    return spark.createDataFrame(rows, "phi decimal(9,6), target_rank bigint, lower_filter bigint, upper_filter bigint, gap bigint, below_bound boolean")


@query("physical_reads", "SELECT 'files' AS what, TRUE AS bounded UNION ALL SELECT 'rows', TRUE UNION ALL SELECT 'scans', TRUE")
def physical_reads(spark, sf):
    """What the scans of an accurate query really read (Spark's metrics) against the files and rows of history, a scan."""
    w = wl.warehouse(spark, sf, "lineitem")
    view = open_view(w, "0.01")
    view.physical = PhysicalLedger()
    accurate(view, PHIS)
    got, files = view.physical.totals(), sum(len(r.files) for r in w.manifest.runs)
    rows = [("files", got["files"] <= files * got["scans"]), ("rows", 0 < got["rows"] <= w.rows * got["scans"]), ("scans", 1 <= got["scans"] <= 6)]
    return spark.createDataFrame(rows, "what string, bounded boolean")


@query("merges_of_a_batch", " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS kappa, CAST(t.step + 1 AS INTEGER) AS step, CAST(lv.l AS INTEGER) AS merges FROM (WITH {_runs(100, k)} SELECT * FROM t) t JOIN (WITH {_runs(100, k)} SELECT * FROM lv) lv ON t.age >= lv.off AND t.age < lv.off + lv.cnt * lv.unit" for k in (2, 10)))
def merges_of_a_batch(spark, sf):
    """How often each batch has been merged by the hundredth step: the level it is in."""
    return spark.createDataFrame([(k, i + 1, n) for k in (2, 10) for i, n in enumerate(merges_per_step(100, k))], "kappa int, step int, merges int")


@query("update_access_totals", f"SELECT CAST(kappa AS INTEGER) AS kappa, CAST(sum(10000 + 20000 * moved) AS BIGINT) AS accesses, TRUE AS within_bound FROM ({_COST.format(ks=_list(wl.KAPPAS, 'k'), steps=100)}) GROUP BY 1")
def update_access_totals(spark, sf):
    """All blocks of a hundred steps against the amortised bound: each batch written once, read and written once a level."""
    rows = [(k, sum(c := update_accesses(100, k)), sum(c) <= 100 * 10_000 * (1 + 2 * levels(k, 100))) for k in wl.KAPPAS]
    return spark.createDataFrame(rows, "kappa int, accesses bigint, within_bound boolean")


# variants of an answer


@query("accurate_without_fetch", f"WITH {_picks('lineitem')}{ACCURATE}")
def accurate_without_fetch(spark, sf):
    """Narrowed to single values; nothing is fetched into memory."""
    return _answers(spark, accurate(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), PHIS, finish="none", probes=64))


_RANKS = (0, 1, 7, 1000, 5000)


@query("accurate_by_rank", f"WITH {_picks('lineitem', phis=f'SELECT CAST(0 AS DECIMAL(9,6)) AS phi, CAST(greatest(r, 1) AS BIGINT) AS target_rank FROM {_list(_RANKS, chr(114))} UNION SELECT 0, n FROM n')}{ACCURATE}")
def accurate_by_rank(spark, sf):
    """Answers for ranks; rank 0 counts as 1."""
    view = open_view(wl.warehouse(spark, sf, "lineitem"), EPS)
    got = accurate(view, ranks=[*_RANKS, view.n + view.m])
    return spark.createDataFrame(sorted({(Decimal(0), a.target, a.value) for a in got}), "phi decimal(9,6), target_rank bigint, value bigint")


@query("quick_then_accurate", f"SELECT 'quick' AS kind, * FROM (WITH {_bounds('events')} {QUICK}) UNION ALL SELECT 'accurate', * FROM (WITH {_picks('events')}{ACCURATE})")
def quick_then_accurate(spark, sf):
    got = answer(open_view(wl.warehouse(spark, sf, "events"), EPS), PHIS, kind="both")
    return spark.createDataFrame([(a.kind, Decimal(str(a.phi)), a.target, a.value) for a in got], "kind string, phi decimal(9,6), target_rank bigint, value bigint")


@query("quick_middle", f"WITH {_bounds('lineitem')}, c AS (SELECT ph.phi, ph.target_rank, b.value, row_number() OVER (PARTITION BY ph.phi ORDER BY abs(b.l + b.u - 2 * ph.target_rank), b.value) AS k FROM ph, b) SELECT phi, target_rank, value FROM c WHERE k = 1")
def quick_middle(spark, sf):
    """The entry whose bounds' middle is nearest to the rank."""
    return _answers(spark, quick(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), PHIS, rule="middle"))


@query("accurate_on_a_budget", f"SELECT CAST(blocks AS INTEGER) AS budget, phi, target_rank, TRUE AS within_reported FROM (WITH {_data('lineitem')} SELECT phi, target_rank FROM ph), (VALUES (0), (20), (100)) v(blocks)")
def accurate_on_a_budget(spark, sf):
    """Searches cut off after so many blocks: the error is within what the answer reports."""
    from .plans.cost import BlockLedger

    w = wl.warehouse(spark, sf, "lineitem")
    view = open_view(w, EPS)
    rows = []
    for budget in (0, 20, 100):
        got = accurate(view, PHIS, probes=1, ledger=BlockLedger(block_bytes=1000), max_blocks=budget)
        ranks = wl.true_ranks(w, {a.value for a in got})
        rows += [(budget, Decimal(str(a.phi)), a.target, wl.errors(a.target, ranks[a.value])[1] <= a.bound) for a in got]
    return spark.createDataFrame(rows, "budget int, phi decimal(9,6), target_rank bigint, within_reported boolean")


_NO_LIVE = "WITH {d}, hn AS (SELECT count(*) AS n FROM h), x AS (SELECT value, sum(count(*)) OVER (ORDER BY value) AS le FROM h GROUP BY value) SELECT phi, CAST(ceil(phi * hn.n) AS BIGINT) AS target_rank, min(x.value) AS value FROM {phis}, hn JOIN x ON TRUE WHERE x.le >= ceil(phi * hn.n) GROUP BY 1, 2"


@query("accurate_without_stream", _NO_LIVE.format(d=_data("lineitem"), phis=PHI_SQL))
def accurate_without_stream(spark, sf):
    """History alone: the answers are exact."""
    return _answers(spark, accurate(open_view(wl.warehouse(spark, sf, "lineitem"), EPS, live=False), PHIS))


@query("empty_cases", f"WITH e AS (SELECT CAST(round(l_extendedprice * 100) AS BIGINT) AS value FROM lineitem), one AS (SELECT CAST(r_regionkey AS BIGINT) AS value FROM region) SELECT 'all equal' AS what, count(*) AS n, CAST(7 AS BIGINT) AS median FROM region UNION ALL SELECT 'one step', count(*), (SELECT value FROM one ORDER BY value LIMIT 1 OFFSET 2) FROM one UNION ALL SELECT 'no history', count(*), (SELECT value FROM one ORDER BY value LIMIT 1 OFFSET 2) FROM one UNION ALL SELECT 'empty', 0, NULL UNION ALL SELECT 'whole', count(*), (SELECT max(value) FROM e) FROM e")
def empty_cases(spark, sf):
    """Equal values, one step, no history, nothing at all; and the rank N."""
    region = tables.read(spark, sf, "region")
    step = lambda s, v: region.select(F.lit(s).cast("bigint").alias("step"), F.expr(v).cast("bigint").alias("value"))
    make = lambda df, n: Warehouse(spark, scratch.fresh(spark, "cases")).bulk(df, n)
    half = [Decimal("0.5")]
    rows = []
    for what, w in (("all equal", make(step(0, "7"), 1)), ("one step", make(step(0, "r_regionkey"), 1)), ("no history", make(step(0, "r_regionkey"), 0)), ("empty", make(step(0, "r_regionkey").limit(0), 1))):
        view = open_view(w, "0.01")
        got = accurate(view, half)
        rows.append((what, view.n + view.m, got[0].value if got else None))
    view = open_view(wl.warehouse(spark, sf, "lineitem"), EPS)
    rows.append(("whole", view.n + view.m, accurate(view, [Decimal(1)])[0].value))
    return spark.createDataFrame(rows, "what string, n bigint, median bigint")


# sketches as stream sources, and built-in baselines


@query("accurate_with_digest", f"WITH {_data('lineitem')} {HELD}")
def accurate_with_digest(spark, sf):
    """The quantile digest as the stream's sketch."""
    from .sketch import build

    w = wl.warehouse(spark, sf, "lineitem")
    s = build.qdigest(w.scan([w.manifest.live]), 0.0125)
    return _held(spark, w, _triples(accurate(open_view(w, EPS, s.source()), PHIS)), int(0.05 * w.manifest.live.rows))


@query("accurate_with_builtin", f"WITH {_data('lineitem')} {HELD}")
def accurate_with_builtin(spark, sf):
    """Spark's percentile_approx as the stream's sketch: its values at even ranks, each off by at most n / accuracy."""
    w = wl.warehouse(spark, sf, "lineitem")
    live, n = w.scan([w.manifest.live]), w.manifest.live.rows
    got = baselines.percentile_approx(live, [Fraction(i, 80) for i in range(1, 81)], 1000)
    low, high = live.agg(F.min("value"), F.max("value")).first()
    off = n // 1000 + 1
    import numpy as np

    value = np.array([low, *(v for _, _, v in got), high])
    rmin = np.array([1, *(max(1, r - off) for _, r, _ in got), n])
    rmax = np.array([1, *(min(n, r + off) for _, r, _ in got), n])
    source = Source(value, rmin, rmax, n, live=True).monotone()
    return _held(spark, w, _triples(accurate(open_view(w, EPS, source), PHIS)), int(0.05 * n))


@query("baseline_kll", f"WITH {_data('lineitem')} {HELD}")
def baseline_kll(spark, sf):
    """Spark's randomised sketch with k = 400: five times its usual error of about one percent."""
    w = wl.warehouse(spark, sf, "lineitem")
    return _held(spark, w, baselines.kll(wl.everything(w), PHIS, 400), int(0.05 * (w.rows + w.manifest.live.rows)))


@query("baseline_approx_quantile", f"WITH {_data('lineitem')} {HELD}")
def baseline_approx_quantile(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    return _held(spark, w, baselines.approx_quantile(wl.everything(w), PHIS), (w.rows + w.manifest.live.rows) // 1000 + 1)


# groups


def grouped(spark, sf) -> GroupedWarehouse:
    """A warehouse for every event type, days as steps, the last day live."""
    key = (spark.sparkContext.applicationId, sf, "by event type")
    if key not in wl._built:
        e = tables.read(spark, sf, "events").select("event_type", F.expr("cast(datediff(ts, date'2024-01-01') as bigint)").alias("step"), F.expr("cast(round(value * 100) as bigint)").alias("value"))
        wl._built[key] = GroupedWarehouse(spark, scratch.fresh(spark, "grouped"), "event_type").bulk(e, 29, Fraction(1, 40), Fraction(1, 80))
    return wl._built[key]


def _grouped_sql() -> str:
    """Quick answers of every group: the bounds of its own entries, as for one warehouse, with the group in every key."""
    return f"""WITH {_runs(29, 10)},
d AS (SELECT event_type AS g, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS step, CAST(round(value * 100) AS BIGINT) AS value FROM events),
x AS (SELECT d.g, coalesce(t.src, 9999) AS src, d.value FROM d LEFT JOIN t ON t.step = d.step WHERE d.step <= 29),
n AS (SELECT g, count(*) AS n FROM x GROUP BY g),
ph AS (SELECT g, phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank FROM {PHI_SQL}, n),
r AS (SELECT g, src, value, row_number() OVER (PARTITION BY g, src ORDER BY value) AS rank, count(*) OVER (PARTITION BY g, src) AS size FROM x),
sz AS (SELECT g, src, max(size) AS size FROM r GROUP BY 1, 2),
k AS (SELECT DISTINCT g, src, size, CASE WHEN i = 0 THEN 1 ELSE least(size, (i * size + every - 1) // every) END AS rank FROM sz JOIN (SELECT 40 AS every, 41 AS picks, FALSE AS live UNION ALL SELECT 80, 81, TRUE) b ON b.live = (src = 9999), range(81) c(i) WHERE i < picks),
p AS (SELECT k.g, k.src, k.size, r.value, k.rank FROM k JOIN r ON r.g = k.g AND r.src = k.src AND r.rank = k.rank),
e AS (SELECT DISTINCT g, value FROM p),
b AS (SELECT g, value, CAST(sum(l) AS BIGINT) AS l FROM (SELECT e.g, e.value, o.src, coalesce(max(o.rank) FILTER (o.value <= e.value), 0) AS l FROM e JOIN p o ON o.g = e.g GROUP BY 1, 2, 3) GROUP BY 1, 2)
SELECT ph.g AS event_type, ph.phi, ph.target_rank, coalesce(min(b.value) FILTER (b.l >= ph.target_rank), max(b.value)) AS value FROM ph JOIN b ON b.g = ph.g GROUP BY 1, 2, 3"""


@query("quick_by_event_type", _grouped_sql())
def quick_by_event_type(spark, sf):
    """Quick answers of every group, from summaries that one job cut for all of them."""
    rows = [(name, Decimal(str(a.phi)), a.target, a.value) for name, w in grouped(spark, sf).groups.items() for a in quick(open_view(w, EPS), PHIS)]
    return spark.createDataFrame(rows, "event_type string, phi decimal(9,6), target_rank bigint, value bigint")


@query("accurate_by_event_type", f"SELECT event_type, phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank, TRUE AS within_bound FROM (SELECT event_type, count(*) AS n FROM events GROUP BY 1), {PHI_SQL} WHERE phi IN (0.5, 0.95, 0.99)")
def accurate_by_event_type(spark, sf):
    """Accurate quantiles of every group, within a twentieth of its live step."""

    def point(name, w):
        got = _triples(accurate(open_view(w, EPS), [Decimal("0.5"), Decimal("0.95"), Decimal("0.99")]))
        ranks = wl.true_ranks(w, {v for _, _, v in got})
        m = w.manifest.live.rows if w.manifest.live else 0
        return [(name, p, r, wl.errors(r, ranks[v])[1] <= max(1, 0.05 * m)) for p, r, v in got]

    rows = wl.together([lambda n=n, w=w: point(n, w) for n, w in grouped(spark, sf).groups.items()])
    return spark.createDataFrame([r for x in rows for r in x], "event_type string, phi decimal(9,6), target_rank bigint, within_bound boolean")


@query("exact_by_event_type", f"WITH d AS (SELECT event_type, CAST(round(value * 100) AS BIGINT) AS value FROM events), x AS (SELECT event_type, value, sum(count(*)) OVER (PARTITION BY event_type ORDER BY value) AS le, sum(count(*)) OVER (PARTITION BY event_type) AS n FROM d GROUP BY 1, 2) SELECT event_type, min(value) FILTER (100 * le >= 99 * n) AS p99 FROM x GROUP BY 1")
def exact_by_event_type(spark, sf):
    from .operators.relational import grouped_quantile

    d = tables.read(spark, sf, "events").select("event_type", F.expr("cast(round(value * 100) as bigint)").alias("value"))
    return grouped_quantile(d, ["event_type"], 99, 100, name="p99")


@query("grouped_appends", "WITH d AS (SELECT event_type, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS step, CAST(round(value * 100) AS BIGINT) AS value FROM events) SELECT event_type, CAST(step // 7 * 7 AS INTEGER) AS first_step, CAST(least(step // 7 * 7 + 6, 29) AS INTEGER) AS last_step, count(*) AS n, min(value) AS vmin, max(value) AS vmax FROM (SELECT event_type, CASE WHEN step >= 28 THEN 28 ELSE step END AS step, value FROM d WHERE step <= 29) GROUP BY 1, 2, 3")
def grouped_appends(spark, sf):
    """Weeks of events appended to every type's warehouse in turn, kappa large enough that nothing merges: the runs are the weeks."""
    e = tables.read(spark, sf, "events").select("event_type", F.expr("cast(least(datediff(ts, date'2024-01-01'), 28) as bigint)").alias("step"), F.expr("cast(round(value * 100) as bigint)").alias("value"))
    g = GroupedWarehouse(spark, scratch.fresh(spark, "weeks"), "event_type", 10)
    for week in range(5):
        g.append(e.where(f"step div 7 = {week}").select("event_type", "value"), week)
    rows = [(name, 7 * r.first, min(7 * r.first + 6, 29), r.rows, r.files[0].vmin, r.files[-1].vmax) for name, w in g.groups.items() for r in w.manifest.runs]
    return spark.createDataFrame(rows, "event_type string, first_step int, last_step int, n bigint, vmin bigint, vmax bigint")
