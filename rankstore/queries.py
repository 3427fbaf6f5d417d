"""Registered queries of the quantile methods, with SQL twins that start from the raw tables."""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as wl
from .functions.budget import PHIS, ErrorBudget, picks, target_rank
from .operators import baselines, bounds, exact
from .operators.answers import accurate, history_ranks, open_view, quick
from .plans import layout
from .plans.cost import memory_words, merges_per_step, update_accesses
from .sources import tables

EPS = "0.05"
QUANTILE = "phi decimal(9,6), target_rank bigint, value bigint"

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
    from . import experiments, relational, surface

    return _queries | relational.queries() | experiments.queries() | surface.queries()


def oracle_sql() -> dict[str, str]:
    from . import experiments, relational, surface

    return _oracles | relational.oracle_sql() | experiments.oracle_sql() | surface.oracle_sql()


# pieces of SQL


def _values(rows, names: str) -> str:
    return f"(SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(str, r)) + ')' for r in rows)}) AS t({names}))"


PHI_SQL = f"(SELECT CAST(phi AS DECIMAL(9,6)) AS phi FROM {_values([(p,) for p in PHIS], 'phi')})"


def _runs(steps: int, kappa: int) -> str:
    """Recursive CTEs of the layout after so many steps, by its closed form: lv (l, rest, cnt, unit, off), t (step, age, src).

    Level l holds ``cnt`` runs of ``unit`` steps; ``off`` steps are newer.  src counts runs from the oldest.
    """
    return f"""RECURSIVE lv(l, rest, cnt, unit, off) AS (SELECT 0, {steps}, ({steps} - 1) % {kappa} + 1, 1, 0 UNION ALL SELECT l + 1, (rest - cnt) // {kappa}, ((rest - cnt) // {kappa} - 1) % {kappa} + 1, unit * {kappa}, off + cnt * unit FROM lv WHERE rest > cnt),
t AS (SELECT {steps} - 1 - age AS step, age, CAST((SELECT sum(cnt) FROM lv) - 1 - (SELECT coalesce(sum(o.cnt), 0) FROM lv o WHERE o.l < lv.l) - (age - off) // unit AS INTEGER) AS src FROM range({steps}) r(age) JOIN lv ON age >= off AND age < off + cnt * unit)"""


def _data(name: str, kappa: int = 10, newest: int | None = None, keep: str = "TRUE", phis: str = "") -> str:
    """CTEs d (step, value), h (src, value) of history by run, s (value) live, ph (phi, target_rank).

    ``newest``: the latest steps only.  ``keep``: condition on rows.  ``phis``: another list of (phi, target_rank), over n (n).
    """
    last = tables.FIXTURES[name].last
    return f"""{_runs(last, kappa)},
d AS (SELECT * FROM ({tables.sql(name)}) WHERE {keep}),
h AS (SELECT t.src, d.value FROM d JOIN t ON t.step = d.step{f" WHERE t.age < {newest}" if newest is not None else ""}),
s AS (SELECT value FROM d WHERE step = {last}),
a AS (SELECT value FROM h UNION ALL SELECT value FROM s),
n AS (SELECT count(*) AS n FROM a),
ph AS ({phis or f"SELECT phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank FROM {PHI_SQL}, n"})"""


#: The budget of EPS: eps / 2 and eps / 4, so 41 and 81 picks.
_BETAS = "SELECT 40 AS every, 41 AS picks, FALSE AS live UNION ALL SELECT 80, 81, TRUE"


def _picks(name: str, kappa: int = 10, **options) -> str:
    """As _data, with p (src, size, i, value, rank): picks of each run, and of the live step as src 9999, for an epsilon of a twentieth."""
    return f"""{_data(name, kappa, **options)},
r AS (SELECT src, value, row_number() OVER (PARTITION BY src ORDER BY value) AS rank, count(*) OVER (PARTITION BY src) AS size FROM (SELECT src, value FROM h UNION ALL SELECT 9999 AS src, value FROM s)),
sz AS (SELECT src, max(size) AS size FROM r GROUP BY src),
k AS (SELECT src, size, i, CASE WHEN i = 0 THEN 1 ELSE least(size, (i * size + every - 1) // every) END AS rank FROM sz JOIN ({_BETAS}) b ON b.live = (src = 9999), range(81) c(i) WHERE i < picks),
p AS (SELECT k.src, k.size, CAST(k.i AS INTEGER) AS i, r.value, k.rank FROM k JOIN r ON r.src = k.src AND r.rank = k.rank)"""


def _bounds(name: str, kappa: int = 10, **options) -> str:
    """As _picks, with b (value, src, l, u): entries and tracked bounds."""
    return f"""{_picks(name, kappa, **options)},
e AS (SELECT DISTINCT value, src FROM p),
b AS (SELECT value, src, CAST(sum(l) AS BIGINT) AS l, CAST(sum(u) AS BIGINT) AS u FROM (
  SELECT e.value, e.src, o.src AS o, coalesce(max(o.rank) FILTER (o.value <= e.value), 0) AS l,
    CASE WHEN e.value < min(o.value) THEN 0 ELSE coalesce(min(o.rank) FILTER (o.value > e.value) - 1, max(o.size)) END AS u
  FROM e, p o GROUP BY e.value, e.src, o.src) GROUP BY value, src)"""


QUICK = "SELECT ph.phi, ph.target_rank, coalesce(min(b.value) FILTER (b.l >= ph.target_rank), max(b.value)) AS value FROM ph, b GROUP BY 1, 2"

ACCURATE = """, ss AS (SELECT value, min(rank) AS lo, max(rank) AS hi, max(size) AS size FROM p WHERE src = 9999 GROUP BY value),
st AS (SELECT value, hi AS l, coalesce(lead(lo) OVER (ORDER BY value) - 1, size) AS u FROM ss),
z AS (SELECT value, sum(c) AS c FROM (SELECT value, count(*) AS c FROM h GROUP BY value UNION ALL SELECT value, 0 FROM ss) GROUP BY value),
y AS (SELECT z.value, CAST(sum(z.c) OVER (ORDER BY z.value) AS BIGINT) AS hist, coalesce((st.l + st.u) // 2, 0) AS live FROM z ASOF LEFT JOIN st ON z.value >= st.value)
SELECT ph.phi, ph.target_rank, min(y.value) AS value FROM ph JOIN y ON y.hist + y.live >= ph.target_rank GROUP BY 1, 2"""

EXACT = "SELECT ph.phi, ph.target_rank, min(x.value) AS value FROM ph JOIN (SELECT value, sum(count(*)) OVER (ORDER BY value) AS le FROM a GROUP BY value) x ON x.le >= ph.target_rank GROUP BY 1, 2"

HELD = "SELECT ph.phi, ph.target_rank, TRUE AS within_bound FROM ph"


def _answers(spark: SparkSession, got) -> DataFrame:
    return spark.createDataFrame([(Decimal(str(a.phi)), a.target, a.value) for a in got], QUANTILE)


def _held(spark: SparkSession, w, got, bound) -> DataFrame:
    """(phi, target_rank, within_bound): the tie-aware error of every answer against a bound of ranks."""
    ranks = wl.true_ranks(w, {v for _, _, v in got})
    return spark.createDataFrame([(Decimal(str(p)), r, wl.errors(r, ranks[int(v)])[1] <= bound) for p, r, v in got], "phi decimal(9,6), target_rank bigint, within_bound boolean")


def _triples(got):
    return [(a.phi, a.target, a.value) for a in got]


# exact answers and ranks

for _name in ("lineitem", "events", "orders", "pages"):
    query(f"exact_quantiles_{_name}", f"WITH {_data(_name)} {EXACT}")(lambda spark, sf, name=_name: exact.exact_quantiles(tables.frame(spark, sf, name), PHIS))


@query("rank_of_values", f"WITH d AS ({tables.sql('lineitem')}) SELECT CAST(v AS BIGINT) AS value, count(*) FILTER (d.value < v) AS rank_lt, count(*) FILTER (d.value <= v) AS rank_le FROM d, {_values([(x,) for x in (0, 500_000, 2_500_000, 5_000_000, 9_999_999)], 'v')} GROUP BY v")
def rank_of_values(spark, sf):
    return exact.rank_of(tables.frame(spark, sf, "lineitem"), [0, 500_000, 2_500_000, 5_000_000, 9_999_999])


@query("baseline_scan_only", f"WITH {_data('lineitem')} {EXACT}")
def baseline_scan_only(spark, sf):
    return baselines.scan_only(tables.frame(spark, sf, "lineitem"), PHIS)


# steps, layout, summaries

for _name in ("lineitem", "events", "pages"):
    query(f"step_sizes_{_name}", f"WITH d AS ({tables.sql(_name)}) SELECT step, count(*) AS n FROM d GROUP BY step")(lambda spark, sf, name=_name: tables.frame(spark, sf, name).groupBy("step").agg(F.count("*").alias("n")))

_BUDGETS = ("0.5", "0.2", "0.1", "0.05", "0.01", "0.003")


@query("error_budget_table")
def error_budget_table(spark, sf):
    out = []
    for e in _BUDGETS:
        b = ErrorBudget.from_epsilon(e)
        dec = lambda f: Decimal(f.numerator) / Decimal(f.denominator)
        out.append((dec(b.eps), dec(b.eps1), dec(b.eps2), b.beta1, b.beta2))
    return spark.createDataFrame(out, "eps decimal(9,6), eps1 decimal(9,6), eps2 decimal(9,6), beta1 bigint, beta2 bigint")


_oracles["error_budget_table"] = f"SELECT e AS eps, CAST(e / 2 AS DECIMAL(9,6)) AS eps1, CAST(e / 4 AS DECIMAL(9,6)) AS eps2, CAST((2000000 + m - 1) // m + 1 AS BIGINT) AS beta1, CAST((4000000 + m - 1) // m + 1 AS BIGINT) AS beta2 FROM (SELECT CAST(x AS DECIMAL(9,6)) AS e, CAST(x * 1000000 AS BIGINT) AS m FROM {_values([(e,) for e in _BUDGETS], 'x')})"


@query("sorted_partition_layout", f"WITH {_data('lineitem')} SELECT CAST(src AS INTEGER) AS run, count(*) AS n, min(value) AS vmin, max(value) AS vmax FROM h GROUP BY src")
def sorted_partition_layout(spark, sf):
    runs = wl.warehouse(spark, sf, "lineitem").manifest.runs
    return spark.createDataFrame([(i, r.rows, r.files[0].vmin, r.files[-1].vmax) for i, r in enumerate(runs)], "run int, n bigint, vmin bigint, vmax bigint")


@query("merged_partition_contents", f"WITH {_data('lineitem', 3)} SELECT CAST(src AS INTEGER) AS run, value, CAST(row_number() OVER (PARTITION BY src ORDER BY value) AS BIGINT) AS rank FROM h")
def merged_partition_contents(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem", 3)
    number = {r.id: i for i, r in enumerate(w.manifest.runs)}
    table = spark.createDataFrame(list(number.items()), "run int, i int")
    return w.ranked(w.manifest.runs).join(F.broadcast(table), "run").select(F.col("i").alias("run"), "value", "rank")


@query("partition_summaries_lineitem", f"WITH {_picks('lineitem')} SELECT CAST(src AS INTEGER) AS run, i, value, CAST(rank AS BIGINT) AS rank, CAST(rank - 1 AS BIGINT) AS place FROM p WHERE src < 9999")
def partition_summaries_lineitem(spark, sf):
    """Picks with their ranks and places on disk: rows before them in the run's files."""
    w = wl.warehouse(spark, sf, "lineitem")
    table = spark.createDataFrame([(r.id, f.key, k, f.start) for k, r in enumerate(w.manifest.runs) for f in r.files], "run int, file string, k int, start bigint")
    return w.picks_frame(w.manifest.runs, ErrorBudget.from_epsilon(EPS).eps1).join(F.broadcast(table), ["run", "file"]).select(F.col("k").alias("run"), "i", "value", "rank", (F.col("start") + F.col("row")).alias("place"))  # a row a file


@query("stream_summary_ranks", f"WITH {_picks('events')} SELECT i, value, CAST(rank AS BIGINT) AS rank FROM p WHERE src = 9999")
def stream_summary_ranks(spark, sf):
    w = wl.warehouse(spark, sf, "events")
    return w.picks_frame([w.manifest.live], ErrorBudget.from_epsilon(EPS).eps2).select("i", "value", "rank")


def _schedule(steps: int, kappa: int, policy: str):
    state = layout.Layout(kappa, policy)
    for t in range(1, steps + 1):
        state.append(t)
        yield t, state


_K2 = "WITH RECURSIVE t(step, l0, l1, l2, l3) AS (SELECT 0, 0, 0, 0, 0 UNION ALL SELECT step + 1, CASE WHEN l0 + 1 > 2 THEN 0 ELSE l0 + 1 END, CASE WHEN l0 + 1 > 2 THEN CASE WHEN l1 + 1 > 2 THEN 0 ELSE l1 + 1 END ELSE l1 END, CASE WHEN l0 + 1 > 2 AND l1 + 1 > 2 THEN CASE WHEN l2 + 1 > 2 THEN 0 ELSE l2 + 1 END ELSE l2 END, CASE WHEN l0 + 1 > 2 AND l1 + 1 > 2 AND l2 + 1 > 2 THEN l3 + 1 ELSE l3 END FROM t WHERE step < 13) SELECT step, l0, l1, l2, l3 FROM t WHERE step > 0"


@query("merge_schedule_k2_13", _K2)
def merge_schedule_k2_13(spark, sf):
    rows = [(t, *(len(s.levels[k]) if k < len(s.levels) else 0 for k in range(4))) for t, s in _schedule(13, 2, "overflow")]
    return spark.createDataFrame(rows, "step int, l0 int, l1 int, l2 int, l3 int")


@query("merge_schedule_lineitem", "WITH RECURSIVE t(step, l0, l1, l2) AS (SELECT 0, 0, 0, 0 UNION ALL SELECT step + 1, CASE WHEN l0 = 10 THEN 1 ELSE l0 + 1 END, CASE WHEN l0 = 10 THEN CASE WHEN l1 = 10 THEN 1 ELSE l1 + 1 END ELSE l1 END, CASE WHEN l0 = 10 AND l1 = 10 THEN l2 + 1 ELSE l2 END FROM t WHERE step < 500) SELECT step, l0, l1, l2 FROM t WHERE step > 0")
def merge_schedule_lineitem(spark, sf):
    rows = [(t, *(len(s.levels[k]) if k < len(s.levels) else 0 for k in range(3))) for t, s in _schedule(500, 10, "make_room")]
    return spark.createDataFrame(rows, "step int, l0 int, l1 int, l2 int")


for _k in (2, 3, 7, 9, 10):
    query(f"update_accesses_k{_k}", f"WITH l AS (SELECT l, CAST(pow({_k}, l) AS BIGINT) AS k, CAST((pow({_k}, l) - {_k}) / ({_k} - 1) AS BIGINT) AS o FROM range(1, 8) x(l)) SELECT CAST(t AS INTEGER) AS step, CAST(10000 + 20000 * coalesce(sum(CASE WHEN t - 1 >= k + o AND (t - 1 - o) % k = 0 THEN k END), 0) AS BIGINT) AS accesses FROM range(1, 101) r(t), l GROUP BY t")(lambda spark, sf, k=_k: spark.createDataFrame(list(enumerate(update_accesses(100, k), 1)), "step int, accesses bigint"))


@query("update_access_cdf", " UNION ALL ".join(f"SELECT {k} AS kappa, accesses, CAST(sum(count(*)) OVER (ORDER BY accesses) AS BIGINT) AS percent FROM ({_oracles[f'update_accesses_k{k}']}) GROUP BY accesses" for k in (7, 9, 10)))
def update_access_cdf(spark, sf):
    df = spark.createDataFrame([(k, a) for k in (7, 9, 10) for a in update_accesses(100, k)], "kappa int, accesses bigint")
    from pyspark.sql import Window as W

    return df.select("kappa", "accesses", (F.cume_dist().over(W.partitionBy("kappa").orderBy("accesses")) * 100).cast("bigint").alias("percent")).distinct()


@query("update_accesses_vs_kappa", " UNION ALL ".join(f"SELECT {k} AS kappa, CAST(sum(accesses) // 100 AS BIGINT) AS mean_accesses, max(accesses) AS max_accesses FROM ({_oracles[f'update_accesses_k{k}']})" for k in (2, 3, 7, 9, 10)))
def update_accesses_vs_kappa(spark, sf):
    return wl.update_cost_vs_kappa(spark, grid=(2, 3, 7, 9, 10))


@query("always_sorted_cost", "SELECT CAST(t AS INTEGER) AS step, CAST(CASE WHEN t = 1 THEN 10000 ELSE 10000 + 20000 * t END AS BIGINT) AS accesses FROM range(1, 101) r(t)")
def always_sorted_cost(spark, sf):
    return spark.createDataFrame(list(enumerate(update_accesses(100, 2, "single"), 1)), "step int, accesses bigint")


for _k in (3, 10):
    query(f"window_sizes_k{_k}", f"WITH {_runs(100, _k)} SELECT CAST(off + i * unit AS INTEGER) AS window_steps FROM lv, range(1, {_k} + 1) x(i) WHERE i <= cnt")(lambda spark, sf, k=_k: spark.createDataFrame([(x,) for x in layout.history(100, k)[0].windows()], "window_steps int"))


@query("layout_stats", " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS kappa, CAST(sum(cnt) AS INTEGER) AS parts, CAST(count(*) AS INTEGER) AS depth, CAST(max(l) AS INTEGER) AS most_merges FROM (WITH {_runs(100, k)} SELECT * FROM lv)" for k in (10, 2)))
def layout_stats(spark, sf):
    out = []
    for k in (10, 2):
        state, _ = layout.history(100, k)
        out.append((k, len(state.parts()), sum(1 for x in state.levels if x), max(merges_per_step(100, k))))
    return spark.createDataFrame(out, "kappa int, parts int, depth int, most_merges int")


# bounds, filters, answers


@query("rank_bounds_lineitem", f"WITH {_bounds('lineitem')} SELECT value, CAST(src AS INTEGER) AS src, l, u FROM b")
def rank_bounds_lineitem(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    b = ErrorBudget.from_epsilon(EPS)
    runs = [*w.manifest.runs, w.manifest.live]
    sizes = spark.createDataFrame([(r.id, 9999 if r is w.manifest.live else i, r.rows) for i, r in enumerate(runs)], "run int, src int, size bigint")
    entries = w.picks_frame(w.manifest.runs, b.eps1).unionAll(w.picks_frame([w.manifest.live], b.eps2)).join(F.broadcast(sizes), "run").select("src", "size", "value", "rank")
    return bounds.bounds_frame(entries).select("value", "src", F.col("l").cast("bigint").alias("l"), F.col("u").cast("bigint").alias("u"))


def example_sources() -> list[bounds.Source]:
    """Three partitions and a live stream of a worked example: 600 values in all."""
    hist = [(1, 25, 50, 75, 100), (101, 125, 150, 175, 200), (2, 51, 101, 151, 201)]
    live = (401, 438, 452, 480, 520, 530, 565, 595, 600)
    out = [bounds.from_summary(v, picks(n, Fraction(1, 4)), n) for v, n in zip(hist, (100, 100, 200))]
    return [*out, bounds.from_summary(live, range(1, 10), 200, live=True)]


@query("rank_bounds_example", f"WITH p AS (SELECT * FROM {_values([(v, s, n) for s, (vs, n) in enumerate([((1, 25, 50, 75, 100), 100), ((101, 125, 150, 175, 200), 100), ((2, 51, 101, 151, 201), 200), ((401, 438, 452, 480, 520, 530, 565, 595, 600), 200)]) for v in vs], 'value, src, size')}), e AS (SELECT value, src FROM p), c AS (SELECT e.value, e.src, p.src AS o, count(*) AS k, max(CASE WHEN p.src = 3 THEN 25 ELSE p.size // 4 END) AS w FROM e JOIN p ON p.value <= e.value GROUP BY 1, 2, 3) SELECT CAST(value AS BIGINT) AS value, CAST(src AS INTEGER) AS src, CAST(sum(w * (k - 1)) AS BIGINT) AS l, CAST(sum(w * (k + CASE WHEN o = 3 THEN 1 ELSE 0 END)) AS BIGINT) AS u FROM c GROUP BY 1, 2")
def rank_bounds_example(spark, sf):
    ts = bounds.combine(example_sources(), "paper", Fraction(1, 4), Fraction(1, 8), clamp=False)
    return spark.createDataFrame([(int(v), int(s), int(a), int(b)) for v, s, a, b in zip(ts.value, ts.src, ts.low, ts.high)], "value bigint, src int, l bigint, u bigint")


for _name in ("lineitem", "events", "dups", "negative"):
    query(f"quick_quantiles_{_name}", f"WITH {_bounds(_name)} {QUICK}")(lambda spark, sf, name=_name: _answers(spark, quick(open_view(wl.warehouse(spark, sf, name), EPS), PHIS)))

for _name in ("lineitem", "orders", "events", "pages", "embeddings", "pairs", "docs", "dups", "negative"):
    query(f"accurate_quantiles_{_name}", f"WITH {_picks(_name)}{ACCURATE}")(lambda spark, sf, name=_name: _answers(spark, accurate(open_view(wl.warehouse(spark, sf, name), EPS), PHIS)))


@query("accurate_bisection_lineitem", f"WITH {_picks('lineitem')}{ACCURATE}")
def accurate_bisection_lineitem(spark, sf):
    return _answers(spark, accurate(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), PHIS, probes=1))


@query("quick_in_sql", f"WITH {_bounds('lineitem')} {QUICK}")
def quick_in_sql(spark, sf):
    """The same answers as one plan: an as-of join of target ranks with lower bounds."""
    w = wl.warehouse(spark, sf, "lineitem")
    phis = spark.createDataFrame([(p, target_rank(p, w.rows + w.manifest.live.rows)) for p in PHIS], "phi decimal(9,6), target_rank bigint")
    b = rank_bounds_lineitem(spark, sf)
    return phis.crossJoin(F.broadcast(b)).groupBy("phi", "target_rank").agg(F.coalesce(F.min(F.when(F.col("l") >= F.col("target_rank"), F.col("value"))), F.max("value")).alias("value"))


@query("filters_lineitem", f"WITH {_bounds('lineitem')} SELECT ph.phi, ph.target_rank, coalesce(max(b.value) FILTER (b.u <= ph.target_rank), (SELECT min(value) - 1 FROM a)) AS lower_filter, coalesce(min(b.value) FILTER (b.l >= ph.target_rank), (SELECT max(value) FROM a)) AS upper_filter FROM ph, b GROUP BY 1, 2")
def filters_lineitem(spark, sf):
    view = open_view(wl.warehouse(spark, sf, "lineitem"), EPS)
    ts, ends = view.combined(), view.ends()
    rows = [(p, r, *bounds.filters(ts, r, *ends)) for p, r in wl.quantile_targets(view.n + view.m)]
    return spark.createDataFrame(rows, "phi decimal(9,6), target_rank bigint, lower_filter bigint, upper_filter bigint")


@query("bound_width", f"WITH {_bounds('lineitem')} SELECT max(u - l) AS width, max(u - l) <= (SELECT n FROM n) * 0.025 + 21 AS within_half FROM b")
def bound_width(spark, sf):
    width, n = wl.bound_width(open_view(wl.warehouse(spark, sf, "lineitem"), EPS))
    return spark.createDataFrame([(width, width <= n * 0.025 + 21)], "width bigint, within_half boolean")


_PROBES = (100_000, 1_234_567, 3_000_000, 5_555_555, 9_000_000)


@query("historical_rank_probe", f"WITH {_data('lineitem')} SELECT CAST(v AS BIGINT) AS value, count(*) FILTER (h.value <= v) AS rank FROM h, {_values([(x,) for x in _PROBES], 'v')} GROUP BY v")
def historical_rank_probe(spark, sf):
    got = history_ranks(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), list(_PROBES))
    return spark.createDataFrame(list(got.items()), "value bigint, rank bigint")


@query("stream_rank_probe", f"WITH {_picks('lineitem')}, o AS (SELECT v, coalesce(max(rank) FILTER (p.value <= v), 0) AS l, CASE WHEN v < min(p.value) THEN 0 ELSE coalesce(min(rank) FILTER (p.value > v) - 1, max(size)) END AS u FROM p, {_values([(x,) for x in _PROBES], 'v')} WHERE src = 9999 GROUP BY v) SELECT CAST(v AS BIGINT) AS value, CAST((l + u) // 2 AS BIGINT) AS estimate FROM o")
def stream_rank_probe(spark, sf):
    view = open_view(wl.warehouse(spark, sf, "lineitem"), EPS)
    return spark.createDataFrame([(x, int(e)) for x, e in zip(_PROBES, view.stream_rank(_PROBES))], "value bigint, estimate bigint")


_QUARTILES = (Decimal("0.25"), Decimal("0.5"), Decimal("0.75"))


@query("quartiles_union", f"SELECT * FROM (WITH {_picks('lineitem')}{ACCURATE}) WHERE phi IN (0.25, 0.5, 0.75)")
def quartiles_union(spark, sf):
    return _answers(spark, accurate(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), _QUARTILES))


@query("window_quantiles", f"WITH {_picks('lineitem', newest=20)}{ACCURATE}")
def window_quantiles(spark, sf):
    """Latest twenty steps and the live one."""
    w = wl.warehouse(spark, sf, "lineitem")
    return _answers(spark, accurate(open_view(w, EPS, runs=w.last_steps(20)), PHIS))


@query("live_vs_history", f"WITH {_data('events')} SELECT phi, (SELECT min(value) FROM (SELECT value, sum(count(*)) OVER (ORDER BY value) AS le FROM s GROUP BY value) WHERE le >= ceil(phi * (SELECT count(*) FROM s))) AS live, (SELECT min(value) FROM (SELECT value, sum(count(*)) OVER (ORDER BY value) AS le FROM h GROUP BY value) WHERE le >= ceil(phi * (SELECT count(*) FROM h))) AS history FROM ph")
def live_vs_history(spark, sf):
    w = wl.warehouse(spark, sf, "events")
    now = exact.exact_quantiles(w.scan([w.manifest.live]), PHIS).select("phi", F.col("value").alias("live"))
    past = accurate(open_view(w, EPS, live=False), PHIS)
    return now.join(_answers(spark, past).select("phi", F.col("value").alias("history")), "phi")


# guarantees and baselines


@query("accurate_guarantee_gk", f"WITH {_data('lineitem')} {HELD}")
def accurate_guarantee_gk(spark, sf):
    from .sketch import build

    w = wl.warehouse(spark, sf, "lineitem")
    s = build.gk(w.scan([w.manifest.live]), 0.0125)
    return _held(spark, w, _triples(accurate(open_view(w, EPS, s.source()), PHIS)), int(0.05 * w.manifest.live.rows))


for _stop, _factor in (("strict", 1.0), ("printed", 1.25)):
    query(f"accurate_guarantee_{_stop}", f"WITH {_data('lineitem')} {HELD}")(lambda spark, sf, stop=_stop, factor=_factor: _held(spark, wl.warehouse(spark, sf, "lineitem"), _triples(accurate(open_view(wl.warehouse(spark, sf, "lineitem"), EPS), PHIS, stop=stop, snap="element")), int(factor * 0.05 * wl.warehouse(spark, sf, "lineitem").manifest.live.rows) + int(2 * 0.0125 * wl.warehouse(spark, sf, "lineitem").manifest.live.rows)))


@query("quick_guarantee_gk", f"WITH {_data('lineitem')} {HELD}")
def quick_guarantee_gk(spark, sf):
    from .sketch import build

    w = wl.warehouse(spark, sf, "lineitem")
    s = build.gk(w.scan([w.manifest.live]), 0.0125)
    view = open_view(w, EPS, s.source())
    return _held(spark, w, _triples(quick(view, PHIS)), int(1.5 * 0.05 * (view.n + view.m)))


def _summary_held(spark, w, sketch, eps: float) -> DataFrame:
    live = w.scan([w.manifest.live])
    values = [(p, target_rank(p, sketch.n), sketch.query(target_rank(p, sketch.n))) for p in PHIS]
    ranks = {v: (a, b) for v, a, b in exact.rank_of(live, [v for _, _, v in values]).collect()}
    return spark.createDataFrame([(Decimal(str(p)), r, max(0, ranks[v][0] + 1 - r, r - ranks[v][1]) <= eps * sketch.n) for p, r, v in values], "phi decimal(9,6), target_rank bigint, within_bound boolean")


_LIVE_HELD = f"WITH d AS ({tables.sql('events')}), n AS (SELECT count(*) AS n FROM d WHERE step = 29) SELECT phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank, TRUE AS within_bound FROM {PHI_SQL}, n"


@query("stream_summary_gk", _LIVE_HELD)
def stream_summary_gk(spark, sf):
    from .sketch import build

    w = wl.warehouse(spark, sf, "events")
    return _summary_held(spark, w, build.gk(w.scan([w.manifest.live]), 0.0125), 0.0125)


@query("stream_summary_qdigest", _LIVE_HELD)
def stream_summary_qdigest(spark, sf):
    from .sketch import build

    w = wl.warehouse(spark, sf, "events")
    return _summary_held(spark, w, build.qdigest(w.scan([w.manifest.live]), 0.0125), 0.0125)


for _sketch in ("gk", "qdigest"):
    query(f"baseline_{_sketch}", f"WITH {_data('lineitem')} {HELD}")(lambda spark, sf, kind=_sketch: _held(spark, (w := wl.warehouse(spark, sf, "lineitem")), baselines.pure_stream(wl.everything(w), 0.01, PHIS, kind), int(0.01 * (w.rows + w.manifest.live.rows))))


@query("baseline_percentile_approx", f"WITH {_data('lineitem')} {HELD}")
def baseline_percentile_approx(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    n = w.rows + w.manifest.live.rows
    return _held(spark, w, baselines.percentile_approx(wl.everything(w), PHIS, 1000), n // 1000 + 1)


@query("baseline_always_sorted", f"WITH {_picks('lineitem')}{ACCURATE}")
def baseline_always_sorted(spark, sf):
    """History in one sorted run: the same answers, at the cost of a rewrite every step."""
    return _answers(spark, accurate(open_view(wl.warehouse(spark, sf, "lineitem", 10, "single"), EPS), PHIS))


# measures, plans and experiments


@query("relative_error_methods", f"WITH acc AS (WITH {_picks('lineitem')}{ACCURATE}), qk AS (WITH {_bounds('lineitem')} {QUICK}), d AS ({tables.sql('lineitem')}), m AS (SELECT 'accurate' AS method, * FROM acc UNION ALL SELECT 'quick', * FROM qk), t AS (SELECT m.method, m.phi, m.target_rank, count(*) FILTER (d.value < m.value) AS lt, count(*) FILTER (d.value <= m.value) AS le FROM m, d GROUP BY 1, 2, 3) SELECT method, phi, target_rank, CAST(greatest(0, lt + 1 - target_rank, target_rank - le) AS BIGINT) AS rank_error, CAST(greatest(0, lt + 1 - target_rank, target_rank - le) * 1000000 // target_rank AS BIGINT) AS rel_error_ppm FROM t")
def relative_error_methods(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    view = open_view(w, EPS)
    got = {"accurate": _triples(accurate(view, PHIS)), "quick": _triples(quick(view, PHIS))}
    ranks = wl.true_ranks(w, {v for g in got.values() for _, _, v in g})
    rows = [(m, Decimal(str(p)), r, e := wl.errors(r, ranks[v])[1], e * 1_000_000 // r) for m, g in got.items() for p, r, v in g]
    return spark.createDataFrame(rows, "method string, phi decimal(9,6), target_rank bigint, rank_error bigint, rel_error_ppm bigint")


@query("theory_bounds", f"WITH d AS ({tables.sql('lineitem')}), c AS (SELECT count(*) AS n, count(*) FILTER (step = 100) AS m FROM d) SELECT phi, CAST(m * 50000 // CAST(ceil(phi * n) AS BIGINT) AS BIGINT) AS accurate_ppm, CAST(n * 75000 // CAST(ceil(phi * n) AS BIGINT) AS BIGINT) AS quick_ppm, CAST(n * 50000 // CAST(ceil(phi * n) AS BIGINT) AS BIGINT) AS stream_ppm FROM {PHI_SQL}, c")
def theory_bounds(spark, sf):
    w = wl.warehouse(spark, sf, "lineitem")
    m, n = w.manifest.live.rows, w.rows + w.manifest.live.rows
    rows = [(p, m * 50_000 // r, n * 75_000 // r, n * 50_000 // r) for p, r in wl.quantile_targets(n)]
    return spark.createDataFrame(rows, "phi decimal(9,6), accurate_ppm bigint, quick_ppm bigint, stream_ppm bigint")


@query("memory_words", "SELECT CAST(k AS INTEGER) AS kappa, CAST(least(100, k * l) * 2 * 41 AS BIGINT) AS history_words, CAST(81 AS BIGINT) AS stream_words FROM (VALUES (2, 7), (3, 5), (10, 2), (30, 2)) t(k, l)")
def memory_words_query(spark, sf):
    out = [(k, memory_words(Fraction(1, 20), k, 100, 5_700)) for k in (2, 3, 10, 30)]
    return spark.createDataFrame([(k, x["history"], x["stream"]) for k, x in out], "kappa int, history_words bigint, stream_words bigint")


@query("query_access_bound", "SELECT CAST(k AS INTEGER) AS kappa, CAST(k * l * (ceil(log2(ceil(60000 * 0.025 / 100))) + 1) * 24 AS BIGINT) AS bound FROM (VALUES (2, 7), (3, 5), (10, 2), (30, 2)) t(k, l)")
def query_access_bound(spark, sf):
    from .plans.cost import query_bound

    return spark.createDataFrame([(k, query_bound(60_000, Fraction(1, 20), k, 100, 1 << 24, 100)) for k in (2, 3, 10, 30)], "kappa int, bound bigint")


@query("latency_profile", f"WITH d AS ({tables.sql('events')}), c AS (SELECT step, count(*) AS n FROM d GROUP BY 1), x AS (SELECT step, value, sum(count(*)) OVER (PARTITION BY step ORDER BY value) AS le FROM d GROUP BY 1, 2) SELECT c.step, min(value) FILTER (2 * le >= n) AS p50, min(value) FILTER (100 * le >= 95 * n) AS p95, min(value) FILTER (100 * le >= 99 * n) AS p99 FROM c JOIN x ON x.step = c.step GROUP BY 1")
def latency_profile(spark, sf):
    from pyspark.sql import Window as W

    d = tables.frame(spark, sf, "events").groupBy("step", "value").agg(F.count("*").alias("c"))
    own = W.partitionBy("step")
    d = d.select("step", "value", F.sum("c").over(own.orderBy("value")).alias("le"), F.sum("c").over(own).alias("n"))
    at = lambda num, den: F.min(F.when(F.col("le") * den >= F.col("n") * num, F.col("value")))
    return d.groupBy("step").agg(at(1, 2).alias("p50"), at(95, 100).alias("p95"), at(99, 100).alias("p99"))


@query("quartile_skew", f"SELECT CAST(round((q3 + q1 - 2 * q2) * 10000.0 / (q3 - q1)) AS BIGINT) AS skew_per_10000 FROM (SELECT max(value) FILTER (phi = 0.25) AS q1, max(value) FILTER (phi = 0.5) AS q2, max(value) FILTER (phi = 0.75) AS q3 FROM (WITH {_data('events')} {EXACT}))")
def quartile_skew(spark, sf):
    q = exact.exact_quantiles(tables.frame(spark, sf, "events"), _QUARTILES)
    one = lambda p: F.max(F.when(F.col("phi") == Decimal(p), F.col("value")))
    return q.agg(one("0.25").alias("q1"), one("0.5").alias("q2"), one("0.75").alias("q3")).select(F.round((F.col("q3") + F.col("q1") - 2 * F.col("q2")) * 10000.0 / (F.col("q3") - F.col("q1"))).cast("bigint").alias("skew_per_10000"))



for _table, _column in (("customer", "c_name"), ("part", "p_name"), ("orders", "o_orderpriority")):
    query(f"string_quantiles_{_column}", f"WITH x AS (SELECT {_column} AS value, sum(count(*)) OVER (ORDER BY {_column}) AS le, sum(count(*)) OVER () AS n FROM {_table} GROUP BY 1) SELECT phi, CAST(ceil(phi * max(n)) AS BIGINT) AS target_rank, min(value) FILTER (le >= ceil(phi * n)) AS value FROM {PHI_SQL}, x GROUP BY phi")(lambda spark, sf, t=_table, c=_column: exact.string_quantiles(tables.read(spark, sf, t), PHIS, c, residual=100))
