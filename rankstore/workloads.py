"""The experiments, one row a grid point, over warehouses that are built once a session."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from decimal import Decimal
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.budget import PHIS, ErrorBudget, target_rank
from .operators import baselines
from .operators.answers import View, accurate, open_view, quick
from .operators.bounds import filters
from .operators.exact import rank_of
from .plans.cost import BlockLedger, update_accesses
from .sketch import build
from .sources import scratch, tables
from .sources.warehouse import Warehouse, bulk_each

SCHEMA = "dataset string, method string, kappa int, memory_words bigint, phi decimal(9,6), target_rank bigint, answer bigint, true_rank bigint, rank_error bigint, rel_error_ppm bigint, plain_error bigint, plain_error_ppm bigint, accesses bigint"

_built: dict = {}


def warehouse(spark: SparkSession, sf_dir: str, fixture: str, kappa: int = 10, policy: str = "make_room") -> Warehouse:
    """The fixture's history in its final layout, its last step as the live run; built once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, fixture, kappa, policy)
    if key not in _built:
        w = Warehouse(spark, scratch.fresh(spark, f"warehouse-{fixture}-{kappa}"), kappa, policy)
        _built[key] = w.bulk(tables.frame(spark, sf_dir, fixture), tables.FIXTURES[fixture].last)
    return _built[key]


def prepare(spark: SparkSession, sf_dir: str, fixture: str, kappas) -> None:
    """Build what :func:`warehouse` lacks for these kappas; several are built by one job."""
    key = lambda k: (spark.sparkContext.applicationId, sf_dir, fixture, k, "make_room")
    todo = [k for k in dict.fromkeys(kappas) if key(k) not in _built]
    if len(todo) == 1:
        warehouse(spark, sf_dir, fixture, todo[0])
    elif todo:
        built = bulk_each(spark, scratch.fresh(spark, f"warehouses-{fixture}"), tables.frame(spark, sf_dir, fixture), tables.FIXTURES[fixture].last, todo)
        _built.update({key(k): w for k, w in built.items()})


def everything(w: Warehouse) -> DataFrame:
    """All values, history and live, as the warehouse holds them."""
    return w.scan([*w.manifest.runs, *([w.manifest.live] if w.manifest.live else [])])


def true_ranks(w: Warehouse, values) -> dict[int, tuple[int, int]]:
    """Value -> (elements below, elements up to it), over history and live."""
    return {v: (a, b) for v, a, b in rank_of(everything(w), [int(v) for v in values]).collect()}


def errors(r: int, ranks: tuple[int, int]) -> tuple[int, int]:
    """(error by the rank of <=, error to the nearest rank that the value has)."""
    lt, le = ranks
    return abs(le - r), max(0, lt + 1 - r, r - le)


def _rows(dataset, method, kappa, words, answers, ranks, accesses=0):
    """One row an answer: the error to the nearest rank that the value has, and the plain distance of its rank (of <=) from the target."""
    out = []
    for phi, r, v in answers:
        plain, e = errors(r, ranks[int(v)])
        out.append((dataset, method, kappa, words, Decimal(str(phi)), r, int(v), ranks[int(v)][1], e, e * 1_000_000 // r, plain, plain * 1_000_000 // r, accesses))
    return out


def triples(got) -> list[tuple]:
    return [(a.phi, a.target, a.value) for a in got]


def arrivals(spark: SparkSession, sf_dir: str, fixture: str) -> DataFrame:
    """Values of history and the live step in the order of the table's files."""
    return tables.frame(spark, sf_dir, fixture).where(F.col("step").between(0, tables.FIXTURES[fixture].last)).select("value")


def together(jobs, workers: int = 8) -> list:
    """Results of independent functions, run at the same time: each waits for small Spark jobs most of the time."""
    with ThreadPoolExecutor(workers) as pool:
        return list(pool.map(lambda f: f(), jobs))


def at_words(w: Warehouse, words: int, split: Fraction = Fraction(1, 2)) -> View:
    """A view with summaries of this many words in all: picks of history, and a sketch folded to its share."""
    live = w.manifest.live
    parts = max(1, len(w.manifest.runs))
    beta1 = max(2, int((1 - split) * words) // (2 * parts))
    sketch = build.gk(w.scan([live]), max(1e-6, min(1.0, 1 / (2 * max(2, int(split * words) // 3)))), whole=True)
    sketch.shrink(max(2, int(split * words) // 3))
    eps2 = Fraction(max(sketch.error(), 1e-9)).limit_denominator(10**9)
    budget = replace(ErrorBudget.from_epsilon(min(Fraction(1), 4 * max(eps2, Fraction(1, 10**9)))), eps1=Fraction(1, beta1 - 1), eps2=max(eps2, Fraction(1, 10**9)))
    return open_view(w, budget, sketch.source())


DATASETS = ("lineitem", "embeddings", "docs", "pairs")
MEMORIES = (1000, 2000, 3000, 4000, 5000)
KAPPAS = (2, 3, 5, 7, 9, 10, 15, 20, 30)
METHODS = ("accurate", "quick", "quick-middle", "gk", "qdigest")


def accuracy_vs_memory(spark: SparkSession, sf_dir: str, grid=None, fixtures=DATASETS, kappa: int = 10) -> DataFrame:
    """Accurate, quick and both pure-streaming sketches at equal memory.  Nothing here is random, so the median of runs is a run."""

    def point(name: str, words: int) -> list:
        w = warehouse(spark, sf_dir, name, kappa)
        view = at_words(w, words)
        found = {"accurate": triples(accurate(view, PHIS)), "quick": triples(quick(view, PHIS)), "quick-middle": triples(quick(view, PHIS, rule="middle"))}
        for sketch in ("gk", "qdigest"):
            found[sketch] = baselines.pure_stream(arrivals(spark, sf_dir, name), 0.01, PHIS, sketch, words)
        ranks = true_ranks(w, {v for got in found.values() for _, _, v in got})
        return [r for method, got in found.items() for r in _rows(name, method, kappa, words, got, ranks)]

    for name in fixtures:
        warehouse(spark, sf_dir, name, kappa)
    rows = together([lambda n=name, m=words: point(n, m) for name in fixtures for words in grid or MEMORIES])
    return spark.createDataFrame([r for x in rows for r in x], SCHEMA)


def mean_errors(rows) -> dict[tuple[str, str], float]:
    """(dataset, method) -> mean relative error in parts per million, over quantiles and memories."""
    out: dict = {}
    for r in rows:
        out.setdefault((r.dataset, r.method), []).append(r.rel_error_ppm)
    return {k: sum(v) / len(v) for k, v in out.items()}


def accuracy_vs_kappa(spark: SparkSession, sf_dir: str, grid=None, fixtures=DATASETS, eps="0.05") -> DataFrame:
    """Accurate answers do not depend on kappa: history's ranks are exact."""

    def point(name: str, kappa: int) -> list:
        w = warehouse(spark, sf_dir, name, kappa)
        got = triples(accurate(open_view(w, eps), PHIS))
        return _rows(name, "accurate", kappa, 0, got, true_ranks(w, {v for _, _, v in got}))

    rows = together([lambda n=name, k=kappa: point(n, k) for name in fixtures for kappa in grid or KAPPAS])
    return spark.createDataFrame([r for x in rows for r in x], SCHEMA)


COST = "dataset string, kappa int, memory_words bigint, window_steps int, accesses bigint, rounds int, answered int, seconds double"


def _cost(view: View, block_bytes: int, cache: bool, runs: int) -> tuple:
    """(blocks a quantile, rounds, answers, median seconds of ``runs``) of bisection, one probe a round."""
    taken = []
    for _ in range(runs):
        ledger = BlockLedger(block_bytes=block_bytes, cache=cache)
        began = time.perf_counter()
        got = accurate(view, PHIS, probes=1, stop="strict", snap="value", ledger=ledger)
        taken.append(time.perf_counter() - began)
    return ledger.reads // len(PHIS), max(a.rounds for a in got), len(got), median_of(taken)


def query_cost(spark: SparkSession, sf_dir: str, fixtures=("lineitem",), kappas=(10,), memories=MEMORIES, block_bytes: int = 1000, cache: bool = True, runs: int = 1) -> DataFrame:
    """Blocks and seconds (median of ``runs``) of bisection against memory and kappa; with one run the points run together and their seconds mean little."""

    def point(name: str, kappa: int, words: int) -> tuple:
        return (name, kappa, words, 0, *_cost(at_words(warehouse(spark, sf_dir, name, kappa), words), block_bytes, cache, runs))

    for name in fixtures:
        prepare(spark, sf_dir, name, kappas)
    jobs = [lambda x=(n, k, m): point(*x) for n in fixtures for k in kappas for m in memories]
    return spark.createDataFrame(together(jobs, 8 if runs == 1 else 1), COST)


def window_sweep(spark: SparkSession, sf_dir: str, fixture: str = "lineitem", kappas=(3, 10), eps="0.05") -> DataFrame:
    """Accurate answers over every window that whole runs cover, the live step with them."""

    def point(kappa: int, steps: int) -> list:
        w = warehouse(spark, sf_dir, fixture, kappa)
        return [(kappa, steps, Decimal(str(a.phi)), a.target, a.value) for a in accurate(open_view(w, eps, runs=w.last_steps(steps)), PHIS)]

    jobs = [lambda k=k, s=s: point(k, s) for k in kappas for s in warehouse(spark, sf_dir, fixture, k).window_sizes()]
    return spark.createDataFrame([r for x in together(jobs) for r in x], "kappa int, window_steps int, phi decimal(9,6), target_rank bigint, value bigint")


def window_cost(spark: SparkSession, sf_dir: str, fixture: str = "lineitem", kappas=(3, 10), words: int = 2000, block_bytes: int = 1000, runs: int = 1) -> DataFrame:
    """Blocks and seconds of bisection over every window."""

    def point(kappa: int, steps: int) -> tuple:
        w = warehouse(spark, sf_dir, fixture, kappa)
        view = at_words(w, words)
        return (fixture, kappa, words, steps, *_cost(View(w, w.last_steps(steps), view.stream, view.budget), block_bytes, True, runs))

    jobs = [lambda k=k, s=s: point(k, s) for k in kappas for s in warehouse(spark, sf_dir, fixture, k).window_sizes()]
    return spark.createDataFrame(together(jobs, 8 if runs == 1 else 1), COST)


def update_cost_vs_kappa(spark: SparkSession, steps: int = 100, grid=None, batch_blocks: int = 10_000) -> DataFrame:
    """Mean and largest block accesses of a step, by the model."""
    rows = []
    for kappa in grid or (2, 3, 5, 7, 9, 10, 15, 20, 30):
        cost = update_accesses(steps, kappa, batch_blocks=batch_blocks)
        rows.append((kappa, sum(cost) // steps, max(cost)))
    return spark.createDataFrame(rows, "kappa int, mean_accesses bigint, max_accesses bigint")


def update_time(spark: SparkSession, sf_dir: str, fixture: str = "lineitem", kappa: int = 10, steps: int | None = None, method: str = "ours", words=(2000,)) -> DataFrame:
    """Seconds of appends in four parts, for summaries of so many words each.

    ours: sorted runs, their summaries, and a sketch of the step.  gk, qdigest: the same loading and merging without
    sorting, and one sketch of everything that takes in each step (pure streaming).  The files don't depend on the memory;
    without ``words`` nothing is summarised.
    """
    if method not in ("ours", "gk", "qdigest"):
        raise ValueError("method must be ours, gk or qdigest")
    steps = tables.FIXTURES[fixture].last + 1 if steps is None else steps
    w = Warehouse(spark, scratch.fresh(spark, "update-time"), kappa, sort=method == "ours")
    staged = scratch.fresh(spark, "update-batches")
    tables.frame(spark, sf_dir, fixture).where(F.col("step").between(0, steps - 1)).repartition(1, "step").write.partitionBy("step").parquet(staged)
    universe = tuple(tables.frame(spark, sf_dir, fixture).agg(F.min("value"), F.max("value")).first())
    held: dict = {}
    rows = []
    for s in range(steps):
        if not scratch.exists(spark, f"{staged}/step={s}"):
            continue
        batch = spark.read.schema("value bigint").parquet(f"{staged}/step={s}")
        r = w.append(batch, s, batch_blocks=10_000)
        if not words:
            rows.append((method, 0, s, r.load, r.sort, r.merge, 0.0, r.merges, r.blocks))
        for m in words:
            began = time.perf_counter()
            if method == "ours":
                parts = max(1, len(w.manifest.runs))
                w.summaries(Fraction(1, max(2, m // (4 * parts)) - 1))
                baselines.one_sketch(batch, "gk", m // 2)
            else:
                new = baselines.one_sketch(batch, method, m, universe)
                if m in held:
                    new.merge(held[m])
                held[m] = baselines.fitted(new, m)
            rows.append((method, m, s, r.load, r.sort, r.merge, time.perf_counter() - began, r.merges, r.blocks))
    return spark.createDataFrame(rows, "method string, memory_words bigint, step int, load double, sort double, merge double, summary double, merges int, blocks bigint")


def history_scaling(spark: SparkSession, sf_dir: str, grid=None, eps="0.05", fixture: str = "embeddings") -> DataFrame:
    """Tenths of history, the live step whole: the relative error falls as history grows."""
    return _scaling(spark, sf_dir, grid or range(1, 11), eps, fixture, True)


def stream_scaling(spark: SparkSession, sf_dir: str, grid=None, eps="0.05", fixture: str = "embeddings") -> DataFrame:
    """Tenths of the live step, history whole: the error grows with the stream."""
    return _scaling(spark, sf_dir, grid or range(1, 11), eps, fixture, False)


def share_of(tenths: int, history: bool, last: int) -> str:
    """Condition on (step, value) in Spark and in SQL: rows by the last digit of their value."""
    return f"(abs(value) % 10 < {tenths} OR step {'=' if history else '<'} {last})"


def scaled(spark: SparkSession, sf_dir: str, fixture: str, tenths: int, history: bool) -> Warehouse:
    key = (spark.sparkContext.applicationId, sf_dir, fixture, tenths, history)
    if key not in _built:
        last = tables.FIXTURES[fixture].last
        df = tables.frame(spark, sf_dir, fixture).where(share_of(tenths, history, last))
        _built[key] = Warehouse(spark, scratch.fresh(spark, "scaling")).bulk(df, last)
    return _built[key]


def _scaling(spark, sf_dir, grid, eps, fixture, history: bool) -> DataFrame:
    def point(tenths: int) -> list:
        w = scaled(spark, sf_dir, fixture, tenths, history)
        got = triples(accurate(open_view(w, eps), PHIS))
        return _rows(fixture, f"{'history' if history else 'stream'}-{tenths * 10}%", 10, 0, got, true_ranks(w, {v for _, _, v in got}))

    rows = together([lambda t=t: point(t) for t in grid])
    return spark.createDataFrame([r for x in rows for r in x], SCHEMA)


def scaling_cost(spark: SparkSession, sf_dir: str, history: bool, grid=range(1, 11), fixture: str = "embeddings", words: int = 2000, runs: int = 1) -> DataFrame:
    """Blocks and seconds of bisection against the size of history or of the stream; ``memory_words`` as given, ``window_steps`` has the tenths."""

    def point(tenths: int) -> tuple:
        return (fixture, 10, words, tenths, *_cost(at_words(scaled(spark, sf_dir, fixture, tenths, history), words), 1000, True, runs))

    return spark.createDataFrame(together([lambda t=t: point(t) for t in grid], 8 if runs == 1 else 1), COST)


def ablations(spark: SparkSession, sf_dir: str, fixture: str = "lineitem", words: int = 2000) -> DataFrame:
    """Memory split, block cache and merge policy, one at a time."""
    rows = []
    w = warehouse(spark, sf_dir, fixture)
    for split in (Fraction(1, 4), Fraction(1, 2), Fraction(3, 4)):
        view = at_words(w, words, split)
        ledger = BlockLedger(block_bytes=1000)
        got = [(a.phi, a.target, a.value) for a in accurate(view, PHIS, probes=1, stop="strict", ledger=ledger)]
        ranks = true_ranks(w, {v for _, _, v in got})
        rows.append((f"split {split}", max(errors(r, ranks[v])[1] for _, r, v in got), ledger.reads))
    for cache in (True, False):
        ledger = BlockLedger(block_bytes=1000, cache=cache)
        accurate(at_words(w, words), PHIS, probes=1, stop="strict", ledger=ledger)
        rows.append((f"cache {cache}", 0, ledger.reads))
    for policy in ("make_room", "overflow"):
        own = warehouse(spark, sf_dir, fixture, 10, policy)
        got = triples(accurate(open_view(own, "0.05"), PHIS))
        ranks = true_ranks(own, {v for _, _, v in got})
        rows.append((f"policy {policy}", max(errors(r, ranks[v])[1] for _, r, v in got), sum(update_accesses(100, 10, policy))))
    return spark.createDataFrame(rows, "setting string, max_rank_error bigint, accesses bigint")


def bound_width(view: View) -> tuple[int, int]:
    """(largest U - L, size of everything)."""
    ts = view.combined()
    return int((ts.high - ts.low).max()), view.n + view.m


def filter_gaps(view: View, phis=PHIS) -> list[tuple]:
    """(phi, target, lower filter, upper filter, ranks between them): the gap is below 4 eps N, ties apart."""
    ts, (below, top) = view.combined(), view.ends()
    todo = quantile_targets(view.n + view.m) if phis is PHIS else [(p, target_rank(p, view.n + view.m)) for p in phis]
    found = [(p, r, *filters(ts, r, below, top)) for p, r in todo]
    ranks = true_ranks(view.warehouse, {x for f in found for x in f[2:]})
    return [(p, r, u, v, ranks[v][1] - ranks[u][1]) for p, r, u, v in found]


def median_of(values) -> float:
    return float(np.median(list(values)))


def quantile_targets(n: int):
    return [(p, target_rank(p, n)) for p in PHIS]
