"""Quick and accurate answers over history and stream.

Every read of history is bounded by the open intervals: they are disjoint ranges of values that prune files
and pages, and a value finds its cell by comparisons in generated code.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.budget import ErrorBudget, target_rank
from ..plans.cost import BlockLedger, PhysicalLedger
from ..sources.warehouse import Run, Warehouse
from .bounds import Combined, Source, combine, filters, from_summary
from .intervals import Segment, count_cells, segments

STOPS = ("converge", "strict", "printed")
#: Values of an interval that one round tries; 1 is bisection.
PROBES = 4096
#: Rows between the filters that may be fetched to finish in memory.
RESIDUAL_ROWS = 1_000_000


@dataclass
class Answer:
    phi: object
    target: int
    value: int
    estimate: int
    rounds: int = 0
    blocks: int = 0
    kind: str = "accurate"
    #: At most so far is the rank of the answer from the target, ties apart.
    bound: int = 0


@dataclass
class View:
    """A snapshot to query: runs of one manifest version, a stream summary and the error budget."""

    warehouse: Warehouse
    runs: list[Run]
    stream: Source | None
    budget: ErrorBudget
    low: int = 0
    high: int = 0
    physical: PhysicalLedger | None = None
    _sources: list[Source] = field(default_factory=list)

    @property
    def n(self) -> int:
        return sum(r.rows for r in self.runs)

    @property
    def m(self) -> int:
        return self.stream.size if self.stream is not None else 0

    def sources(self) -> list[Source]:
        if not self._sources:
            own = [from_summary(s.value, s.rank, s.size) for s in self.warehouse.summaries(self.budget.eps1, self.runs)]
            self._sources = own + ([self.stream.monotone()] if self.m else [])
        return self._sources

    def combined(self, mode: str = "tracked") -> Combined:
        return combine(self.sources(), mode, self.budget.eps1, self.budget.eps2)

    def ends(self) -> tuple[int, int]:
        """A value below the least element, and the greatest element."""
        lows = [f.vmin for r in self.runs for f in r.files] + ([int(self.stream.value[0])] if self.m else [])
        tops = [f.vmax for r in self.runs for f in r.files] + ([int(self.stream.value[-1])] if self.m else [])
        return min(lows) - 1, max(tops)

    def stream_rank(self, x) -> np.ndarray:
        x = np.asarray(x, np.int64)
        return self.stream.monotone().estimate(x) if self.m else np.zeros(len(x), np.int64)

    def stream_error(self) -> int:
        """Most that :meth:`stream_rank` can be off."""
        if not self.m:
            return 0
        low, high = self.stream.monotone().bounds(self.stream.value)
        return int((high - low + 1).max()) // 2

    def seen(self, df: DataFrame) -> DataFrame:
        """Register a plan of history, whose reads the physical ledger counts once it has run."""
        if self.physical is not None:
            self.physical.watch(df)
        return df


def open_view(warehouse: Warehouse, eps, stream: Source | None = None, runs: list[Run] | None = None, live: bool = True) -> View:
    """History (all of it, or ``runs``) and the stream: a given sketch summary, else exact picks of the live run."""
    budget = eps if isinstance(eps, ErrorBudget) else ErrorBudget.from_epsilon(eps)
    runs = warehouse.manifest.runs if runs is None else runs
    if stream is None and live and warehouse.manifest.live is not None:
        s = warehouse.summaries(budget.eps2, [warehouse.manifest.live])[0]
        stream = from_summary(s.value, s.rank, s.size, live=True)
    return View(warehouse, runs, stream if live else None, budget)


def _targets(view: View, phis, ranks) -> list[tuple[object, int]]:
    total = view.n + view.m
    if not total:
        return []
    out = [(p, target_rank(p, total)) for p in phis or ()]
    for r in ranks or ():
        if not 0 <= r <= total:
            raise ValueError(f"rank {r} is not in [0, {total}]")
        out.append((None, max(1, r)))
    return out


def quick(view: View, phis=None, ranks=None, mode: str = "tracked", rule: str = "first") -> list[Answer]:
    """An entry of the combined summary: no disk.

    first: the first whose lower bound reaches the rank, else the last.  middle: the one whose bounds' middle is
    nearest to the rank (of equals the least value), which halves the bound of the error.
    """
    if rule not in ("first", "middle"):
        raise ValueError("rule must be first or middle")
    ts = view.combined(mode)
    out = []
    for phi, r in _targets(view, phis, ranks):
        if rule == "first":
            k = np.flatnonzero(ts.low >= r)
            at = int(k[0]) if len(k) else len(ts.value) - 1
        else:
            at = int(np.argmin(np.abs((ts.low + ts.high) / 2 - r)))
        bound = max(abs(int(ts.high[at]) - r), abs(int(ts.low[at]) - r))
        out.append(Answer(phi, r, int(ts.value[at]), int(ts.low[at]), kind="quick", bound=bound))
    return out


def answer(view: View, phis=None, ranks=None, kind: str = "accurate", **options) -> list[Answer]:
    """Quick answers, accurate ones, or "both": first all quick ones, then the refined."""
    if kind not in ("quick", "accurate", "both"):
        raise ValueError("kind must be quick, accurate or both")
    first = quick(view, phis, ranks) if kind != "accurate" else []
    return first + (accurate(view, phis, ranks, **options) if kind != "quick" else [])


def history_ranks(view: View, values: list[int]) -> dict[int, int]:
    """Exact number of history's elements <= each value: whole files by the manifest, one page of a file that a value cuts."""
    values = sorted(set(int(v) for v in values))
    got = view.warehouse.run_ranks(view.runs, values).sum(axis=0) if values else []
    return {v: int(c) for v, c in zip(values, got)}


def _ledger(view: View, ledger: BlockLedger, lo: int, hi: int, found: np.ndarray) -> None:
    """Account for one probe: each run is searched inside its summary cell around (lo, hi], to the place that was found."""
    for s, g in zip(view.warehouse.summaries(view.budget.eps1, view.runs), found):
        k = max(0, int(np.searchsorted(s.value, lo, "right")) - 1)
        e = min(len(s.value) - 1, int(np.searchsorted(s.value, hi, "left")))
        ledger.search(s.run, int(s.rank[k]), int(s.rank[e]), int(g))


def accurate(view: View, phis=None, ranks=None, stop: str = "converge", probes: int = PROBES, residual_rows: int = RESIDUAL_ROWS, finish: str = "fetch", snap: str = "element", max_rounds: int | None = None, max_blocks: int | None = None, ledger: BlockLedger | None = None) -> list[Answer]:
    """Narrow a value interval around each rank until its estimated rank is right.

    The estimate of z is history's exact rank plus the stream's midpoint.  Invariant: the estimate is
    below r at ``lo`` and at least r at ``hi``.  Every round counts history once for all quantiles, in
    about ``probes`` cells of the open intervals (1: bisection, by the rank of the midpoint in every run).
    converge: until ``hi`` is the least value with estimate >= r, an element (error <= eps2 m).
    strict / printed: also at a probe whose estimate is within (eps - eps2) m / eps m of r (error <= eps m / 1.25 eps m).
    finish="fetch": an interval of at most ``residual_rows`` rows is fetched and finished in memory.
    ``max_rounds``, ``max_blocks`` (needs bisection and a ledger): narrow no further after so many rounds, or
    blocks of the ledger, and answer with the upper end.  ``bound`` of an answer is what its error can be, however it stopped.
    """
    if stop not in STOPS:
        raise ValueError(f"stop must be one of {STOPS}")
    if (ledger is not None or max_blocks is not None) and (probes != 1 or ledger is None):
        raise ValueError("blocks are counted in bisection (probes=1), by a ledger")
    todo = _targets(view, phis, ranks)
    if not todo:
        return []
    below, top = view.ends()
    ts = view.combined()
    spans = [filters(ts, r, below, top) for _, r in todo]
    sure = [filters(ts, r, below, top, strict=True)[0] for _, r in todo]  # estimates below r for certain
    values = sorted({x for s in spans for x in s} | set(sure))
    by_run = dict(zip(values, view.warehouse.run_ranks(view.runs, values).T))
    done: dict[int, Answer] = {}
    tol = {"converge": -1, "strict": (view.budget.eps - view.budget.eps2) * view.m, "printed": view.budget.eps * view.m}[stop]
    slack = view.stream_error()

    def est(z, hist):
        return int(hist) + int(view.stream_rank([z])[0])

    def close(i, z, e, rounds, settled):
        phi, r = todo[i]
        bound = slack if settled else abs(int(e) - r) + slack
        if snap == "element" and not settled:
            z2 = element_at_or_below(view, z)
            if z2 is not None and z2 != z:
                z, bound = z2, bound + 2 * slack  # the stream's elements between the two are not seen
        done[i] = Answer(phi, r, int(z), int(e), rounds, ledger.reads if ledger else 0, bound=bound)

    limit = -1 if max_rounds is None else max_rounds
    spent = lambda: max_blocks is not None and ledger.reads >= max_blocks
    state: dict[int, list] = {}  # lo, hi, and the ranks of both in every run (in the first place of all, where they are not told apart)
    for i, ((_, r), (u, v)) in enumerate(zip(todo, spans)):
        lo, hi = u, v
        if est(u, by_run[u].sum()) >= r:
            lo, hi = sure[i], min(u, hi)
        if est(hi, by_run[hi].sum()) < r:
            hi = top
        ends = [by_run[x] if x in by_run else np.array([rn.rows if x == top else 0 for rn in view.runs]) for x in (lo, hi)]
        state[i] = [lo, hi, *ends]
    rounds = 0
    while len(done) < len(todo):
        for i in [i for i in state if i not in done]:
            lo, hi, _, own = state[i]
            if hi - lo == 1 or rounds == limit or spent():
                close(i, hi, est(hi, own.sum()), rounds, hi - lo == 1)
        live = [i for i in state if i not in done]
        if not live:
            break
        rounds += 1
        fetch = []
        for i, z, cum, size in _bisect(view, state, live, ledger) if probes == 1 else _narrow(view, state, live, probes):
            r = todo[i][1]
            e = cum.sum(axis=0) + view.stream_rank(z)
            if tol >= 0:
                near = np.flatnonzero(np.abs(e - r) <= float(tol))
                if len(near):
                    at = near[np.argmin(np.abs(e[near] - r))]
                    close(i, z[at], e[at], rounds, False)
                    continue
            k = int(np.searchsorted(e, r, "left"))
            if k > 0:
                state[i][0], state[i][2] = int(z[k - 1]), cum[:, k - 1]
            if k < len(z):
                state[i][1], state[i][3] = int(z[k]), cum[:, k]
            if finish == "fetch" and probes != 1 and (state[i][3] - state[i][2]).sum() <= residual_rows and state[i][1] - state[i][0] > 1:
                fetch.append(i)
        if fetch:
            for i, (z, e) in _finish(view, {i: (state[i][0], state[i][1], int(state[i][2].sum()), todo[i][1]) for i in fetch}).items():
                close(i, z, e, rounds, True)
    return [done[i] for i in range(len(todo))]


def _bisect(view: View, state: dict, live: list[int], ledger: BlockLedger | None):
    """(quantile, [midpoint], its rank in every run, 1): one probe a quantile, each run asked for its rank."""
    mid = {i: state[i][0] + -(-(state[i][1] - state[i][0]) // 2) for i in live}
    values = sorted(set(mid.values()))
    ranks = dict(zip(values, view.warehouse.run_ranks(view.runs, values).T))
    for i, z in mid.items():
        if ledger is not None:
            _ledger(view, ledger, state[i][0], state[i][1], ranks[z])
        yield i, np.array([z]), ranks[z][:, None], 1


def _narrow(view: View, state: dict, live: list[int], probes: int):
    """(quantile, cell ends, history's ranks there, cells): one scan of the open intervals for up to 32 quantiles."""
    for a in range(0, len(live), 32):
        own = live[a : a + 32]
        parts: list[Segment] = segments([(state[i][0], state[i][1]) for i in own], probes)
        df = view.seen(view.warehouse.scan(view.runs, [(s.lo + 1, s.hi) for s in parts]).select("value"))
        counts = count_cells(df, parts)
        for i in own:
            lo, hi, base, _ = state[i]
            mine = [k for k, s in enumerate(parts) if s.lo >= lo and s.hi <= hi]
            z = np.concatenate([parts[k].ends() for k in mine])
            cum = int(base.sum()) + np.cumsum(np.concatenate([counts[k] for k in mine]))
            yield i, z, cum[None, :], len(z)


def _finish(view: View, jobs: dict[int, tuple[int, int, int, int]]) -> dict[int, tuple[int, int]]:
    """The least value with estimate >= r among history's values and the stream's picks inside each small interval."""
    df = view.seen(view.warehouse.scan(view.runs, [(a + 1, b) for a, b, _, _ in jobs.values()]).select("value"))
    got = sorted(df.groupBy("value").count().collect())
    value, count = np.array([r[0] for r in got], np.int64), np.array([r[1] for r in got], np.int64)
    out = {}
    for i, (a, b, base, r) in jobs.items():
        inside = (value > a) & (value <= b)
        z = np.array(sorted({*value[inside].tolist(), b, *(int(x) for x in (view.stream.value if view.m else ()) if a < x <= b)}), np.int64)
        upto = np.append(0, np.cumsum(count[inside]))
        e = base + upto[np.searchsorted(value[inside], z, "right")] + view.stream_rank(z)
        k = min(int(np.searchsorted(e, r, "left")), len(z) - 1)
        out[i] = (int(z[k]), int(e[k]))
    return out


def element_at_or_below(view: View, z: int) -> int | None:
    """Greatest known element <= z: of history exactly, by one page of each file that z cuts, of the stream among its picks."""
    best = view.warehouse.last_at_most(view.runs, int(z))
    best = [] if best is None else [best]
    if view.m:
        own = view.stream.value[view.stream.value <= z]
        if len(own):
            best.append(int(own[-1]))
    return max(best) if best else None


def compare(view: View, baseline: View, phis) -> list[tuple[object, int, int]]:
    """(phi, value here, value in the baseline)."""
    a, b = accurate(view, phis), accurate(baseline, phis)
    return [(x.phi, x.value, y.value) for x, y in zip(a, b)]
