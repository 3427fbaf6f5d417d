"""History as levelled sorted partitions in Parquet, with a versioned manifest.

A partition is a set of files that tile its sorted values; the manifest holds every file's rows, first
rank and value range, so a rank is ``start + _metadata.row_index + 1``: no sort and no shuffle after the
write, and a value interval prunes files before Spark lists them.  What the manifest says of a file comes from
its footer, never from its rows; the footer's page index is the address book of a rank: a pick or the rank
of a probe reads the page that holds it.  Summaries are kept beside the manifest.
"""

from __future__ import annotations

import json
import math
import time
from dataclasses import asdict, dataclass, field
from fractions import Fraction

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.budget import picks
from ..plans.layout import Layout, Merge, Part, history
from . import footers, scratch

ROWS_PER_FILE = 8_000_000
#: Rows of a Parquet page: a disk block of 100 KB of BIGINT values.
PAGE_ROWS = 12_500
#: Ranges of values that one scan may ask for; with more, the closest ones are joined.
MOST_RANGES = 200
#: Files of one write whose cuts may be an expression; beyond it Spark samples the cuts.
MOST_CUTS = 512
#: Where one job writes several layouts: rows of a file, about, and values that are sampled for the cuts.
TILE_ROWS = 2_000_000
SAMPLE = 65_536


@dataclass(frozen=True)
class File:
    path: str
    rows: int
    start: int
    vmin: int
    vmax: int

    @property
    def key(self) -> str:
        return "/".join(self.path.split("/")[-3:])


@dataclass(frozen=True)
class Run:
    """A sorted partition: the steps first..last at a level (level -1: the live step)."""

    id: int
    level: int
    first: int
    last: int
    files: tuple[File, ...]

    @property
    def rows(self) -> int:
        return sum(f.rows for f in self.files)

    @property
    def steps(self) -> int:
        return self.last - self.first + 1


@dataclass
class Report:
    """Seconds of an update by part, and its block accesses by the model."""

    step: int
    load: float = 0.0
    sort: float = 0.0
    merge: float = 0.0
    summary: float = 0.0
    merges: int = 0
    blocks: int = 0


@dataclass
class Manifest:
    kappa: int
    policy: str
    version: int = 0
    next_id: int = 0
    runs: list[Run] = field(default_factory=list)
    live: Run | None = None
    applied: list[str] = field(default_factory=list)

    def dump(self) -> str:
        return json.dumps(asdict(self))

    @classmethod
    def load(cls, text: str) -> Manifest:
        d = json.loads(text)
        run = lambda r: Run(r["id"], r["level"], r["first"], r["last"], tuple(File(**f) for f in r["files"]))
        return cls(d["kappa"], d["policy"], d["version"], d["next_id"], [run(r) for r in d["runs"]], run(d["live"]) if d["live"] else None, d["applied"])


@dataclass
class Summary:
    """Picks of one run: values with their exact ranks; ``size`` rows in all."""

    run: int
    size: int
    value: np.ndarray
    rank: np.ndarray


def tile(cuts: list[int], column: str = "value") -> Column:
    """How many of the sorted cuts are below the column: a balanced tree of comparisons, so log2 of them a row."""

    def node(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(F.col(column) <= cuts[mid], node(lo, mid)).otherwise(node(mid + 1, hi))

    return node(0, len(cuts))


def joined(ranges: list[tuple[int, int]], most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """Closed ranges as few disjoint ones, in order; beyond ``most`` the closest neighbours become one."""
    out: list[list[int]] = []
    for lo, hi in sorted(ranges):
        if out and lo <= out[-1][1] + 1:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    if len(out) > most:
        gaps = np.array([b[0] - a[1] for a, b in zip(out, out[1:])])
        apart = set(np.argsort(-gaps, kind="stable")[: most - 1].tolist())
        few = [out[0]]
        for i, x in enumerate(out[1:]):
            if i in apart:
                few.append(x)
            else:
                few[-1][1] = x[1]
        out = few
    return [(a, b) for a, b in out]


def inside(ranges: list[tuple[int, int]], column: str = "value") -> Column:
    """Whether a column lies in one of the closed ranges; reaches the scan as pushed filters."""
    hit = None
    for lo, hi in ranges:
        one = (F.col(column) >= lo) & (F.col(column) <= hi)
        hit = one if hit is None else hit | one
    return F.lit(False) if hit is None else hit


def estimate(df: DataFrame, packed: int = 3) -> int:
    """About how many rows a plan reads, by the sizes and row widths of its sources: no job, but where Spark knows no size.

    Columnar files hold about ``packed`` times their size.
    """
    leaves, most = df._jdf.queryExecution().optimizedPlan().collectLeaves(), 1
    for i in range(leaves.size()):
        leaf = leaves.apply(i)
        width = 8 + sum(leaf.output().apply(k).dataType().defaultSize() for k in range(leaf.output().size()))
        size = int(str(leaf.stats().sizeInBytes()))
        if size >= 1 << 60:
            return df.count()
        most = max(most, size * packed // width)
    return most


class Warehouse:
    def __init__(self, spark: SparkSession, path: str, kappa: int = 10, policy: str = "make_room", rows_per_file: int = ROWS_PER_FILE, sort: bool = True):
        self.spark, self.path, self.rows_per_file, self.sort = spark, path.rstrip("/"), rows_per_file, sort
        found = [n for n in scratch.names(spark, f"{self.path}/manifest") if n.endswith(".json")]
        self.manifest = Manifest.load(scratch.read_text(spark, f"{self.path}/manifest/{found[-1]}")) if found else Manifest(kappa, policy)
        Layout(self.manifest.kappa, self.manifest.policy)
        self._summaries: dict = {}
        #: Where summaries are kept; groups share one.
        self.home = self.path

    # writing

    def _commit(self, m: Manifest) -> None:
        """The next version becomes visible at once or not at all; old runs stay for readers that hold older versions."""
        m.version = self.manifest.version + 1
        if not scratch.write_once(self.spark, f"{self.path}/manifest/{m.version:012d}.json", m.dump()):
            raise RuntimeError(f"version {m.version} of {self.path} was committed by another writer")
        self.manifest = m

    def _write(self, df: DataFrame, rows: int, cuts: list[int] | None = None) -> dict[int, tuple[File, ...]]:
        """Write (run, value) as sorted files, each run tiled by value ranges; the files of each run in order.

        ``rows`` is an estimate that sizes the files.  With ``cuts`` the ranges are known and the rows are
        read once; without, Spark samples them.  Nothing is read back but footers.
        """
        n = max(1, math.ceil(rows / self.rows_per_file))
        if self.sort:
            if n == 1:
                df = df.repartition(1)
            elif cuts is not None and len(cuts) <= MOST_CUTS:
                df = df.repartitionById(len(cuts) + 1, tile(cuts))
            else:
                df = df.repartitionByRange(n, "run", "value")
            df = df.sortWithinPartitions("run", "value")
        return self._store(df)

    def _store(self, df: DataFrame) -> dict[int, tuple[File, ...]]:
        """Write (run, value), sorted in partitions that tile each run; the files of each run in order, by their footers."""
        out = scratch.fresh(self.spark, f"{self.path}/data/w".replace(scratch.shared_dir(self.spark) + "/", ""))
        df.write.option("parquet.page.row.count.limit", PAGE_ROWS).partitionBy("run").parquet(out)
        runs: dict[int, list] = {}
        for path, k, lo, hi in footers.totals(self.spark, f"{out}/run=*/*.parquet"):
            runs.setdefault(int(path.split("/")[-2].split("=")[1]), []).append((lo, hi, path, k))
        done = {}
        for run, files in runs.items():
            start, tiles = 0, []
            for lo, hi, path, k in sorted(files):
                tiles.append(File(path, k, start, lo, hi))
                start += k
            done[run] = tuple(tiles)
        return done

    def _cuts(self, runs: list[Run], n: int) -> list[int] | None:
        """Values that cut the union of runs into ``n`` about equal parts, by what the manifest and kept summaries know."""
        if n < 2 or not runs:
            return None
        lines = []
        for r in runs:
            kept = [s for (k, _), s in self._summaries.items() if k == r.id]
            if kept:
                best = max(kept, key=lambda s: len(s.value))
                lines.append((best.value, best.rank))
            else:
                lines.append((np.array([x for f in r.files for x in (f.vmin, f.vmax)]), np.array([x for f in r.files for x in (f.start, f.start + f.rows)])))
        grid = np.unique(np.concatenate([v for v, _ in lines]))
        grid = np.unique(np.concatenate([grid, np.linspace(grid[0], grid[-1], 4096).astype(np.int64)]))
        rank = sum(np.interp(grid, v, k, left=0, right=k[-1]) for v, k in lines)
        at = np.searchsorted(rank, rank[-1] * np.arange(1, n) / n)
        return np.unique(grid[np.minimum(at, len(grid) - 1)]).tolist()

    def bulk(self, df: DataFrame, steps: int, live: bool = True, eps1: Fraction | None = None, eps2: Fraction | None = None) -> Warehouse:
        """Load steps 0..steps-1 of (step, value) in one job, straight into the layout that appending them in turn would give; a later step is the live one.

        Empty steps and partitions without rows leave no run.  With ``eps1`` and ``eps2`` the summaries of history
        and of the live step are cut and kept at once.
        """
        layout, _ = history(steps, self.manifest.kappa, self.manifest.policy)
        m = Manifest(self.manifest.kappa, self.manifest.policy, self.manifest.version, self.manifest.next_id)
        parts = layout.parts()
        where = [(s, i) for i, (_, p) in enumerate(parts) for s in range(p.first, p.last + 1)] + ([(steps, len(parts))] if live else [])
        place = self.spark.createDataFrame(where, "step bigint, run int")  # one row a step
        placed = df.join(scratch.side(place, len(where), 16), "step").select("run", "value")
        files = self._write(placed, estimate(df))
        for i, (level, p) in enumerate(parts):
            if i in files:
                m.runs.append(Run(m.next_id, level, p.first, p.last, files[i]))
            m.next_id += 1
        if len(parts) in files:
            m.live = Run(m.next_id, -1, steps, steps, files[len(parts)])
            m.next_id += 1
        self._commit(m)
        if eps1 is not None:
            self.summaries(eps1)
        if eps2 is not None and m.live is not None:
            self.summaries(eps2, [m.live])
        return self

    def append(self, values: DataFrame, step: int, token: str | None = None, eps1: Fraction | None = None, batch_blocks: int = 0, rows: int | None = None) -> Report:
        """Add the batch of a step (column ``value``), with the merges that the policy asks for, and close the live step.

        The batch is read once.  ``rows``, where the caller has counted them (a sketch has), sizes the files; else
        the plan's estimate does.  ``token`` makes a retry harmless: a batch whose token was applied changes nothing.
        """
        report = Report(step)
        if token is not None and token in self.manifest.applied:
            return report
        if self.manifest.runs and step <= max(r.last for r in self.manifest.runs):
            raise ValueError(f"step {step} is already loaded")
        m = Manifest.load(self.manifest.dump())
        layout, merges = self._layout(m, step)
        mark = footers.last_execution(self.spark)
        t = time.perf_counter()
        batch = values.select(F.lit(m.next_id).alias("run"), F.col("value").cast("bigint").alias("value")).where("value is not null")
        rows = estimate(batch) if rows is None else rows
        newest = sorted(m.runs, key=lambda r: -r.last)[:1]
        files = self._write(batch, rows, self._cuts(newest, math.ceil(rows / self.rows_per_file)))
        took = time.perf_counter() - t
        report.sort = min(took, footers.sort_seconds(self.spark, mark)) if self.sort else 0.0
        report.load = took - report.sort
        held = {(r.first, r.last): r for r in m.runs}
        if m.next_id in files:
            held[step, step] = Run(m.next_id, 0, step, step, files[m.next_id])
        m.next_id += 1
        t = time.perf_counter()
        for op in merges:
            inputs = [held.pop((p.first, p.last)) for p in op.inputs if (p.first, p.last) in held]
            if inputs:
                held[op.output.first, op.output.last] = self._merge(inputs, op, m.next_id)
                m.next_id += 1
                report.merges += 1
        report.merge = time.perf_counter() - t
        report.blocks = batch_blocks * (1 + 2 * sum(op.output.steps for op in merges))
        m.runs = [held[k] for k in sorted(held)]
        m.live = None
        if token is not None:
            m.applied = [*m.applied, token]
        self._commit(m)
        if eps1 is not None:
            t = time.perf_counter()
            self.summaries(eps1)
            report.summary = time.perf_counter() - t
        return report

    def _layout(self, m: Manifest, step: int) -> tuple[Layout, list[Merge]]:
        first = min([step, *(r.first for r in m.runs)])
        layout, _ = history(step - first, m.kappa, m.policy, first)
        return layout, layout.append(step)

    def _merge(self, inputs: list[Run], op: Merge, new: int) -> Run:
        """Union of sorted runs in one pass: cuts from the manifest, one shuffle by them, a sort of what is nearly sorted."""
        rows = sum(r.rows for r in inputs)
        df = self.scan(inputs).select(F.lit(new).alias("run"), "value")
        return Run(new, op.to_level, op.output.first, op.output.last, self._write(df, rows, self._cuts(inputs, math.ceil(rows / self.rows_per_file)))[new])

    # reading

    def scan(self, runs: list[Run], ranges: list[tuple[int, int]] | None = None) -> DataFrame:
        """Values (with file metadata) of the runs, or of the closed ranges of values: files that meet none are not even listed."""
        ranges = None if ranges is None else joined(ranges)
        files = [f.path for r in runs for f in r.files if ranges is None or any(f.vmin <= hi and f.vmax >= lo for lo, hi in ranges)]
        if not files:
            return self.spark.createDataFrame([], "value bigint")
        df = self.spark.read.schema("value bigint").option("recursiveFileLookup", True).parquet(*files)
        return df if ranges is None else df.where(inside(ranges))

    def ranked(self, runs: list[Run]) -> DataFrame:
        """(run, level, value, rank): rank within the run, from the file's first rank and the row's place."""
        files = [(f.key, r.id, r.level, f.start) for r in runs for f in r.files]
        table = self.spark.createDataFrame(files or [("", 0, 0, 0)], "file string, run int, level int, start bigint")
        got = self.scan(runs)
        if not files:
            return got.select(F.lit(0).alias("run"), F.lit(0).alias("level"), "value", F.lit(0).cast("bigint").alias("rank")).limit(0)
        got = got.select("value", F.substring_index("_metadata.file_path", "/", -3).alias("file"), F.col("_metadata.row_index").alias("row"))
        return got.join(scratch.side(table, len(files), 128), "file").select("run", "level", "value", (F.col("start") + F.col("row") + 1).alias("rank"))

    def near(self, wants: dict[int, list[tuple[int, int]]], runs: list[Run]) -> DataFrame:
        """(value, file, row) of each run's rows in its own closed ranges of values.

        A run of which little is wanted is a scan of its own, so that its pages can be skipped; the others are one scan.
        """
        whole, frames = [], []
        for r in runs:
            ranges = joined(wants.get(r.id, []))
            if not ranges:
                continue
            files = [f for f in r.files if any(f.vmin <= hi and f.vmax >= lo for lo, hi in ranges)]
            if sum(f.rows for f in files) <= 8 * PAGE_ROWS:
                whole += files
            elif files:
                frames.append(self._raw(files).where(inside(ranges)))
        if whole:
            frames.append(self._raw(whole))
        if not frames:
            return self.spark.createDataFrame([], "value bigint, file string, row bigint")
        out = frames[0]
        for f in frames[1:]:
            out = out.unionAll(f)
        return out

    def _raw(self, files: list[File]) -> DataFrame:
        df = self.spark.read.schema("value bigint").option("recursiveFileLookup", True).parquet(*(f.path for f in files))
        return df.select("value", F.substring_index("_metadata.file_path", "/", -3).alias("file"), F.col("_metadata.row_index").alias("row"))

    def picks_frame(self, runs: list[Run], eps1: Fraction) -> DataFrame:
        """(run, i, value, rank, file, row) of the summary of every run, the last two its place on disk: the pages of the picks are read."""
        want, ranges = [], {}
        for r in runs:
            ends = np.array([f.start for f in r.files])
            for i, k in enumerate(picks(r.rows, eps1)):
                f = r.files[int(np.searchsorted(ends, k - 1, "right")) - 1]
                row = k - 1 - f.start
                want.append((r.id, i, k, f.key, row))
                g = footers.pages(self.spark, f, PAGE_ROWS)
                at = int(np.searchsorted(g.first, row, "right")) - 1
                ranges.setdefault(r.id, []).append((int(g.low[at]), int(g.high[at])))
        table = self.spark.createDataFrame(want or [(-1, 0, -1, "", -1)], "run int, i int, rank bigint, file string, row bigint")
        return self.near(ranges, runs).join(scratch.side(table, len(want), 64), ["file", "row"]).select("run", "i", "value", "rank", "file", "row")

    def run_ranks(self, runs: list[Run], values: list[int]) -> np.ndarray:
        """Exact number of each run's elements <= each value (a row a run): whole files by the manifest, one page of a file that a value cuts."""
        values = [int(v) for v in values]
        out = np.zeros((len(runs), len(values)), np.int64)
        want, ranges = [], {}
        for i, r in enumerate(runs):
            for f in r.files:
                for k, v in enumerate(values):
                    if f.vmax <= v:
                        out[i, k] += f.rows
                    elif f.vmin <= v:
                        g = footers.pages(self.spark, f, PAGE_ROWS)
                        at = int(np.searchsorted(g.high, v, "right"))  # the first page that goes beyond v
                        out[i, k] += int(g.first[at])
                        if g.low[at] <= v:
                            want.append((f.key, i, k, v, int(g.first[at])))
                            ranges.setdefault(r.id, []).append((int(g.low[at]), v))
        if want:
            table = self.spark.createDataFrame(want, "file string, i int, k int, v bigint, first bigint")
            hit = self.near(ranges, runs).join(scratch.side(table, len(want), 64), "file").where("value <= v and row >= first")
            for i, k, c in hit.groupBy("i", "k").count().collect():
                out[i, k] += c
        return out

    def last_at_most(self, runs: list[Run], v: int) -> int | None:
        """Greatest element of the runs that is <= v: by the manifest, and by one page of each file that v cuts."""
        best, ranges = [], {}
        for r in runs:
            for f in r.files:
                if f.vmax <= v:
                    best.append(f.vmax)
                elif f.vmin <= v:
                    g = footers.pages(self.spark, f, PAGE_ROWS)
                    at = int(np.searchsorted(g.low, v, "right")) - 1
                    ranges.setdefault(r.id, []).append((int(g.low[at]), v))
        if ranges:
            got = self.near(ranges, runs).where(F.col("value") <= v).agg(F.max("value")).first()[0]
            best += [] if got is None else [got]
        return max(best) if best else None

    def summaries(self, eps1: Fraction, runs: list[Run] | None = None) -> list[Summary]:
        """Summaries of runs (all of history), cut once and kept beside the manifest by run: a run never changes."""
        runs = self.manifest.runs if runs is None else runs
        for r in [r for r in runs if (r.id, eps1) not in self._summaries]:
            path = self._summary_path(r, eps1)
            if scratch.exists(self.spark, path):
                d = json.loads(scratch.read_text(self.spark, path))
                self._summaries[r.id, eps1] = Summary(r.id, r.rows, np.array(d["value"], np.int64), np.array(d["rank"], np.int64))
        todo = [r for r in runs if (r.id, eps1) not in self._summaries]
        if todo:
            by: dict[int, set] = {}
            for run, rank, value in self.picks_frame(todo, eps1).select("run", "rank", "value").collect():
                by.setdefault(run, set()).add((rank, value))
            for r in todo:
                own = sorted(by.get(r.id, []))
                self._summaries[r.id, eps1] = Summary(r.id, r.rows, np.array([x[1] for x in own], np.int64), np.array([x[0] for x in own], np.int64))
                scratch.write_once(self.spark, self._summary_path(r, eps1), json.dumps({"value": [x[1] for x in own], "rank": [x[0] for x in own]}))
        return [self._summaries[r.id, eps1] for r in runs]

    def _summary_path(self, r: Run, eps1: Fraction) -> str:
        """By the run's first file, which no other run shares: an append that failed may have left a summary of the same run id."""
        return f"{self.home}/summary/{r.files[0].key.split('/')[-3] if r.files else 'none'}-{r.id}-{eps1.numerator}-{eps1.denominator}.json"

    def vacuum(self, keep: int = 2) -> int:
        """Delete files, summaries and manifest versions that the latest ``keep`` versions don't need; the number of deleted entries.

        Readers that hold an older version must be done.
        """
        found = sorted(n for n in scratch.names(self.spark, f"{self.path}/manifest") if n.endswith(".json"))
        kept = [Manifest.load(scratch.read_text(self.spark, f"{self.path}/manifest/{n}")) for n in found[-keep:]]
        runs = [r for m in kept for r in [*m.runs, *([m.live] if m.live else [])]]
        writes = {f.key.split("/")[-3] for r in runs for f in r.files}
        gone = [f"{self.path}/manifest/{n}" for n in found[:-keep]]
        folders = {n: {f"run={r.id}" for r in runs for f in r.files if f.key.split("/")[-3] == n} for n in writes}
        for n in scratch.names(self.spark, f"{self.path}/data"):
            if n not in writes:
                gone.append(f"{self.path}/data/{n}")
            else:
                gone += [f"{self.path}/data/{n}/{x}" for x in scratch.names(self.spark, f"{self.path}/data/{n}") if x.startswith("run=") and x not in folders[n]]
        ids = {(f"{r.files[0].key.split('/')[-3]}", str(r.id)) for r in runs if r.files}
        gone += [f"{self.path}/summary/{n}" for n in scratch.names(self.spark, f"{self.path}/summary") if tuple(n.rsplit("-", 3)[:2]) not in ids]
        for path in gone:
            scratch.remove(self.spark, path)
        return len(gone)

    @property
    def rows(self) -> int:
        return sum(r.rows for r in self.manifest.runs)

    def window_sizes(self) -> list[int]:
        """Numbers of latest steps that whole runs cover."""
        out, n = [], 0
        for r in sorted(self.manifest.runs, key=lambda r: -r.last):
            n += r.steps
            out.append(n)
        return out

    def last_steps(self, steps: int, align: str = "exact") -> list[Run]:
        """Runs of the latest ``steps`` steps; ``align`` "down" or "up" moves to a window that is there."""
        sizes = self.window_sizes()
        if align == "down":
            steps = max([s for s in sizes if s <= steps], default=0)
        elif align == "up":
            steps = min([s for s in sizes if s >= steps], default=sizes[-1] if sizes else 0)
        if steps not in sizes:
            raise ValueError(f"no window of {steps} steps; there are {sizes}")
        newest = sorted(self.manifest.runs, key=lambda r: -r.last)
        return newest[: sizes.index(steps) + 1]


def bulk_each(spark: SparkSession, path: str, df: DataFrame, steps: int, kappas: list[int], policy: str = "make_room") -> dict[int, Warehouse]:
    """A new warehouse for every kappa, with steps 0..steps-1 of (step, value) in the layout of that kappa and step ``steps`` live.

    One job reads, sorts and writes the rows of all layouts, after a sample for the cuts.  A run that several
    layouts have is written once; the files lie in a folder that none of the warehouses owns, so no vacuum takes them.
    """
    df = df.where(F.col("step").between(0, steps)).select("step", "value")
    share = min(1.0, SAMPLE / estimate(df))
    sample = np.sort(np.array([r[0] for r in df.select("value").sample(share, 1).limit(8 * SAMPLE).collect()], np.int64))  # a bad estimate costs even tiles only
    layouts = {k: history(steps, k, policy)[0].parts() for k in kappas}
    spans = sorted({(p.first, p.last) for parts in layouts.values() for _, p in parts} | {(steps, steps)})
    each = len(sample) / share / (steps + 1)
    tiles = [max(1, math.ceil(each * (last - first + 1) / TILE_ROWS)) for first, last in spans]
    most = min(MOST_CUTS, max(tiles))
    cuts = np.unique(sample[len(sample) * np.arange(1, most) // most]).tolist()
    where, at = [], 0
    for run, ((first, last), n) in enumerate(zip(spans, tiles)):
        where += [(s, run, at, n) for s in range(first, last + 1)]
        at += n
    place = spark.createDataFrame(where, "step bigint, run int, at int, tiles int")  # a row a step and run
    placed = df.withColumn("cell", tile(cuts)).join(scratch.side(place, len(where), 24), "step")
    placed = placed.select("run", "value", F.expr(f"cast(at + cell * tiles div {len(cuts) + 1} as int)").alias("tile"))
    placed = placed.repartitionById(at, F.col("tile")).select("run", "value").sortWithinPartitions("run", "value")
    files = Warehouse(spark, f"{path}/all", kappas[0], policy)._store(placed)
    out = {}
    for k, parts in layouts.items():
        w = out[k] = Warehouse(spark, f"{path}/kappa-{k}", k, policy)
        m = Manifest(k, policy, w.manifest.version, len(spans))
        number = {span: run for run, span in enumerate(spans) if run in files}
        m.runs = [Run(number[p.first, p.last], level, p.first, p.last, files[number[p.first, p.last]]) for level, p in parts if (p.first, p.last) in number]
        if (steps, steps) in number:
            m.live = Run(number[steps, steps], -1, steps, steps, files[number[steps, steps]])
        w._commit(m)
    return out
