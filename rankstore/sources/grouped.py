"""A warehouse for every group, such as every endpoint whose latency is watched; all groups are written together."""

from __future__ import annotations

import math
from fractions import Fraction
from urllib.parse import quote, unquote

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.layout import history
from . import scratch
from .warehouse import Manifest, Run, Warehouse, estimate

#: Each group has a manifest, which the driver writes; with more groups, count quantiles by group instead.
MOST_GROUPS = 10_000


class GroupedWarehouse:
    """One :class:`Warehouse` a value of ``key``.  Data and summaries of all groups share a folder; a load, and each merge, is one job for all groups."""

    def __init__(self, spark: SparkSession, path: str, key: str, kappa: int = 10, policy: str = "make_room"):
        self.spark, self.path, self.key, self.kappa, self.policy = spark, path.rstrip("/"), key, kappa, policy
        self.all = Warehouse(spark, f"{self.path}/all", kappa, policy)
        self.groups: dict[str, Warehouse] = {unquote(n): self._open(unquote(n)) for n in scratch.names(spark, f"{self.path}/groups")}

    def _open(self, name: str) -> Warehouse:
        w = Warehouse(self.spark, f"{self.path}/groups/{quote(name, safe='')}", self.kappa, self.policy)
        w.home = self.all.path
        return w

    def _names(self, df: DataFrame) -> list[str]:
        names = sorted(r[0] for r in df.select(F.col(self.key).cast("string")).where(F.col(self.key).isNotNull()).distinct().limit(MOST_GROUPS + 1).collect())
        if len(names) > MOST_GROUPS:
            raise ValueError(f"more than {MOST_GROUPS} groups; count quantiles by group instead")
        return names

    def _numbered(self, df: DataFrame, names: list[str]) -> DataFrame:
        table = self.spark.createDataFrame(list(zip(names, range(len(names)))) or [("", -1)], "__name string, __g int")
        return df.join(scratch.side(table, len(names), 64), F.col(self.key).cast("string") == F.col("__name"))

    def _next(self) -> int:
        return max((w.manifest.next_id for w in self.groups.values()), default=0)

    def bulk(self, df: DataFrame, steps: int, eps1: Fraction | None = None, eps2: Fraction | None = None) -> GroupedWarehouse:
        """Load (key, step, value) in one job; a step of ``steps`` or later is each group's live one.  Rows without a key are left out."""
        names = self._names(df)
        layout, _ = history(steps, self.kappa, self.policy)
        parts = layout.parts()
        many = len(parts) + 1
        where = [(s, i) for i, (_, p) in enumerate(parts) for s in range(p.first, p.last + 1)] + [(steps, len(parts))]
        place = self.spark.createDataFrame(where, "step bigint, __i int")
        base = self._next()
        placed = self._numbered(df, names).join(scratch.side(place, len(where), 16), "step").select((F.lit(base) + F.col("__g") * many + F.col("__i")).cast("int").alias("run"), "value")
        files = self.all._write(placed, estimate(df))
        runs, live = [], []
        for g, name in enumerate(names):
            w = self.groups[name] = self._open(name)
            m = Manifest(self.kappa, self.policy, w.manifest.version, base + len(names) * many)
            for i, (level, p) in enumerate(parts):
                if (k := base + g * many + i) in files:
                    m.runs.append(Run(k, level, p.first, p.last, files[k]))
            if (k := base + g * many + len(parts)) in files:
                m.live = Run(k, -1, steps, steps, files[k])
                live.append(m.live)
            runs += m.runs
            w._commit(m)
        self._share(runs, eps1)
        self._share(live, eps2)
        return self

    def _share(self, runs: list[Run], eps: Fraction | None) -> None:
        """Summaries of runs of all groups, cut in one job."""
        if eps is None or not runs:
            return
        self.all.summaries(eps, runs)
        for w in self.groups.values():
            w._summaries = self.all._summaries

    def append(self, values: DataFrame, step: int, token: str | None = None, eps1: Fraction | None = None, rows: int | None = None) -> int:
        """Add the batch (key, value) of a step to every group, and merge all groups alike; the number of groups that changed.

        Groups that took the token before are left alone, so a repeated append after a crash finishes the rest.
        A group without rows in the step only merges.
        """
        token = f"step-{step}" if token is None else token
        names = sorted({*self._names(values), *self.groups})
        for name in names:
            self.groups.setdefault(name, self._open(name))
        todo = [n for n in names if token not in self.groups[n].manifest.applied]
        if not todo:
            return 0
        base, at = self._next(), {n: i for i, n in enumerate(todo)}
        batch = self._numbered(values, todo).select((F.lit(base) + F.col("__g")).cast("int").alias("run"), F.col("value").cast("bigint").alias("value")).where("value is not null")
        files = self.all._write(batch, estimate(values) if rows is None else rows)
        used, fresh = base + len(todo), []
        manifests = {n: Manifest.load(self.groups[n].manifest.dump()) for n in todo}
        held = {n: {(r.first, r.last): r for r in m.runs} for n, m in manifests.items()}
        for n, i in at.items():
            if base + i in files:
                held[n][step, step] = Run(base + i, 0, step, step, files[base + i])
        first = min([step, *(r.first for m in manifests.values() for r in m.runs)])
        layout, _ = history(step - first, self.kappa, self.policy, first)
        for op in layout.append(step):
            moves = []
            for n, i in at.items():
                inputs = [held[n].pop((p.first, p.last)) for p in op.inputs if (p.first, p.last) in held[n]]
                moves += [(f.key, used + i, r, f) for r in inputs for f in r.files]
            if moves:
                table = self.spark.createDataFrame([(k, new) for k, new, _, _ in moves], "file string, run int")
                runs = [r for _, _, r, _ in moves]
                rows_in = sum(f.rows for *_, f in moves)
                got = self.all._raw([f for *_, f in moves]).join(scratch.side(table, len(moves), 64), "file").select("run", "value")
                merged = self.all._write(got, rows_in, self.all._cuts(runs, math.ceil(rows_in / self.all.rows_per_file)))
                for n, i in at.items():
                    if used + i in merged:
                        held[n][op.output.first, op.output.last] = Run(used + i, op.to_level, op.output.first, op.output.last, merged[used + i])
            used += len(todo)
        for n, m in manifests.items():
            m.runs = [held[n][k] for k in sorted(held[n])]
            m.live, m.next_id, m.applied = None, used, [*m.applied, token]
            self.groups[n]._commit(m)
            fresh += m.runs
        self._share(fresh, eps1)
        return len(todo)
