"""Merge schedules and cost models against worked numbers."""

from collections import Counter
from fractions import Fraction

import pytest

from rankstore.functions.budget import ErrorBudget, MemoryPlan, levels, picks, target_rank
from rankstore.plans.cost import BlockLedger, memory_words, merges_per_step, query_bound, update_accesses, worked_example
from rankstore.plans.layout import Layout, history


def spans(steps, kappa, policy):
    layout, _ = history(steps, kappa, policy, start=1)
    return [(p.first, p.last) for _, p in layout.parts()]


def test_evolution_of_thirteen_steps():
    assert spans(3, 2, "overflow") == [(1, 3)]
    assert spans(9, 2, "overflow") == [(1, 9)]
    assert spans(13, 2, "overflow") == [(1, 9), (10, 12), (13, 13)]
    assert spans(13, 2, "make_room") == [(1, 4), (5, 8), (9, 10), (11, 12), (13, 13)]


@pytest.mark.parametrize("kappa,want", [(7, {10_000: 86, 150_000: 13, 1_130_000: 1}), (9, {10_000: 89, 190_000: 10, 1_810_000: 1}), (10, {10_000: 91, 210_000: 9})])
def test_accesses_of_a_hundred_steps(kappa, want):
    assert Counter(update_accesses(100, kappa)) == want


def test_mean_accesses_by_kappa():
    means = [sum(update_accesses(100, k)) / 100_000 for k in range(2, 11)]
    assert means == [95.2, 64.0, 58.0, 44.0, 43.6, 39.4, 42.0, 46.0, 28.0]


def test_windows():
    assert history(100, 3)[0].windows() == [1, 4, 7, 10, 19, 46, 73, 100]
    assert history(100, 10)[0].windows() == [*range(1, 11), *range(20, 101, 10)]


@pytest.mark.parametrize("policy", ["make_room", "overflow"])
@pytest.mark.parametrize("kappa", [2, 3, 7, 10, 30])
def test_layout_invariants(policy, kappa):
    layout = Layout(kappa, policy)
    for t in range(1, 700):
        layout.append(t)
        assert all(len(level) <= kappa for level in layout.levels)
        parts = [p for _, p in layout.parts()]
        assert parts[0].first == 1 and parts[-1].last == t
        assert all(a.last + 1 == b.first for a, b in zip(parts, parts[1:]))
        assert len(parts) <= kappa * (levels(kappa, t) + 1)
    assert max(merges_per_step(699, kappa, policy)) <= levels(kappa, 699)


def test_single_policy_rewrites_everything():
    assert update_accesses(4, 2, "single", 10) == [10, 50, 70, 90]


def test_errors():
    for bad in (lambda: Layout(1), lambda: Layout(2, "none"), lambda: target_rank(0, 5), lambda: target_rank("1.5", 5), lambda: ErrorBudget.from_epsilon(0)):
        with pytest.raises(ValueError):
            bad()


def test_ranks_are_exact():
    assert target_rank("0.55", 100) == 55 and target_rank(0.07, 100) == 7 and target_rank(1, 9) == 9
    assert picks(100, Fraction(1, 4)) == [1, 25, 50, 75, 100]
    assert picks(3, Fraction(1, 4)) == [1, 1, 2, 3, 3]
    assert picks(0, Fraction(1, 4)) == []
    b = ErrorBudget.from_epsilon("0.5")
    assert (b.eps1, b.eps2, b.beta1, b.beta2) == (Fraction(1, 4), Fraction(1, 8), 5, 9)


def test_plans_and_ledger():
    p = MemoryPlan.from_words(4000, 10, 100, 10**6)
    assert p.partitions == 20 and p.beta1 == 50 and 0 < p.eps2 <= 1
    assert memory_words(Fraction(1, 20), 10, 100, 1000)["history"] == 20 * 2 * 41
    assert query_bound(10**6, Fraction(1, 20), 10, 100, 2**20, 1000) > 0
    cached, plain = BlockLedger(block_bytes=80, cache=True), BlockLedger(block_bytes=80, cache=False)
    for ledger in (cached, plain):
        for z in (500, 510, 505):
            ledger.search(1, 1, 1000, z)
    assert cached.reads < plain.reads
    assert worked_example()["blocks_a_day"] == 10**8


def test_groups_are_loaded_and_appended_together(spark):
    from fractions import Fraction

    from rankstore.sources import scratch
    from rankstore.sources.grouped import GroupedWarehouse

    rows = [(k, s, (s * 37 + i * 101 + len(k)) % 1000) for k in ("a", "b/c", "d") for s in range(9) for i in range(20) if not (k == "d" and s in (2, 8))]
    df = spark.createDataFrame([*rows, (None, 1, 5)], "k string, step bigint, value bigint")
    path = scratch.fresh(spark, "groups")
    g = GroupedWarehouse(spark, path, "k", 2).bulk(df, 5, eps1=Fraction(1, 4))
    for step in (5, 6, 7, 8):
        assert g.append(df.where(f"step = {step}").select("k", "value"), step, eps1=Fraction(1, 4)) == 3
    assert g.append(df.where("step = 8").select("k", "value"), 8) == 0
    again = GroupedWarehouse(spark, path, "k", 2)
    single = {}
    for k, w in again.groups.items():
        got = sorted((r.value for r in w.scan(w.manifest.runs).collect()))
        assert got == sorted(v for x, _, v in rows if x == k)
        single[k] = [(r.first, r.last) for r in w.manifest.runs]
        for r, s in zip(w.manifest.runs, w.summaries(Fraction(1, 4))):
            own = sorted(v for x, t, v in rows if x == k and r.first <= t <= r.last)
            assert [own[i - 1] for i in s.rank] == s.value.tolist() and r.rows == len(own)
    assert set(single) == {"a", "b/c", "d"} and single["a"] == single["b/c"]
