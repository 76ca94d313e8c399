import math

import pytest

from fewpass.plans import model as m
from fewpass.plans.oblivious import lean_sort_2p, weave_sort_3p, weave_sort_7p


def test_published_numbers_at_the_example_setting():
    M, a = 10**8, 2.0
    assert abs(m.spread(M, a) - 75.68) < 0.01
    for plan, keys in {"mesh_sort": 1e12, "weave_sort_3p": 1e12, "lean_sort_2p": 1.149e11, "lean_sort_3p": 3.897e12, "weave_sort_7p": 1e16, "lean_sort_6p": 1.149e15, "mesh_square": 2.5e15, "column_sort_3p": 7.07e11, "column_sort_lean": 5.81e10, "subblock_column_sort": 8.55e12}.items():
        assert abs(m.capacity(plan, M, a) / keys - 1) < 2e-3, plan
    assert m.expected_passes("lean_sort_2p", M, a) - 2 == pytest.approx(3e-16, rel=0.5)
    assert m.expected_passes("lean_sort_3p", 100, 1.0) == pytest.approx(3.04) and m.expected_passes("lean_sort_3p", 100, 1.0, "strict") == pytest.approx(3.07)


def test_lower_bounds():
    M = 1e8
    assert m.pass_lower_bound(M**1.5, M, M**0.5) == pytest.approx(2) and m.pass_lower_bound(M**2, M, M**0.5) == pytest.approx(3)
    assert m.pass_lower_bound(M**1.5, M, M ** (1 / 3)) == pytest.approx(1.75)
    assert [round(m.pass_lower_bound(M**x, M, M**y, "finite"), 3) for x, y in ((1.5, 0.5), (2, 0.5), (1.5, 1 / 3))] == [1.543, 2.359, 1.427]


def test_strict_capacity_is_smaller():
    assert m.capacity("lean_sort_2p", 5184, 1.0, log_base="N") < m.capacity("lean_sort_2p", 5184, 1.0)


def test_rank_law():
    law = m.rank_pmf(60, 12, 25)
    low, high = m.rank_interval(60, 12, 25, 1.0)
    assert sum(law) == pytest.approx(1) and sum(p for k, p in enumerate(law, 1) if low <= k <= high) >= 1 - 60**-2.0
    assert m.shuffle_bound(15000, 625, 1.0) <= m.shuffle_bound(15000, 625, 1.0, "loose") + 15000 / 625


def test_radix_example():
    M = 2.0**16
    assert m.radix_passes(M**2, M, M**0.5, 4) == pytest.approx(3.5) and m.radix_passes(M**2, M, M**0.5, 4) <= 3.6
    assert m.radix_size_bound(M**2, M, M**0.5, 0.25, 3) <= M


def test_plans_report_passes_and_exchanges():
    mem = m.MemoryModel(625)
    assert (weave_sort_3p(15000, mem).passes, weave_sort_3p(15000, mem).exchanges) == (3, 4)
    assert (lean_sort_2p(9000, mem).passes, lean_sort_2p(9000, mem).exchanges) == (2, 3)
    assert weave_sort_7p(60000, m.MemoryModel(256)).passes == 7 and "rank by part" in weave_sort_3p(15000, mem).explain()


def test_memory_model_checks():
    assert m.MemoryModel(100).B == 10 and m.MemoryModel(100, 10, 2).C == 5 and m.MemoryModel(100).square() == 10
    for bad in ((2,), (100, 0), (100, 200)):
        with pytest.raises(ValueError):
            m.MemoryModel(*bad)
    with pytest.raises(ValueError):
        m.MemoryModel(99).square()
    with pytest.raises(ValueError):
        m.string_sort_cost(10, 100, 26, 5, m.MemoryModel(100))


def test_tilde_share():
    assert m.within_tilde([1.0, 2.0, 9.0], 1.0, 2.0, 1.0) == pytest.approx(2 / 3) and m.mesh_dirty_bound(24) == 12 and math.isclose(m.bucket_chance(0.5, 1e9), 1)
