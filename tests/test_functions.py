from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rankfence.functions.costmodel import Machine, bitonic_cost, isoefficiency, memory_rows, merge_crossover, select_dominates, seq_cost, splitter_cost
from rankfence.functions.planner import most_quantiles, plan
from rankfence.functions.ranks import Fraction, qtiles
from rankfence.functions.selection import SELECTORS, cut_ranks, select_kth, select_ranks
from rankfence.operators.merge import bitonic_schedule


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(-5, 5), min_size=1, max_size=80), st.integers(1, 20))
def test_selectors_agree_with_sorting(values, stride):
    data = np.array(values)
    for ranks in (cut_ranks(len(data), stride=stride), cut_ranks(len(data), samples_per_run=stride)):
        for selector in SELECTORS:
            assert select_ranks(data.copy(), ranks, selector).tolist() == np.sort(data)[ranks - 1].tolist()


@settings(max_examples=100, deadline=None)
@given(st.lists(st.floats(-10, 10), min_size=1, max_size=200), st.data())
def test_one_rank(values, data):
    k = data.draw(st.integers(1, len(values)))
    for strategy in ("worst_case", "random"):
        assert select_kth(np.array(values), k, strategy) == sorted(values)[k - 1]


def test_cut_ranks_end_with_the_run():
    assert cut_ranks(5, stride=2).tolist() == [2, 4, 5]
    assert cut_ranks(10, samples_per_run=3).tolist() == [4, 7, 10]
    assert cut_ranks(2, samples_per_run=7).tolist() == [1, 2]
    assert cut_ranks(0, stride=3).tolist() == []


def test_ranks_are_whole_and_clamped():
    assert Fraction(1, 3).rank(10) == 4
    assert Fraction(0, 10).rank(7) == 1 and Fraction(10, 10).rank(7) == 7
    assert [f.num for f in qtiles(4)] == [1, 2, 3]


def test_costs_follow_their_parameters():
    assert seq_cost(10**6, 10**5, 1000, 10)["select"] > seq_cost(10**6, 10**5, 250, 10)["select"]
    assert select_dominates(10**6, 10**5, 1000)
    assert memory_rows(10**6, 10, 1000) == 110000
    machine = Machine()
    few = bitonic_cost(machine, 2 * 1024, 2, 1, 1)["merge"] < splitter_cost(machine, 2 * 1024, 2, 1, 1, 4)["merge"]
    many = bitonic_cost(machine, 16 * 131072, 16, 1, 1)["merge"] > splitter_cost(machine, 16 * 131072, 16, 1, 1, 256)["merge"]
    assert few and many
    assert merge_crossover(machine, 16, [2**k for k in range(10, 18)]) is not None
    bitonic, splitters = (isoefficiency(machine, 0.8, [2, 16, 256], kind) for kind in ("bitonic", "splitters"))
    assert bitonic[2] < splitters[2] and bitonic[256] == float("inf") > splitters[256] > splitters[16]


def test_plan_fits_its_memory():
    p = plan(10**9, 10**7, 100, 0.0005)
    assert p.feasible and p.memory <= 10**7 and p.samples_per_run >= 200 and p.rows_apart <= 10**9 * 0.0005 + 1
    assert most_quantiles(10**9, 10**7) == 12500


def test_bitonic_schedule_sorts():
    rng = np.random.default_rng(0)
    for p in (1, 2, 4, 8, 16):
        rounds = bitonic_schedule(p)
        assert len(rounds) == (p.bit_length() - 1) * p.bit_length() // 2
        blocks = [np.sort(rng.integers(0, 30, 5)) for _ in range(p)]
        for stage, step in rounds:
            for low in range(p):
                high = low ^ (1 << step)
                if low < high:
                    both = np.sort(np.concatenate([blocks[low], blocks[high]]))
                    a, b = (low, high) if not (low >> stage) & 1 else (high, low)
                    blocks[a], blocks[b] = both[:5], both[5:]
        flat = np.concatenate(blocks).tolist()
        assert flat == sorted(flat)
    with pytest.raises(ValueError):
        bitonic_schedule(6)
