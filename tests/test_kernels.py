"""The worked example, the closed forms and the sequential kernels."""

import math

import numpy as np
import pytest

from sample_upkeep.plans import kernels
from sample_upkeep.plans.precompute import choose_plan, scan_block, skip_block, split_picks

SLOTS = [2, 3, 1, 5, 2, 5, 3, 3, 1, 2, 1]


def test_golden_trace():
    last = kernels.last_throws(SLOTS)
    assert last == {1: 11, 2: 10, 3: 8, 5: 6}
    assert kernels.sorted_pairs(last) == {1: 6, 2: 8, 3: 10, 5: 11}
    gaps = {1: 0, 2: 1, 3: 1, 4: 5}
    assert kernels.walk_back(11, 5, gaps.__getitem__) == [6, 8, 10, 11]


def test_example_expectations():
    displaced = 1 - (1 - 1 / 5) ** 11
    assert displaced == pytest.approx(0.9141, abs=1e-4)
    assert 5 * displaced == pytest.approx(4.5705, abs=1e-4)


@pytest.mark.parametrize("n,size,survivors", [(0, 5, 0), (1, 5, 1), (7, 1, 1), (1, 1, 1)])
def test_edges(n, size, survivors):
    rng = np.random.default_rng(1)
    assert len(kernels.stack_draws(n, size, rng)) == survivors
    assert len(kernels.replay_forward(n, size, rng)) == survivors


@pytest.mark.parametrize("kernel", [kernels.stack_draws, kernels.replay_forward])
def test_survival_law(kernel):
    """Candidate i survives with probability (1 - 1/M) ^ (c - i)."""
    rng, runs = np.random.default_rng(5), 6000
    hits = np.zeros(12)
    for _ in range(runs):
        hits[kernel(11, 5, rng)] += 1
    expected = np.array([0.8 ** (11 - i) for i in range(1, 12)])
    assert np.abs(hits[1:] / runs - expected).max() < 0.03


def test_reservoir_is_uniform():
    rng, runs = np.random.default_rng(2), 4000
    hits = np.zeros(21)
    for _ in range(runs):
        hits[kernels.reservoir(20, 5, rng)] += 1
    assert np.abs(hits[1:] / runs - 0.25).max() < 0.035


@pytest.mark.parametrize("walk", [scan_block, skip_block])
def test_slot_walks(walk):
    rng, hits = np.random.default_rng(3), np.zeros(11)
    for _ in range(3000):
        taken = walk(1, 10, 4, rng)
        assert len(set(taken)) == 4 and taken == sorted(taken) and 1 <= taken[0] and taken[-1] <= 10
        hits[taken] += 1
    assert np.abs(hits[1:] / 3000 - 0.4).max() < 0.04
    assert walk(1, 10, 0, rng) == [] and walk(1, 3, 3, rng) == [1, 2, 3]


def test_split_adds_up():
    shares = split_picks(400, [300, 300, 400], 7)
    assert sum(shares) == 400 and all(0 <= s <= n for s, n in zip(shares, [300, 300, 400], strict=True))


def test_policy():
    assert choose_plan(3000, 1_000_000) == "stack" and choose_plan(5000, 1_000_000) == "nomem"
    assert choose_plan(0, 1) == "stack" and math.isfinite(len(choose_plan(10**12, 10**8)))
