"""Sequential reference kernels (S2, P2k, P3k): small, for audits of the parallel plans."""

from __future__ import annotations

import numpy as np


def reservoir(n: int, size: int, rng: np.random.Generator) -> list[int]:
    """Positions that are in the sample after ``n`` rows."""
    sample = list(range(1, min(n, size) + 1))
    for pos in range(size + 1, n + 1):
        if rng.random() < size / pos:
            sample[rng.integers(size)] = pos
    return sample


def last_throws(slots: list[int]) -> dict[int, int]:
    """slot -> index of the last candidate thrown at it."""
    return {slot: i for i, slot in enumerate(slots, 1)}


def sorted_pairs(last: dict[int, int]) -> dict[int, int]:
    """Displaced slots stay; survivors are handed out in order."""
    return dict(zip(sorted(last), sorted(last.values()), strict=True))


def walk_back(n_cand: int, size: int, gaps) -> list[int]:
    """Survivors, ascending; ``gaps(k)`` draws. Ends at ``size`` survivors, or before index 1; an
    empty log has none."""
    found, i = [], n_cand
    while i >= 1:
        found.append(i)
        if len(found) == size:
            break
        i -= gaps(len(found)) + 1
    return found[::-1]


def replay_forward(n_cand: int, size: int, rng: np.random.Generator) -> list[int]:
    """Survivors, ascending, by two passes over one generator whose state is kept and restored."""
    state = rng.bit_generator.state

    def gap(k: int) -> int:
        return int(rng.geometric((size - k) / size)) - 1

    total = sum(gap(k) + 1 for k in range(size - 1, 0, -1))
    rng.bit_generator.state = state
    found, i = [], n_cand - total
    for k in range(size - 1, -1, -1):
        if i >= 1:
            found.append(i)
        i += gap(k) + 1 if k else 0
    return found


def stack_draws(n_cand: int, size: int, rng: np.random.Generator) -> list[int]:
    return walk_back(n_cand, size, lambda k: int(rng.geometric((size - k) / size)) - 1)
