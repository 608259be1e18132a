"""Selection of several ranks from one in-memory run, and of one rank, by four strategies that give the same elements."""

from __future__ import annotations

import numpy as np

SELECTORS = ("bisect", "worst_case", "random", "sort")


def cut_ranks(size: int, samples_per_run: int | None = None, stride: int | None = None) -> np.ndarray:
    """Ranks (from 1) of the sample points of a run; the last is always the run's end.

    With a stride every stride-th rank is a point and the tail is a point of less weight; with a number of
    points they lie at the rounded-up multiples of size / points.
    """
    if size <= 0:
        return np.zeros(0, dtype=np.int64)
    if stride is not None:
        ranks = np.arange(stride, size + 1, stride, dtype=np.int64)
        return ranks if len(ranks) and ranks[-1] == size else np.append(ranks, size)
    points = min(int(samples_per_run), size)
    return -(-np.arange(1, points + 1, dtype=np.int64) * size // points)


def _median_of_groups(values: np.ndarray) -> object:
    """A pivot with a guaranteed share of the elements on both sides: the median of the medians of fives."""
    while len(values) > 5:
        full = len(values) // 5 * 5
        values = np.sort(values[:full].reshape(-1, 5), axis=1)[:, 2]
    return np.sort(values)[len(values) // 2]


def select_kth(values: np.ndarray, k: int, strategy: str = "worst_case", seed: int = 0) -> object:
    """The k-th smallest element (from 1); `worst_case` is linear at worst, `random` in expectation."""
    if not 1 <= k <= len(values):
        raise ValueError("rank outside the data")
    random = np.random.default_rng(seed)
    while True:
        if len(values) <= 32:
            return np.sort(values)[k - 1]
        pivot = _median_of_groups(values) if strategy == "worst_case" else values[random.integers(len(values))]
        below = values[values < pivot]
        equal = int((values == pivot).sum())
        if k <= len(below):
            values = below
        elif k <= len(below) + equal:
            return pivot
        else:
            k -= len(below) + equal
            values = values[values > pivot]


def _split(values: np.ndarray, ranks: np.ndarray, base: int, strategy: str, random: np.random.Generator, out: list) -> None:
    """Find the middle rank, then those on either side of it in what lies there."""
    if not len(ranks):
        return
    middle = len(ranks) // 2
    k = int(ranks[middle]) - base
    if strategy == "bisect":
        values = np.partition(values, k - 1)
        found, left, right = values[k - 1], values[: k - 1], values[k:]
    else:
        found = select_kth(values, k, strategy, int(random.integers(1 << 31)))
        less, more = values[values < found], values[values > found]
        same = len(values) - len(less) - len(more)
        # Copies of the found element fill both sides up to their sizes.
        left = np.concatenate([less, np.full(k - 1 - len(less), found, dtype=values.dtype)])
        right = np.concatenate([np.full(same - (k - len(less)), found, dtype=values.dtype), more])
    _split(left, ranks[:middle], base, strategy, random, out)
    out.append(found)
    _split(right, ranks[middle + 1 :], base + k, strategy, random, out)


def select_ranks(values: np.ndarray, ranks: np.ndarray, selector: str = "bisect", seed: int = 0) -> np.ndarray:
    """The elements at ascending ranks of an unsorted run."""
    if selector not in SELECTORS:
        raise ValueError(f"unknown selector {selector}")
    if selector == "sort" or values.dtype == object:
        return np.sort(values)[ranks - 1]
    out: list = []
    _split(values, ranks, 0, selector, np.random.default_rng(seed), out)
    return np.array(out, dtype=values.dtype)
