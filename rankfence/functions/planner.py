"""Run size and sample size from a memory bound and a wanted error."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil, isqrt


@dataclass(frozen=True)
class Plan:
    """n rows in `runs` runs of `run_rows`, `samples_per_run` kept of each; rows_apart bounds the rows between a fence and the truth."""

    n: int
    runs: int
    run_rows: int
    samples_per_run: int
    memory: int
    rows_apart: int
    feasible: bool


def most_quantiles(n: int, memory_rows: int) -> int:
    """Quantiles that the memory allows: samples are at most memory**2 / 4n, and twice the quantiles."""
    return memory_rows * memory_rows // (8 * n)


def plan(n: int, memory_rows: int, q: int, error: float) -> Plan:
    """The least samples per run that serve q quantiles within `error` (a share of the rows), and the best number of runs.

    All samples and one run must fit the memory together; the sum is least with sqrt(n / samples) runs.
    """
    s = max(2 * q, ceil(1 / error))
    runs = max(1, isqrt(max(n // s, 1)))
    run_rows = -(-n // runs)
    s = min(s, run_rows)
    memory = runs * s + run_rows
    return Plan(n, runs, run_rows, s, memory, -(-n // s), memory <= memory_rows)
