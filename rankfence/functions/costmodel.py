"""Cost models of the sequential and the parallel method, in rows and in time on a two-level machine."""

from __future__ import annotations

from dataclasses import dataclass
from math import inf, log2


@dataclass(frozen=True)
class Machine:
    """Time of a local operation, of starting a message, and of sending a word; distance does not matter."""

    delta: float = 1.0
    tau: float = 1000.0
    mu: float = 4.0


def seq_cost(n: int, m: int, s: int, q: int) -> dict[str, float]:
    """Steps of each phase for one processor: read, select, merge, fences, and their sum."""
    runs = n / m
    phases = {"read": float(n), "select": n * log2(s) if s > 1 else 0.0, "merge": runs * s * log2(runs) if runs > 1 else 0.0, "fences": float(q)}
    return phases | {"total": sum(phases.values())}


def select_dominates(n: int, m: int, s: int, p: int = 1) -> bool:
    """Whether selection outweighs merging, so that all work is n log s (over p processors n / p log s)."""
    runs = n / (p * m)
    return m * log2(s) / s >= (log2(runs) if runs > 0 else 0)


def memory_rows(n: int, runs: int, s: int) -> float:
    """Rows held at once: all samples and one run."""
    return runs * s + n / runs


def _rounds(p: int) -> float:
    return (1 + log2(p)) * log2(p)


def bitonic_cost(machine: Machine, n: int, p: int, m: int, s: int) -> dict[str, float]:
    """Sampling, local and message parts of a run with the bitonic merge; rs is the list on each processor."""
    rs = n / (p * m) * s
    sampling = machine.delta * (n / p) * log2(s)
    local = machine.delta * rs * _rounds(p)
    messages = _rounds(p) * (machine.tau + machine.mu * rs)
    return {"sampling": sampling, "local": local, "messages": messages, "merge": local + messages, "total": sampling + local + messages}


def splitter_cost(machine: Machine, n: int, p: int, m: int, s: int, s_prime: int, beta: float = 1.5) -> dict[str, float]:
    """The same with the merge by splitters: s_prime candidates in all, buckets up to beta times the mean."""
    rs = n / (p * m) * s
    sampling = machine.delta * (n / p) * log2(s)
    local = machine.delta * (s_prime + (p - 1) * log2(max(rs, 2)) + beta * rs * log2(p))
    messages = _rounds(p) * (machine.tau + machine.mu * s_prime) + 2 * (machine.tau * p + machine.mu * beta * rs)
    return {"sampling": sampling, "local": local, "messages": messages, "merge": local + messages, "total": sampling + local + messages}


def total_cost(machine: Machine, n: float, p: int, m: int, s: int, merge: str) -> float:
    if merge == "bitonic":
        return bitonic_cost(machine, n, p, m, s)["total"]
    return splitter_cost(machine, n, p, m, s, p * p)["total"]


def efficiency(machine: Machine, n: float, p: int, m: int, s: int, merge: str) -> float:
    """Share of the processors' time that one processor's work takes."""
    return machine.delta * n * log2(s) / (p * total_cost(machine, n, p, m, s, merge))


def isoefficiency(machine: Machine, wanted: float, ps: list[int], merge: str, m: int = 131072, s: int = 1024) -> dict[int, float]:
    """Rows needed on p processors to keep the wanted efficiency, by bisection; infinite where no size reaches it."""
    out = {}
    for p in ps:
        low, high = float(p), float(p)
        while efficiency(machine, high, p, m, s, merge) < wanted and high < 1e18:
            high *= 2
        if high >= 1e18:
            out[p] = inf
            continue
        for _ in range(80):
            middle = (low + high) / 2
            low, high = (middle, high) if efficiency(machine, middle, p, m, s, merge) < wanted else (low, middle)
        out[p] = high
    return out


def merge_crossover(machine: Machine, p: int, sizes: list[int]) -> int | None:
    """Least list size on each processor, of those given, from which the merge by splitters is faster on p processors."""
    for size in sorted(sizes):
        bitonic = bitonic_cost(machine, size * p, p, 1, 1)
        if splitter_cost(machine, size * p, p, 1, 1, p * p)["merge"] < bitonic["merge"]:
            return size
    return None
