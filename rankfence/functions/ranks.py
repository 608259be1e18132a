"""Fractions and ranks in whole numbers."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True, order=True)
class Fraction:
    """num / den of the rows."""

    num: int
    den: int

    def rank(self, n: int) -> int:
        """The wanted element's rank: num * n / den rounded up, kept within 1 and n."""
        return min(max((self.num * n + self.den - 1) // self.den, 1), n)


def qtiles(q: int, last: bool = False) -> list[Fraction]:
    """1/q to (q-1)/q, and q/q if `last`."""
    return [Fraction(i, q) for i in range(1, q + int(last))]
