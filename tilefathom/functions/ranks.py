"""Exact rank arithmetic: fractions are rationals, never floats, so 0.07 of 100 is rank 7."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import ceil, floor

Phi = float | str | int | Fraction


def rational(x: Phi) -> Fraction:
    """A float is taken by its shortest decimal form."""
    value = x if isinstance(x, Fraction) else Fraction(str(x))
    return value


def target_rank(phi: Phi, n: int) -> int:
    """The rank asked for: the least whole number at or above phi * n, 1 at least."""
    p = rational(phi)
    if not 0 <= p <= 1:
        raise ValueError(f"phi must lie in [0, 1], got {phi}")
    if n < 1:
        raise ValueError("no points")
    return max(1, ceil(p * n))


def ppm(phi: Phi) -> int:
    """phi in millionths, for results."""
    return int(rational(phi) * 1_000_000)


@dataclass(frozen=True)
class RankWindow:
    """Ranks that answer a query with tolerance: all of [low, high]."""

    low: int
    high: int

    @classmethod
    def of(cls, phi: Phi, eps: Phi, n: int) -> "RankWindow":
        p, e = rational(phi), rational(eps)
        k = target_rank(phi, n)
        return cls(min(k, max(1, ceil((p - e) * n))), max(k, min(n, floor((p + e) * n))))

    def holds(self, rank_lo: int, rank_hi: int) -> bool:
        """Does a value whose copies have the ranks rank_lo to rank_hi answer?"""
        return rank_lo <= self.high and rank_hi >= self.low
