"""Scores of points and intervals of boxes, as Spark columns and as numpy arrays from the same formula.

A score knows its value at a point and, for a box, an interval that holds the values of all points inside. Both come from one definition over an
`Ops` table, so Spark and numpy do the same operations in the same order. Rounding of + - * / sqrt is monotone, so if the bounds
clamp each axis first and then combine the axes as the value does, a rounded value never leaves its rounded interval; that is why no
pow and no reordered sums are used for the metrics that take part in exact tests.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce
from typing import Any

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Vec = Sequence[Any]


@dataclass(frozen=True)
class Ops:
    sqrt: Callable
    abs: Callable
    least: Callable
    greatest: Callable
    power: Callable
    const: Callable


def _column(x) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


SPARK = Ops(F.sqrt, F.abs, lambda *x: F.least(*map(_column, x)) if len(x) > 1 else x[0], lambda *x: F.greatest(*map(_column, x)) if len(x) > 1 else x[0], lambda x, p: F.pow(x, F.lit(p)), lambda x: F.lit(float(x)))
NUMPY = Ops(np.sqrt, np.abs, lambda *x: reduce(np.minimum, x), lambda *x: reduce(np.maximum, x), np.power, float)

METRICS = ("l1", "l2", "linf", "sq", "lp", "wl2")
#: more sites than this are held in one array expression instead of one term each
UNROLLED_SITES = 64


def _combine(ops: Ops, gaps: Vec, metric: str, p: float, weights: Vec | None) -> Any:
    """The distance of a vector of gaps; only their sizes matter."""
    if metric == "l1":
        return reduce(lambda a, b: a + b, [ops.abs(g) for g in gaps])
    if metric == "linf":
        return ops.greatest(*[ops.abs(g) for g in gaps])
    if metric == "lp":
        return ops.power(reduce(lambda a, b: a + b, [ops.power(ops.abs(g), p) for g in gaps]), 1 / p)
    squares = [g * g for g in gaps]
    if metric == "wl2":
        squares = [ops.const(w) * s for w, s in zip(weights, squares, strict=True)]
    total = reduce(lambda a, b: a + b, squares)
    return total if metric == "sq" else ops.sqrt(total)


class Score:
    """value(ops, x) and bounds(ops, lo, hi); `sources` is the number of points that the order depends on."""

    sources = 1

    def value(self, ops: Ops, x: Vec) -> Any:
        raise NotImplementedError

    def bounds(self, ops: Ops, lo: Vec, hi: Vec) -> tuple[Any, Any]:
        raise NotImplementedError

    def implied_box(self, high: float, data_lo: Vec, data_hi: Vec) -> list[tuple[float, float]] | None:
        """An interval on each axis that holds all points of the data box with score <= high; None if nothing is known."""
        return None

    # -- forms for the two engines

    def column(self, dims: Sequence[str | Column]) -> Column:
        return self.value(SPARK, [F.col(c) if isinstance(c, str) else c for c in dims])

    def bound_columns(self, lo: Sequence[Column], hi: Sequence[Column]) -> tuple[Column, Column]:
        return self.bounds(SPARK, lo, hi)

    def of(self, points: np.ndarray) -> np.ndarray:
        return np.asarray(self.value(NUMPY, list(points.T)), float) + np.zeros(len(points))

    def intervals(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        low, high = self.bounds(NUMPY, list(lo.T), list(hi.T))
        zero = np.zeros(len(lo))
        return np.asarray(low, float) + zero, np.asarray(high, float) + zero

    def predicate(self, dims: Sequence[str], high: float, data_lo: Vec, data_hi: Vec) -> Column:
        """A condition on plain coordinates that is true wherever the score is at most high: the Parquet reader can skip by it."""
        box = self.implied_box(high, data_lo, data_hi)
        terms = [F.col(c).between(a, b) for c, (a, b) in zip(dims, box or [], strict=False) if np.isfinite(a) and np.isfinite(b)]
        return reduce(lambda a, b: a & b, terms) if terms else F.lit(True)

    # -- families

    @staticmethod
    def distance(q: Sequence[float], metric: str = "l2", p: float = 3.0, weights: Sequence[float] | None = None) -> "Score":
        return SiteScore([q], "least", metric, p, weights)

    @staticmethod
    def nearest_site(sites: Sequence[Sequence[float]], metric: str = "l2", p: float = 3.0, weights: Sequence[float] | None = None) -> "Score":
        return SiteScore(sites, "least", metric, p, weights)

    @staticmethod
    def furthest_site(sites: Sequence[Sequence[float]], metric: str = "l2", p: float = 3.0, weights: Sequence[float] | None = None) -> "Score":
        return SiteScore(sites, "greatest", metric, p, weights)

    @staticmethod
    def linear(weights: Sequence[float] | None = None, d: int = 2) -> "Score":
        """Weighted sum; all weights 1 if none are given."""
        return LinearScore(tuple(float(w) for w in (weights if weights is not None else [1.0] * d)))

    @staticmethod
    def custom(value: Callable, bounds: Callable, sources: int = 1) -> "Score":
        """value(ops, x) and bounds(ops, lo, hi) by the user, over an Ops table."""
        return CustomScore(value, bounds, sources)


class SiteScore(Score):
    """Distance to one point, or to the nearest or furthest of several."""

    def __init__(self, sites: Sequence[Sequence[float]], pick: str, metric: str, p: float, weights: Sequence[float] | None):
        if metric not in METRICS:
            raise ValueError(f"metric must be one of {METRICS}")
        if metric == "wl2" and (weights is None or min(weights) < 0):
            raise ValueError("wl2 needs weights of 0 or more")
        if not len(sites):
            raise ValueError("no site")
        self.sites = [tuple(float(c) for c in s) for s in sites]
        self.pick, self.metric, self.p, self.weights = pick, metric, p, weights
        self.sources = len(self.sites)

    def _each(self, ops: Ops, gaps_of: Callable) -> Any:
        combine = lambda gaps: _combine(ops, gaps, self.metric, self.p, self.weights)
        pick = ops.least if self.pick == "least" else ops.greatest
        if ops is SPARK and len(self.sites) > UNROLLED_SITES:
            rows = F.array(*[F.array(*map(F.lit, s)) for s in self.sites])
            found = F.transform(rows, lambda s: combine(gaps_of([s[i] for i in range(len(self.sites[0]))])))
            return F.array_min(found) if self.pick == "least" else F.array_max(found)
        return pick(*[combine(gaps_of(s)) for s in self.sites])

    def value(self, ops: Ops, x: Vec) -> Any:
        return self._each(ops, lambda s: [a - b for a, b in zip(x, s, strict=True)])

    def bounds(self, ops: Ops, lo: Vec, hi: Vec) -> tuple[Any, Any]:
        zero = ops.const(0)
        near = lambda s: [ops.greatest(a - c, c - b, zero) for a, b, c in zip(lo, hi, s, strict=True)]
        far = lambda s: [ops.greatest(ops.abs(a - c), ops.abs(b - c)) for a, b, c in zip(lo, hi, s, strict=True)]
        return self._each(ops, near), self._each(ops, far)

    def implied_box(self, high: float, data_lo: Vec, data_hi: Vec) -> list[tuple[float, float]] | None:
        reach = np.sqrt(max(high, 0)) if self.metric == "sq" else max(high, 0)
        out = []
        for i in range(len(self.sites[0])):
            r = reach / np.sqrt(self.weights[i]) if self.metric == "wl2" and self.weights[i] else np.inf if self.metric == "wl2" else reach
            r = r * (1 + 1e-9) + 1e-300
            own = [s[i] for s in self.sites]
            # of the nearest site any may be meant; the furthest one bounds the distance to all
            a, b = (min(own), max(own)) if self.pick == "least" else (max(own), min(own))
            slack = 1e-9 * (abs(a) + abs(b) + r) if np.isfinite(r) else 0
            out.append((a - r - slack, b + r + slack))
        return out

    def nearest_index(self, dims: Sequence[str]) -> Column:
        """Number of the nearest site (ties: the first), from 0."""
        own = [_combine(SPARK, [F.col(c) - v for c, v in zip(dims, s, strict=True)], self.metric, self.p, self.weights) for s in self.sites]
        return (F.array_position(F.array(*own), F.array_min(F.array(*own))) - 1).cast("int")


class LinearScore(Score):
    sources = 0

    def __init__(self, weights: tuple[float, ...]):
        self.weights = weights

    def value(self, ops: Ops, x: Vec) -> Any:
        return reduce(lambda a, b: a + b, [ops.const(w) * c for w, c in zip(self.weights, x, strict=True)])

    def bounds(self, ops: Ops, lo: Vec, hi: Vec) -> tuple[Any, Any]:
        corner = lambda up: [b if (w >= 0) == up else a for w, a, b in zip(self.weights, lo, hi, strict=True)]
        return self.value(ops, corner(False)), self.value(ops, corner(True))

    def implied_box(self, high: float, data_lo: Vec, data_hi: Vec) -> list[tuple[float, float]] | None:
        least = [min(w * a, w * b) for w, a, b in zip(self.weights, data_lo, data_hi, strict=True)]
        out = []
        for i, w in enumerate(self.weights):
            if w == 0:
                out.append((-np.inf, np.inf))
                continue
            cut = (high - (sum(least) - least[i])) / w
            slack = 1e-9 * (abs(cut) + 1)
            out.append((data_lo[i], min(data_hi[i], cut + slack)) if w > 0 else (max(data_lo[i], cut - slack), data_hi[i]))
        return out


class CustomScore(Score):
    def __init__(self, value: Callable, bounds: Callable, sources: int):
        self._value, self._bounds, self.sources = value, bounds, sources

    def value(self, ops: Ops, x: Vec) -> Any:
        return self._value(ops, x)

    def bounds(self, ops: Ops, lo: Vec, hi: Vec) -> tuple[Any, Any]:
        return self._bounds(ops, lo, hi)


def product_score() -> Score:
    """x * y, which grows in both coordinates where they are 0 or more."""
    return Score.custom(lambda ops, x: x[0] * x[1], lambda ops, lo, hi: (lo[0] * lo[1], hi[0] * hi[1]), 0)
