"""Rank search by straight lines on the (score, rank) curve: bracket, estimate, count, narrow."""

from __future__ import annotations

from dataclasses import dataclass, field
from math import inf, nextafter

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import functions as F

from ..functions.ranks import Phi, RankWindow, ppm, target_rank
from ..functions.scores import Score
from ..sources.tiles import TileTree
from .counting import counts_at_most, snap, straddling
from .exact import Answer, select_ranks

#: plain lines can creep towards a tie for ever; from this round on the bracket is halved
STAGNANT_ROUNDS = 120
RULES = ("none", "illinois", "bisect")


@dataclass
class Search:
    """The bracket (low, high] of one rank, with counts at both ends; advance() takes the count of the last estimate."""

    k: int
    low: float
    low_count: float
    high: float
    high_count: float
    rule: str = "none"
    rounds: int = 0
    _kept: int = 0
    _shrink: list[float] = field(default_factory=lambda: [1.0, 1.0])

    def estimate(self) -> float:
        """A score inside the bracket, on the line through its ends; the middle, if rounding leaves the bracket."""
        if self.rule == "bisect" or self.rounds >= STAGNANT_ROUNDS:
            guess = self.low + (self.high - self.low) / 2
        else:
            a, b = (self.low_count - self.k) * self._shrink[0], (self.high_count - self.k) * self._shrink[1]
            guess = self.low + (self.high - self.low) * (-a / (b - a)) if b > a else self.low
        middle = self.low + (self.high - self.low) / 2
        return guess if self.low < guess < self.high else middle

    def advance(self, lam: float, count: float) -> None:
        side = -1 if count < self.k else 1
        if count < self.k:
            self.low, self.low_count = lam, count
        else:
            self.high, self.high_count = lam, count
        self._shrink = [1.0, 1.0]
        if self.rule == "illinois" and side == self._kept:  # the same end moved twice: pull the other one in
            self._shrink[0 if side > 0 else 1] = 0.5
        self._kept = side
        self.rounds += 1

    @property
    def exhausted(self) -> bool:
        """No number lies between the ends."""
        middle = self.low + (self.high - self.low) / 2
        return not self.low < middle < self.high


def below(x: float) -> float:
    """The next number down: no point scores at most this, while one may score x itself."""
    return nextafter(x, -inf)


def rank_secant(tt: TileTree, score: Score, phi: Phi, accelerate: str = "illinois", eps: Phi = 0, finish_rows: int = 20_000, probes_per_round: int = 9, max_rounds: int = 200, progress: list | None = None) -> Answer:
    """The quantile of one fraction. A round counts up to `probes_per_round` values near the estimate in one job; once at most `finish_rows` points lie in the bracket they are
    selected from. With ties across the rank the bracket shrinks to one value, which is the answer. A tolerance ends the search at either end of the bracket.

    The scores of the tiles that the bracket reaches are kept on disk after the first round and thinned out whenever the bracket has lost three quarters of them, so a tile is read once
    or twice and not in each round. progress receives (round, tolerance reached, value, tiles in the bracket).
    """
    if accelerate not in RULES:
        raise ValueError(f"accelerate is one of {RULES}")
    k = target_rank(phi, tt.n)
    window = RankWindow.of(phi, eps, tt.n)
    low, high = tt.root_interval(score)
    search = Search(k, below(low), 0, high, tt.n, accelerate)
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    allowed = lambda count: count == k or (eps != 0 and window.low <= count <= window.high)
    kept, held = None, np.arange(len(f_lo))
    try:
        for turn in range(max_rounds):
            ends = [(search.high, search.high_count), (search.low, search.low_count)]
            if progress is not None:
                progress.append((turn, *min((abs(c - k) / tt.n, v) for v, c in ends), int(((f_hi > search.low) & (f_lo <= search.high)).sum())))
            done = next((v for v, count in ends if count and allowed(count)), search.high if search.exhausted else None)
            if done is not None:
                return Answer(ppm(phi), k, tt.n, snap(tt, score, done))
            if search.high_count - search.low_count <= finish_rows:
                break
            guess, width = search.estimate(), search.high - search.low
            steps = [s * width * 4.0**-j for j in range(1, probes_per_round) for s in (1, -1)]
            lams = sorted({guess} | {g for e in steps[: probes_per_round - 1] if search.low < (g := guess + e) < search.high})
            tiles = np.flatnonzero((f_hi > search.low) & (f_lo <= search.high))
            if turn and (kept is None or 4 * len(tiles) <= len(held)):
                fresh, held = tt.scan_scored(tiles, score, search.low, search.high).select("score").persist(StorageLevel.DISK_ONLY), tiles
                if kept is not None:
                    kept.unpersist()
                kept, floor, start = fresh, search.low, search.low_count
            if kept is None:
                found = counts_at_most(tt, score, lams)
            else:  # the kept scores are those above floor, which `start` points do not exceed
                row = kept.agg(*[F.count_if((F.col("score") > floor) & (F.col("score") <= lam)).alias(f"n{i}") for i, lam in enumerate(lams)]).first()
                found = [int(start) + row[f"n{i}"] for i in range(len(lams))]
            for lam, count in sorted(zip(lams, found, strict=True), key=lambda x: abs(x[0] - guess)):
                if search.low < lam < search.high:
                    search.advance(lam, count)
        return Answer(ppm(phi), k, tt.n, _finish(tt, score, search))
    finally:
        if kept is not None:
            kept.unpersist()


def _finish(tt: TileTree, score: Score, search: Search) -> float:
    """Select among the points of the bracket."""
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    some = ((f_hi > search.low) & (f_lo <= search.high)).nonzero()[0]
    scan = tt.scan_scored(some, score, high=search.high).filter(f"score > {search.low!r}D" if search.low_count else "true")
    return select_ranks(scan, [search.k - int(search.low_count)])[0]


def probes(tt: TileTree, score: Score, phi: Phi, accelerate: str = "none", max_rounds: int = 200) -> list[tuple[int, float, int, int]]:
    """(round, value, count, straddling tiles) of a plain run with one count a round."""
    k = target_rank(phi, tt.n)
    low, high = tt.root_interval(score)
    search, out = Search(k, below(low), 0, high, tt.n, accelerate), []
    while search.high_count != k and not search.exhausted and search.rounds < max_rounds:
        lam = search.estimate()
        count = counts_at_most(tt, score, [lam])[0]
        search.advance(lam, count)
        out.append((search.rounds, lam, count, len(straddling(tt, score, lam)[1])))
    return out
