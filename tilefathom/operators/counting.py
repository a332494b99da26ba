"""How many points score at most a value, on the tile hierarchy: whole subtrees below count without being read, only straddling tiles are scanned."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scores import Score
from ..sources.tiles import TileTree


def straddling(tt: TileTree, score: Score, lam: float) -> tuple[int, np.ndarray]:
    """(points of the tiles that lie below as a whole, tiles that straddle lam), descending from the root."""
    entries, below = np.array([0]), 0
    for depth in range(tt.height - 1, -1, -1):
        level = tt.levels[depth]
        f_lo, f_hi = score.intervals(level.lo[entries], level.hi[entries])
        below += int(level.cnt[entries[f_hi <= lam]].sum())
        entries = entries[(f_lo <= lam) & (f_hi > lam)]
        if depth:
            entries = np.concatenate([tt.children(depth, int(e)) for e in entries]) if len(entries) else np.zeros(0, int)
    return below, entries


def counts_at_most(tt: TileTree, score: Score, lams: list[float]) -> list[int]:
    """Counts for several values in one scan of the tiles that straddle any of them."""
    found = [straddling(tt, score, lam) for lam in lams]
    union = np.unique(np.concatenate([t for _, t in found]))
    if not len(union):
        return [below for below, _ in found]
    return counted_in(tt, score, tt.scan_scored(union, score, high=max(lams)), union, lams)


def counted_in(tt: TileTree, score: Score, scan: DataFrame, tiles: np.ndarray, lams: list[float]) -> list[int]:
    """Counts for several values from a scan of some tiles, which hold all that straddle any of them; tiles outside count whole where they lie below. One aggregation without a shuffle of rows."""
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    outside = np.ones(len(f_hi), bool)
    outside[tiles] = False
    row = scan.agg(*[F.count_if(F.col("score") <= lam).alias(f"n{i}") for i, lam in enumerate(lams)]).first()
    return [int(tt.levels[0].cnt[outside & (f_hi <= lam)].sum()) + row[f"n{i}"] for i, lam in enumerate(lams)]


def count_at_most(tt: TileTree, score: Score, lam: float) -> int:
    return counts_at_most(tt, score, [lam])[0]


def rank_of(tt: TileTree, score: Score, point: list[float]) -> tuple[float, int, int]:
    """(score, first rank, last rank) of a point: 1 + the number of points below, and the number at or below."""
    value = float(score.of(np.array([point], float))[0])
    strictly, at_most = counts_at_most(tt, score, [float(np.nextafter(value, -np.inf)), value])
    return value, strictly + 1, at_most


def snap(tt: TileTree, score: Score, lam: float) -> float:
    """The largest score at or below lam: that of an object, where lam may be any number between two."""
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    floor = f_lo[f_lo <= lam].max()  # the tile that begins here has a point at or above it, though not surely one at or below lam
    best = tt.scan_scored(np.flatnonzero((f_lo <= lam) & (f_hi >= floor)), score, high=lam).agg(F.max("score")).first()[0]
    if best is None or best < floor:
        reach = -np.inf if best is None else best
        best = tt.scan_scored(np.flatnonzero((f_lo <= lam) & (f_hi >= reach)), score, high=lam).agg(F.max("score")).first()[0]
    return float(best)
