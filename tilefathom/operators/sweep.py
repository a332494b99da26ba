"""Ascending retrieval: take tiles in the order of their least possible score until the wanted rank is certain."""

from __future__ import annotations

import numpy as np

from ..functions.ranks import Phi, RankWindow, ppm, target_rank
from ..functions.scores import Score
from ..sources.tiles import TileTree
from .exact import Answer, select_ranks


def ordered_sweep(tt: TileTree, score: Score, phi: Phi, eps: Phi = 0, band: float = 1.0) -> Answer:
    """The quantile of one fraction, in bands: the first band holds tiles of at least band * rank points; the rank's score among them bounds the answer from above, so
    the last band holds just the tiles that begin at or below it. With a tolerance the sweep ends at the lowest rank allowed."""
    return ordered_sweep_batch(tt, score, [phi], eps, band)[0]


def ordered_sweep_batch(tt: TileTree, score: Score, phis: list[Phi], eps: Phi = 0, band: float = 1.0) -> list[Answer]:
    """One sweep to the largest rank serves all."""
    ks = [RankWindow.of(p, eps, tt.n).low for p in phis]
    f_lo, _ = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    order = np.argsort(f_lo, kind="stable")
    total = np.cumsum(tt.levels[0].cnt[order])
    opened = int(np.searchsorted(total, min(tt.n, max(ks) * band))) + 1
    while True:
        tiles = order[:opened]
        values = select_ranks(tt.scan_scored(tiles, score), ks)
        reach = int(np.searchsorted(f_lo[order], max(values), side="right"))
        if reach <= opened:
            break
        opened = reach
    return [Answer(ppm(p), target_rank(p, tt.n), tt.n, v) for p, v in zip(phis, values, strict=True)]
