"""Two-sided rank pruning in waves: tiles are opened into small score histograms whose cells are new frontier entries; points stay on the executors."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import functions as F

from ..functions.ranks import Phi, RankWindow, ppm, rational, target_rank
from ..functions.scores import Score
from ..plans.frontier import feasible_window
from ..sources.tiles import TileTree
from .exact import Answer, select_ranks

#: when the window keeps more than this share of the tiles, a scan of everything is as good
FULL_SCAN_SHARE = 0.6
MOST_CELLS = 1_000_000
#: points that a last selection may scan: about what one task-wave of a small cluster reads
FINISH_SCAN = 4_000_000


@dataclass
class WaveReport:
    waves: int = 0
    tiles_opened: int = 0
    tiles_finished: int = 0
    tiles: int = 0
    windows: list[tuple[float, float]] = field(default_factory=list)
    progress: list[tuple[int, int, float, float]] = field(default_factory=list)  # (waves, tiles opened, tolerance that would end now, value)


def surviving_tiles(tt: TileTree, score: Score, k: int) -> tuple[np.ndarray, tuple[float, float]]:
    """Leaf tiles that meet the window of the leaf level, and the window."""
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    low, up = feasible_window(f_lo, f_hi, tt.levels[0].cnt, k)
    return np.flatnonzero((f_hi >= low) & (f_lo <= up)), (low, up)


def _select_in(tt: TileTree, score: Score, k: int, low: float, up: float, f_lo: np.ndarray, f_hi: np.ndarray) -> float:
    """The kth score, known to lie in [low, up]: tiles below count whole, those that meet the window are scanned."""
    if low == up:
        return low
    below = int(tt.levels[0].cnt[f_hi < low].sum())
    tiles = np.flatnonzero((f_hi >= low) & (f_lo <= up))
    # the scan's own points below the window take part, so no pass has to count them first
    return select_ranks(tt.scan_scored(tiles, score, high=up), [k - below])[0]


def window_quantile(tt: TileTree, score: Score, phi: Phi) -> Answer:
    """One prune of the leaf level, one scan of the survivors."""
    k = target_rank(phi, tt.n)
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    low, up = feasible_window(f_lo, f_hi, tt.levels[0].cnt, k)
    return Answer(ppm(phi), k, tt.n, _select_in(tt, score, k, low, up, f_lo, f_hi))


def rank_prune(tt: TileTree, score: Score, phi: Phi, sides: str = "both", eps: Phi = 0, share: float = 0.5, cells: int = 64, finish_rows: int = FINISH_SCAN, report: WaveReport | None = None) -> Answer:
    """The quantile of one fraction. Each wave recomputes the window from all entries, and opens the largest-count `share` of the unopened tiles that overlap the preferred end (low for
    phi <= 0.5 or one side, else high). It ends when the tiles in the window hold at most finish_rows points, which one selection then scans, or no tile in it is unopened.

    With a tolerance it ends at a point whose rank must be allowed; once a score is known at which any point would do, waves open one tile around it. sides="low" never uses the upper end
    to prune, only to finish. Entries outside the window are dropped at once, with their counts.
    """
    report = report if report is not None else WaveReport()
    k, leaf = target_rank(phi, tt.n), tt.levels[0]
    tolerance = RankWindow.of(phi, eps, tt.n) if eps else None
    tile_lo, tile_hi = score.intervals(leaf.lo, leaf.hi)
    own_lo, own_hi = tile_lo.copy(), tile_hi.copy()  # an opened tile is bounded by its own scores from then on
    report.tiles = len(leaf)
    f_lo, f_hi, cnt, tile = tile_lo.copy(), tile_hi.copy(), leaf.cnt.copy(), np.arange(len(leaf))
    unopened = np.ones(len(leaf), bool)
    passed = 0  # points of the entries dropped below
    while True:
        low, up = feasible_window(f_lo, f_hi, cnt, k - passed)
        report.windows.append((low, up))
        near, value = _settled(f_lo, f_hi, cnt, ~unopened, passed, (low, up), tolerance, k, tt.n, report)
        if value is not None:
            return Answer(ppm(phi), k, tt.n, value)
        stay = (f_hi >= low) & ((f_lo <= up) | (sides == "low"))
        passed += int(cnt[f_hi < low].sum())
        f_lo, f_hi, cnt, tile, unopened = (x[stay] for x in (f_lo, f_hi, cnt, tile, unopened))
        inside = f_lo <= up
        todo = np.flatnonzero(inside & unopened)
        if low == up or not len(todo) or (near is None and cnt[inside].sum() <= finish_rows):
            break
        if near is not None and len(around := todo[(f_lo[todo] <= near[1]) & (f_hi[todo] >= near[0])]):
            wave = around[np.argmax(cnt[around])][None]
        else:
            wanted = todo[(f_lo[todo] <= f_hi.min()) if sides == "low" or rational(phi) <= rational("0.5") else (f_hi[todo] >= f_lo.max())]
            wanted = wanted if len(wanted) else todo
            wave = wanted[np.argsort(-cnt[wanted], kind="stable")][: max(1, min(int(np.ceil(len(todo) * share)), MOST_CELLS // cells))]
        report.waves, report.tiles_opened = report.waves + 1, report.tiles_opened + len(wave)
        opened = tile[wave]
        new = _open(tt, score, opened, tile_lo, tile_hi, cells)
        own_lo[opened], own_hi[opened] = np.inf, -np.inf
        np.minimum.at(own_lo, new[3], new[0])
        np.maximum.at(own_hi, new[3], new[1])
        keep = np.ones(len(cnt), bool)
        keep[wave] = False
        f_lo, f_hi, cnt, tile = (np.concatenate([old[keep], fresh]) for old, fresh in zip((f_lo, f_hi, cnt, tile), new, strict=True))
        unopened = np.concatenate([unopened[keep], np.zeros(len(new[0]), bool)])
    report.tiles_finished = int(((own_hi >= low) & (own_lo <= up)).sum())
    return Answer(ppm(phi), k, tt.n, _select_in(tt, score, k, low, up, own_lo, own_hi))


def _open(tt: TileTree, score: Score, tiles: np.ndarray, tile_lo: np.ndarray, tile_hi: np.ndarray, cells: int) -> tuple[np.ndarray, ...]:
    """Entries (f_lo, f_hi, cnt, tile) of some tiles: score histograms of `cells` cells with tight ends, counted on the executors."""
    known = tt.spark.createDataFrame([(int(tt.ids[e]), int(e), float(tile_lo[e]), max(float(tile_hi[e] - tile_lo[e]), 1e-300)) for e in tiles], "tile_id long, entry long, t_lo double, t_width double")
    scan = tt.scan_scored(tiles, score).join(F.broadcast(known), "tile_id")
    cell = F.least(F.lit(cells - 1), F.floor((F.col("score") - F.col("t_lo")) / F.col("t_width") * cells))
    rows = scan.groupBy("entry", cell.alias("cell")).agg(F.min("score").alias("a"), F.max("score").alias("b"), F.count("*").alias("n")).select("a", "b", "n", "entry").toArrow()  # cells of the wave: MOST_CELLS at most
    return tuple(rows.column(i).to_numpy() for i in range(4))


def _settled(f_lo: np.ndarray, f_hi: np.ndarray, cnt: np.ndarray, opened: np.ndarray, passed: int, window: tuple[float, float], tolerance: RankWindow | None, k: int, n: int, report: WaveReport) -> tuple[tuple[float, float] | None, float | None]:
    """(range of scores at which any point would be allowed, the score of a point there): each None if not known. Notes the tolerance reached so far.

    A score v has a copy at an allowed rank if surely enough points are at or below it, and surely few enough below it. The ends of an opened entry are scores of points. Two sorts
    and running sums serve all ends; those outside the window are left out, as entries there may have been dropped.
    """
    ends = np.unique(np.concatenate([f_lo, f_hi]))
    ends = ends[(ends >= window[0]) & (ends <= window[1])]
    by_hi, by_lo = np.argsort(f_hi, kind="stable"), np.argsort(f_lo, kind="stable")
    upto = np.concatenate([[0], np.cumsum(cnt[by_hi])])[np.searchsorted(f_hi[by_hi], ends, side="right")] + passed
    under = np.concatenate([[0], np.cumsum(cnt[by_lo])])[np.searchsorted(f_lo[by_lo], ends, side="left")] + passed
    points = np.unique(np.concatenate([f_lo[opened], f_hi[opened]]))
    known = np.isin(ends, points)
    if known.any():
        error = np.maximum(np.maximum(under + 1 - k, k - upto), 0)[known]
        report.progress.append((report.waves, report.tiles_opened, float(error.min()) / n, float(ends[known][error.argmin()])))
    if tolerance is None:
        return None, None
    good = (upto >= tolerance.low) & (under + 1 <= tolerance.high)
    if (good & known).any():
        return None, float(ends[good & known][0])
    return ((float(ends[good][0]), float(ends[good][-1])), None) if good.any() else (None, None)


def quantile(tt: TileTree, score: Score, phi: Phi, method: str = "auto", **options) -> Answer:
    """method: auto, window, prune, prune_low, secant, sweep or select. auto prunes where the leaf window leaves out enough tiles, else scans everything."""
    from .secant import rank_secant
    from .sweep import ordered_sweep

    if method == "auto":
        tiles, _ = surviving_tiles(tt, score, target_rank(phi, tt.n))
        method = "prune" if len(tiles) <= FULL_SCAN_SHARE * len(tt.levels[0]) else "select"
    if method == "select":
        k = target_rank(phi, tt.n)
        return Answer(ppm(phi), k, tt.n, select_ranks(tt.scan_scored(np.arange(len(tt.ids)), score), [k])[0])
    run = {"window": window_quantile, "prune": rank_prune, "secant": rank_secant, "sweep": ordered_sweep}
    if method == "prune_low":
        return rank_prune(tt, score, phi, sides="low", **options)
    return run[method](tt, score, phi, **options)
