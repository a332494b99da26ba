"""Several fractions at once: one window for each, one scan of the tiles that meet any of them; summaries made of quantiles; quantiles by group."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.ranks import Phi, ppm, rational, target_rank
from ..functions.scores import Score
from ..plans.frontier import feasible_window
from ..sources.points import PointSet
from ..sources.tiles import TileTree
from .counting import counts_at_most, snap
from .exact import Answer, select_ranks, with_ranks
from .prune import FINISH_SCAN, quantile
from .secant import Search, below


def window_batch(tt: TileTree, score: Score, phis: list[Phi]) -> list[Answer]:
    """Windows of all fractions from one leaf level; tiles that meet any are scanned once, and all ranks are selected in the same passes."""
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    cnt = tt.levels[0].cnt
    ks = [target_rank(p, tt.n) for p in phis]
    windows = [feasible_window(f_lo, f_hi, cnt, k) for k in ks]
    meets = np.zeros(len(cnt), bool)
    for low, up in windows:
        meets |= (f_hi >= low) & (f_lo <= up)
    # a tile that meets no window lies wholly below or above each answer: only those below shift its rank
    shift = [int(cnt[~meets & (f_hi < low)].sum()) for low, _ in windows]
    scan = tt.scan_scored(np.flatnonzero(meets), score)
    values = select_ranks(scan, sorted({k - s for k, s in zip(ks, shift, strict=True)}))
    by_rank = dict(zip(sorted({k - s for k, s in zip(ks, shift, strict=True)}), values, strict=True))
    return [Answer(ppm(p), k, tt.n, by_rank[k - s]) for p, k, s in zip(phis, ks, shift, strict=True)]


def naive_batch(tt: TileTree, score: Score, phis: list[Phi], method: str = "window") -> list[Answer]:
    """One query for each fraction: the baseline."""
    return [quantile(tt, score, p, method) for p in phis]


def secant_batch(tt: TileTree, score: Score, phis: list[Phi], accelerate: str = "illinois", max_rounds: int = 200) -> list[Answer]:
    """Rank search for all fractions, in rounds: a round counts the estimates of all open ranks in one job, and every count narrows every bracket."""
    low, high = tt.root_interval(score)
    known: dict[float, int] = {below(low): 0, high: tt.n}
    ks = {p: target_rank(p, tt.n) for p in phis}
    settled: dict[int, float] = {}
    for turn in range(max_rounds):
        asked = set()
        for k in sorted(set(ks.values()) - set(settled)):
            a = max((v, c) for v, c in known.items() if c < k)
            b = min((v, c) for v, c in known.items() if c >= k)
            search = Search(k, *a, *b, accelerate if turn % 3 else "bisect")
            if b[1] == k or search.exhausted:
                settled[k] = snap(tt, score, b[0])
            else:
                asked.add(search.estimate())
        if not asked:
            break
        lams = sorted(asked)
        known |= dict(zip(lams, counts_at_most(tt, score, lams), strict=True))
    for k in set(ks.values()) - set(settled):
        settled[k] = quantile(tt, score, next(p for p in phis if ks[p] == k), "window").value
    return [Answer(ppm(p), k, tt.n, settled[k]) for p, k in ks.items()]


def prune_batch(tt: TileTree, score: Score, phis: list[Phi], share: float = 0.5, cells: int = 64, finish_rows: int = FINISH_SCAN) -> list[Answer]:
    """Waves for all fractions on one table of entries. An entry above one window is merely kept for the next fraction, and no tile is opened twice."""
    from .prune import MOST_CELLS, _open, _select_in

    leaf = tt.levels[0]
    tile_lo, tile_hi = score.intervals(leaf.lo, leaf.hi)
    f_lo, f_hi, cnt, tile = tile_lo.copy(), tile_hi.copy(), leaf.cnt.copy(), np.arange(len(leaf))
    unopened = np.ones(len(leaf), bool)
    ks = [target_rank(p, tt.n) for p in phis]
    while True:
        wanted = np.zeros(len(cnt), bool)
        for k in ks:
            low, up = feasible_window(f_lo, f_hi, cnt, k)
            inside = (f_hi >= low) & (f_lo <= up)
            if low != up and cnt[inside].sum() > finish_rows:
                wanted |= inside & unopened
        todo = np.flatnonzero(wanted)
        if not len(todo):
            break
        wave = todo[np.argsort(-cnt[todo], kind="stable")][: max(1, min(int(np.ceil(len(todo) * share)), MOST_CELLS // cells))]
        new = _open(tt, score, tile[wave], tile_lo, tile_hi, cells)
        keep = np.ones(len(cnt), bool)
        keep[wave] = False
        f_lo, f_hi, cnt, tile = (np.concatenate([old[keep], fresh]) for old, fresh in zip((f_lo, f_hi, cnt, tile), new, strict=True))
        unopened = np.concatenate([unopened[keep], np.zeros(len(new[0]), bool)])
    own_lo, own_hi = np.full(len(leaf), np.inf), np.full(len(leaf), -np.inf)
    np.minimum.at(own_lo, tile, f_lo)
    np.maximum.at(own_hi, tile, f_hi)
    return [Answer(ppm(p), k, tt.n, _select_in(tt, score, k, *feasible_window(f_lo, f_hi, cnt, k), own_lo, own_hi)) for p, k in zip(phis, ks, strict=True)]


def score_histogram(tt: TileTree, score: Score, buckets: int) -> DataFrame:
    """(bucket, lo, hi, cnt): an equi-depth summary of the scores, its ends the quantiles of i / buckets; lo belongs to the bucket before, but for the first."""
    phis = [rational(i) / buckets for i in range(buckets + 1)]
    found = window_batch(tt, score, phis)
    rows = [(i, a.value, b.value, b.k - (a.k if i else 0)) for i, (a, b) in enumerate(zip(found[:-1], found[1:], strict=True))]
    return tt.spark.createDataFrame(rows, "bucket int, lo double, hi double, cnt long")


def selectivity(histogram: DataFrame, lams: list[float]) -> DataFrame:
    """(lambda, share): estimated share of the points that score at most each value, linear inside a bucket."""
    part = F.when(F.col("lambda") >= F.col("hi"), F.col("cnt")).when(F.col("lambda") < F.col("lo"), 0.0).otherwise(F.col("cnt") * (F.col("lambda") - F.col("lo")) / (F.col("hi") - F.col("lo")))
    return histogram.withColumn("lambda", F.explode(F.array(*[F.lit(float(x)) for x in lams]))).groupBy("lambda").agg((F.sum(part) / F.sum("cnt")).alias("share"))


def grouped_quantile(ps: PointSet, score: Score, phi: Phi, by: str) -> DataFrame:
    """(group, n, value) of each group. Ranks come from sorted range partitions, so a group of any size is spread."""
    ranked = with_ranks(ps.df.select(F.col(by).alias("group"), score.column(ps.dims).alias("value")), ["group"], ["value"])
    sizes = ranked.groupBy("group").agg(F.count("*").alias("n"))
    p = rational(phi)
    k = F.greatest(F.lit(1), F.expr(f"(n * {p.numerator}L + {p.denominator - 1}L) div {p.denominator}L"))
    return ranked.join(sizes, "group").filter(F.col("rank") == k).select("group", "n", "value")


def grouped_by_window(ps: PointSet, score: Score, phi: Phi, by: str) -> DataFrame:
    """The same by a window for each group: one task a group, for small groups only (a baseline)."""
    w = W.partitionBy("group")
    p = rational(phi)
    rows = ps.df.select(F.col(by).alias("group"), score.column(ps.dims).alias("value")).withColumn("n", F.count("*").over(w)).withColumn("rank", F.row_number().over(w.orderBy("value")))
    return rows.filter(F.col("rank") == F.greatest(F.lit(1), F.expr(f"(n * {p.numerator}L + {p.denominator - 1}L) div {p.denominator}L"))).select("group", "n", "value")
