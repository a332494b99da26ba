"""Quantiles from a flat table of boxes and counts: no points, no hierarchy. The answer is a score with bounds of its rank."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ranks import Phi, ppm, target_rank
from ..functions.scores import Score
from ..plans.frontier import running_total
from ..sources.points import PointSet
from ..sources.tiles import TileTree, grid_cell, sort_tile_codes
from .exact import with_ranks


def cells_of(df: DataFrame, dims: Sequence[str], g: int, *also: str) -> DataFrame:
    """(cell, cnt, lo0, hi0, ...) of a grid with tight boxes; `also` are further grouping columns."""
    return df.groupBy(*also, grid_cell(dims, g).alias("cell")).agg(F.count("*").alias("cnt"), *[f(c).alias(f"{s}{i}") for i, c in enumerate(dims) for s, f in (("lo", F.min), ("hi", F.max))])


def build_histogram(ps: PointSet, cells: int, kind: str = "grid") -> DataFrame:
    """kind: grid (cells an axis), or equidepth (about cells in all, of near equal counts)."""
    if kind == "grid":
        return cells_of(ps.df, ps.dims, cells)
    coded = sort_tile_codes(ps.df, ps.dims, cells).withColumnRenamed("code", "cell")
    return coded.groupBy("cell").agg(F.count("*").alias("cnt"), *[f(c).alias(f"{s}{i}") for i, c in enumerate(ps.dims) for s, f in (("lo", F.min), ("hi", F.max))])


def equidepth_cells(ps: PointSet, g: int) -> DataFrame:
    """A two-dimensional histogram of g slabs of near equal counts, each cut into g cells of near equal counts, by exact ranks (ties by key): two sorts by range, no group in one task."""
    own = [ps.key, *ps.dims[:2]]
    slabs = with_ranks(ps.df.select(*own), [], [ps.dims[0], ps.key]).withColumn("slab", F.expr(f"(rank - 1) * {g}L div {ps.n}L")).drop("rank")
    sizes = slabs.groupBy("slab").agg(F.count("*").alias("m"))
    cells = with_ranks(slabs, ["slab"], [ps.dims[1], ps.key]).join(F.broadcast(sizes), "slab").withColumn("cell", F.expr(f"slab * {g}L + (rank - 1) * {g}L div m"))
    return cells.groupBy("cell").agg(F.count("*").alias("cnt"), *[f(c).alias(f"{s}{i}") for i, c in enumerate(ps.dims[:2]) for s, f in (("lo", F.min), ("hi", F.max))])


def tile_histogram(tt: TileTree) -> DataFrame:
    leaf = tt.levels[0]
    rows = [(i, int(c), *[float(x) for pair in zip(lo, hi, strict=True) for x in pair]) for i, (c, lo, hi) in enumerate(zip(leaf.cnt, leaf.lo.tolist(), leaf.hi.tolist(), strict=True))]
    return tt.spark.createDataFrame(rows, "cell long, cnt long, " + ", ".join(f"{s}{i} double" for i in range(len(tt.dims)) for s in ("lo", "hi")))


def score_intervals(cells: DataFrame, score: Score, d: int) -> DataFrame:
    """(cell, f_lo, f_hi, cnt) of a histogram under a score."""
    low, high = score.bound_columns([F.col(f"lo{i}") for i in range(d)], [F.col(f"hi{i}") for i in range(d)])
    return cells.select("cell", low.alias("f_lo"), high.alias("f_hi"), "cnt")


def edge_ranks(intervals: DataFrame) -> DataFrame:
    """(edge, lo_rank, hi_rank): at each interval end, how many points are surely, and at most, at or below it. Sums are made before the running totals, so equal ends are one row."""
    ends = intervals.select(F.explode(F.array(F.struct(F.col("f_hi").alias("edge"), F.col("cnt").alias("sure"), F.lit(0).cast("long").alias("likely")), F.struct(F.col("f_lo").alias("edge"), F.lit(0).cast("long").alias("sure"), F.col("cnt").alias("likely")))).alias("e")).select("e.*")
    per_edge = ends.groupBy("edge").agg(F.sum("sure").alias("sure"), F.sum("likely").alias("likely"))
    both = running_total(running_total(per_edge, ["edge"], "sure", "lo_rank"), ["edge"], "likely", "hi_rank")
    return both.select("edge", "lo_rank", "hi_rank")


def histogram_quantiles(intervals: DataFrame, phis: list[Phi], n: int) -> DataFrame:
    """(phi_ppm, value, eps): the end whose worst rank error is least (the smaller end on a tie), and that error as a share of n."""
    wanted = F.explode(F.array(*[F.struct(F.lit(ppm(p)).cast("long").alias("phi_ppm"), F.lit(target_rank(p, n)).cast("long").alias("k")) for p in phis]))
    error = F.greatest(F.col("k") - F.col("lo_rank"), F.col("hi_rank") - F.col("k"))
    scored = edge_ranks(intervals).withColumn("w", wanted).select("*", "w.*").withColumn("error", error)
    best = scored.groupBy("phi_ppm").agg(F.min(F.struct("error", "edge")).alias("b"))
    return best.select("phi_ppm", F.col("b.edge").alias("value"), (F.col("b.error") / n).alias("eps"))


def merged(histograms: Sequence[DataFrame], d: int) -> DataFrame:
    """One histogram of several over the same cells: counts add up, boxes are united."""
    rows = reduce(lambda a, b: a.unionByName(b), histograms)
    return rows.groupBy("cell").agg(F.sum("cnt").alias("cnt"), *[f(f"{s}{i}").alias(f"{s}{i}") for i in range(d) for s, f in (("lo", F.min), ("hi", F.max))])
