"""Approximate one-pass quantiles of Spark itself, as comparators, and interpolated ones, which are exact."""

from __future__ import annotations

from math import ceil, floor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ranks import Phi, ppm, rational
from ..functions.scores import Score
from ..sources.points import PointSet
from .exact import select_ranks

KINDS = ("percentile_approx", "kll", "percentile")


def sketch_quantile(ps: PointSet, score: Score, phis: list[Phi], kind: str = "percentile_approx") -> DataFrame:
    """(phi_ppm, value) by a built-in sketch; "percentile" interpolates exactly, which is another definition than a rank. Spark's own percentile gathers all different values in one task, so the two ranks
    around each place are selected instead."""
    scored = ps.df.select(score.column(ps.dims).alias("score"))
    shares = [float(rational(p)) for p in phis]
    if kind == "percentile_approx":
        found = scored.agg(F.percentile_approx("score", shares, 10_000).alias("v"))
    elif kind == "percentile":
        places = [rational(p) * (ps.n - 1) for p in phis]
        values = select_ranks(scored, [f(x) + 1 for f in (floor, ceil) for x in places])
        below, above = values[: len(places)], values[len(places) :]
        rows = [(ppm(p), a + (b - a) * float(x - floor(x))) for p, x, a, b in zip(phis, places, below, above, strict=True)]
        return scored.sparkSession.createDataFrame(rows, "phi_ppm long, value double")
    elif kind == "kll":
        found = scored.agg(F.kll_sketch_agg_double("score").alias("s")).select(F.array(*[F.kll_sketch_get_quantile_double("s", F.lit(q)) for q in shares]).alias("v"))
    else:
        raise ValueError(f"kind is one of {KINDS}")
    return found.select(F.posexplode("v").alias("i", "value")).select(F.element_at(F.array(*[F.lit(ppm(p)).cast("long") for p in phis]), F.col("i") + 1).alias("phi_ppm"), "value")
