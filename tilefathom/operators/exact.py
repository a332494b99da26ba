"""Exact selection on a scored DataFrame: the definition as ranks, and selection by narrowing, without a global sort."""

from __future__ import annotations

from dataclasses import dataclass
from typing import NamedTuple

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.ranks import Phi, ppm, target_rank
from ..functions.scores import Score
from ..sources.points import PointSet
from ..sources.tables import work_path

#: rows that a last step may bring to the driver
FINISH_ROWS = 20_000
#: approximate quantiles of a selection's first pass
GRID = 256


class Answer(NamedTuple):
    phi_ppm: int
    k: int
    n: int
    value: float


RESULT = "phi_ppm long, k long, n long, value double"


def answers(spark, rows: list[Answer], **constants: str) -> DataFrame:
    """Results as a table, with constant columns in front."""
    df = spark.createDataFrame([tuple(r) for r in rows], RESULT)
    return df.select(*[F.lit(v).alias(k) for k, v in constants.items()], *df.columns)


def with_ranks(df: DataFrame, keys: list[str], order: list[str], out: str = "rank") -> DataFrame:
    """df with each row's place in its group, from 1: sorted range partitions, and the rows of the group in the partitions before.

    A group of any size is spread over partitions, and so are rows that tie: the last sort key is a row number. The sorted rows are written once, as both uses must see the same partitions.
    """
    spark = df.sparkSession
    path = work_path(spark, "ranked")
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = [*order, "__tie"]
    df.withColumn("__tie", F.monotonically_increasing_id()).repartitionByRange(n, *keys, *order).sortWithinPartitions(*keys, *order).drop("__tie").withColumn("__at", F.monotonically_increasing_id()).withColumn("__part", F.shiftright("__at", 33)).write.parquet(path)
    rows = spark.read.parquet(path)
    ends = rows.groupBy("__part", *keys).agg(F.min("__at").alias("__first"), F.count("*").alias("__n"))
    # one row for each group and partition that holds it: groups + partitions rows in all
    before = ends.withColumn("__shift", F.coalesce(F.sum("__n").over(W.partitionBy(*(keys or [F.lit(0)])).orderBy("__part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)) - F.col("__first")).drop("__n", "__first")
    return rows.join(before, ["__part", *keys]).withColumn(out, F.col("__at") + F.col("__shift") + 1).drop("__at", "__part", "__shift")


def brute_force(ps: PointSet, score: Score, phis: list[Phi]) -> DataFrame:
    """The definition: order all points by score, take the rows of the wanted ranks."""
    ks = [(ppm(p), target_rank(p, ps.n)) for p in phis]
    ranked = with_ranks(ps.df.select(score.column(ps.dims).alias("value")), [], ["value"])
    wanted = F.broadcast(ps.df.sparkSession.createDataFrame(ks, "phi_ppm long, k long"))
    return ranked.join(wanted, F.col("rank") == F.col("k")).select("phi_ppm", "k", F.lit(ps.n).cast("long").alias("n"), "value")


@dataclass(frozen=True)
class _Span:
    """Values in (low, high]; low None: from the least. rows: about how many there are."""

    low: float | None
    high: float
    rows: float

    def holds(self, x: Column) -> Column:
        return x <= F.lit(self.high) if self.low is None else (x > F.lit(self.low)) & (x <= F.lit(self.high))


def _narrowed(span: _Span, grid: list[float], rank: int, rows: int, margin: float) -> _Span:
    """The part of a span around one of its ranks, between two of its approximate quantiles. The lower end is strictly below the quantile there, so a value with many copies stays inside as a whole."""
    at, slack = rank / rows * GRID, margin * GRID
    first, last = max(0, int(at - slack)), min(GRID, int(at + slack) + 1)
    low = max((v for v in grid if v < grid[first]), default=span.low)
    return _Span(low, span.high if last == GRID else grid[last], rows * (last - first + 1) / GRID)


def select_ranks(scored: DataFrame, ks: list[int], column: str = "score", finish_rows: int = FINISH_ROWS) -> list[float]:
    """The ks-th smallest values, in two passes, or three where the rows are very many.

    The first pass counts and takes GRID approximate quantiles, which give each rank a span of values around it. While spans hold more than finish_rows rows, a pass counts the rows below each and
    takes quantiles inside. The last pass counts the rows between the spans, and each value inside them: copies are counted before the shuffle, so ties of any number are one row. A span that turns
    out not to hold its rank is widened.
    """
    x = F.col(column)
    shares = [i / GRID for i in range(GRID + 1)]
    row = scored.agg(F.count(x).alias("n"), F.max(x).alias("top"), F.percentile_approx(x, shares, 10_000).alias("grid")).first()
    n = row["n"]
    if any(not 1 <= k <= n for k in ks):
        raise ValueError(f"ranks {ks} of {n} rows")
    whole = _Span(None, row["top"], n)
    found: dict[int, float] = {}
    margin = 0.0005
    while len(found) < len(set(ks)):
        spans = {k: _narrowed(whole, row["grid"], k, n, margin) for k in set(ks) - set(found)}
        while sum(s.rows for s in set(spans.values())) > finish_rows:
            own = list(set(spans.values()))
            parts = scored.agg(*[f.alias(f"{t}{i}") for i, s in enumerate(own) for t, f in (("below", F.lit(0) if s.low is None else F.count_if(x <= F.lit(s.low))), ("rows", F.count_if(s.holds(x))), ("grid", F.percentile_approx(F.when(s.holds(x), x), shares, 10_000)))]).first()
            tight = {}
            for k, s in spans.items():
                i = own.index(s)
                rank, rows = k - parts[f"below{i}"], parts[f"rows{i}"]
                # a span of one value can't be narrowed, nor need it be
                new = _narrowed(s, parts[f"grid{i}"], rank, rows, margin) if 1 <= rank <= rows else s
                tight[k] = new if new.rows < s.rows and (new.low, new.high) != (s.low, s.high) else _Span(s.low, s.high, 0)
            spans = tight
        found |= _ranks_in_spans(scored, x, spans)
        margin = min(1.0, margin * 8)
    return [found[k] for k in ks]


def _ranks_in_spans(scored: DataFrame, x: Column, spans: dict[int, _Span]) -> dict[int, float]:
    """The value at each rank that lies in its span: one pass over all rows."""
    edges = sorted({(s.low if s.low is not None else -np.inf, s.high) for s in spans.values()})
    united: list[list[float]] = []
    for a, b in edges:
        if united and a <= united[-1][1]:
            united[-1][1] = max(b, united[-1][1])
        else:
            united.append([a, b])
    place = None  # even: between spans, odd: inside one
    for i, (a, b) in enumerate(united):
        place = F.when(x <= F.lit(a), 2 * i) if place is None else place.when(x <= F.lit(a), 2 * i)
        place = place.when(x <= F.lit(b), 2 * i + 1)
    rows = scored.filter(x.isNotNull()).select(place.otherwise(2 * len(united)).alias("place"), x.alias("x"))
    counted = rows.groupBy("place", F.when(F.col("place") % 2 == 1, F.col("x")).alias("x")).agg(F.count("*").alias("n"))
    got = counted.toArrow().sort_by([("place", "ascending"), ("x", "ascending")])  # one row a value inside the spans: about finish_rows at most
    if not got.num_rows:
        return {}
    values, total = got.column("x").to_numpy(zero_copy_only=False).astype(float), np.cumsum(got.column("n").to_numpy())
    out = {}
    for k in spans:
        v = values[np.searchsorted(total, k)]
        if not np.isnan(v):
            out[k] = float(v)
    return out


def select_quantiles(ps: PointSet, score: Score, phis: list[Phi], finish_rows: int = FINISH_ROWS) -> list[Answer]:
    """Quantiles by a scan of all points: the fallback where tiles don't prune."""
    ks = [target_rank(p, ps.n) for p in phis]
    values = select_ranks(ps.df.select(score.column(ps.dims).alias("score")), ks, finish_rows=finish_rows)
    return [Answer(ppm(p), k, ps.n, v) for p, k, v in zip(phis, ks, values, strict=True)]


def rank_interval(scored: DataFrame, value: float, column: str = "score") -> tuple[int, int]:
    """(first, last) rank of the copies of a value; if it isn't among them, last is first - 1."""
    row = scored.agg(F.count_if(F.col(column) < value).alias("a"), F.count_if(F.col(column) <= value).alias("b")).first()
    return row["a"] + 1, row["b"]
