"""SQL and UDF surface: temp views of a tree, a table function of quantiles, scores as pandas and Arrow functions."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from .functions.ranks import Phi, target_rank
from .functions.scores import Score
from .operators.exact import answers
from .operators.prune import quantile
from .plans.frontier import feasible_window
from .sources.points import PointSet
from .sources.tiles import TileTree


def score_from_json(text: str) -> Score:
    """{"kind": "distance" | "linear" | "nearest" | "furthest", ...}: the score of a SQL caller."""
    spec = json.loads(text)
    kind = spec.pop("kind")
    make = {"distance": lambda: Score.distance(spec["q"], spec.get("metric", "l2")), "linear": lambda: Score.linear(spec["weights"]), "nearest": lambda: Score.nearest_site(spec["sites"], spec.get("metric", "l2")), "furthest": lambda: Score.furthest_site(spec["sites"], spec.get("metric", "l2"))}
    if kind not in make:
        raise ValueError(f"kind is one of {sorted(make)}")
    return make[kind]()


def register(tt: TileTree, name: str) -> None:
    """Views name_manifest and name_points."""
    tt.manifest().createOrReplaceTempView(f"{name}_manifest")
    tt.points(np.arange(len(tt.ids))).createOrReplaceTempView(f"{name}_points")


def sql_quantile(tt: TileTree, score_json: str, phis: list[Phi], method: str = "auto") -> DataFrame:
    return answers(tt.spark, [quantile(tt, score_from_json(score_json), p, method) for p in phis])


def pandas_distance(q: list[float]):
    """A user's score as a vectorised pandas function (values only: without bounds nothing prunes)."""

    @pandas_udf(T.DoubleType())
    def distance(x: pd.Series, y: pd.Series) -> pd.Series:
        return np.sqrt((x - q[0]) * (x - q[0]) + (y - q[1]) * (y - q[1]))

    return distance


def scored_by_arrow(ps: PointSet, score: Score) -> DataFrame:
    """(score) of all points through an Arrow map, with the numpy twin of the score."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.stack([c.to_numpy() for c in batch.columns], axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(score.of(x))], ["score"])

    return ps.df.select(*ps.dims).mapInArrow(run, "score double")


@udtf(returnType=T.StructType([T.StructField("phi_ppm", T.LongType()), T.StructField("low", T.DoubleType()), T.StructField("up", T.DoubleType())]))
class WindowCurve:
    """SQL table function: the feasible windows of some fractions from arrays of intervals and counts."""

    def eval(self, f_lo: list, f_hi: list, cnt: list, ppms: list):
        lo, hi, c = np.array(f_lo, float), np.array(f_hi, float), np.array(cnt)
        n = int(c.sum())
        for p in ppms:
            low, up = feasible_window(lo, hi, c, target_rank(p / 1_000_000, n))
            yield int(p), low, up


def register_functions(spark: SparkSession) -> None:
    spark.udtf.register("window_curve", WindowCurve)


def group_median(pdf: pd.DataFrame) -> pd.DataFrame:
    """For applyInPandas on small groups: the median score of a group by rank."""
    k = target_rank("0.5", len(pdf))
    return pd.DataFrame({"group": [pdf["group"].iloc[0]], "n": [len(pdf)], "value": [float(np.sort(pdf["value"].to_numpy())[k - 1])]})


@pandas_udf(T.DoubleType())
def median_rank(values: pd.Series) -> float:
    """Grouped aggregate: the median by rank."""
    return float(np.sort(values.to_numpy())[target_rank("0.5", len(values)) - 1])

