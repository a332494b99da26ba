"""All queries of the engine, and the same as SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import sqlsurface, workloads
from .functions.ranks import Phi, RankWindow, ppm, target_rank
from .functions.scores import Score, product_score
from .operators import batch, sketch
from .operators import histogram as H
from .operators.asof import as_of
from .operators.counting import counts_at_most, rank_of, snap
from .operators.exact import Answer, answers, brute_force, rank_interval, select_quantiles, select_ranks, with_ranks
from .operators.metered import Walk, rank_error
from .operators.prune import WaveReport, quantile, rank_prune, surviving_tiles
from .operators.secant import probes, rank_secant
from .plans import frontier as FR
from .plans.meter import CostReport
from .plans.sparkmeter import measure
from .sources import datasets as D
from .sources.points import PointSet
from .sources.tables import read_text, stream_files, table, work_path, write_text
from .sources.tiles import Pages, TileTree, bound_slack, build_tiles, check_bounds, check_tree, grid_levels
from .streaming import histograms as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}

SITES = [(0.25, 0.25), (0.75, 0.25), (0.25, 0.75), (0.75, 0.75)]
#: more sites than are unrolled to single terms
MANY_SITES = [(i * 37 % 100 / 100, i * 61 % 100 / 100) for i in range(100)]
PHIS: list[Phi] = ["0.01", "0.25", "0.5", "0.9", "1"]
METHODS = ("sweep", "secant", "prune", "prune_low", "window", "select", "brute")


def query(name: str, oracle: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if oracle:
            ORACLE[name] = oracle
        return fn

    return add


def _distance_sql(q, axes=("c0", "c1")) -> str:
    return "sqrt(" + " + ".join(f"({a} - {x}) * ({a} - {x})" for a, x in zip(axes, q, strict=True)) + ")"


def _sites_sql(pick: str, sites=SITES) -> str:
    return f"{pick}({', '.join(_distance_sql(s) for s in sites)})"


#: score by name: (make, SQL)
SCORES: dict[str, tuple[Callable[[], Score], str]] = {
    "dist": (lambda: Score.distance((0.5, 0.5)), _distance_sql((0.5, 0.5))),
    "linear_pos": (lambda: Score.linear((1, 1)), "1.0::DOUBLE * c0 + 1.0::DOUBLE * c1"),
    "linear_neg": (lambda: Score.linear((1, -2)), "1.0::DOUBLE * c0 + (-2.0)::DOUBLE * c1"),
    "sum4": (lambda: Score.linear(d=4), "1.0::DOUBLE * c0 + 1.0::DOUBLE * c1 + 1.0::DOUBLE * c2 + 1.0::DOUBLE * c3"),
    "nearest4": (lambda: Score.nearest_site(SITES), _sites_sql("least")),
    "furthest4": (lambda: Score.furthest_site(SITES), _sites_sql("greatest")),
    "l1": (lambda: Score.distance((0.5, 0.5), "l1"), "abs(c0 - 0.5) + abs(c1 - 0.5)"),
    "linf": (lambda: Score.distance((0.5, 0.5), "linf"), "greatest(abs(c0 - 0.5), abs(c1 - 0.5))"),
    "sqdist": (lambda: Score.distance((0.5, 0.5), "sq"), "(c0 - 0.5) * (c0 - 0.5) + (c1 - 0.5) * (c1 - 0.5)"),
    "weighted": (lambda: Score.distance((0.5, 0.5), "wl2", weights=(2.0, 0.5)), "sqrt(2.0::DOUBLE * ((c0 - 0.5) * (c0 - 0.5)) + 0.5::DOUBLE * ((c1 - 0.5) * (c1 - 0.5)))"),
    "custom": (product_score, "c0 * c1"),
    "sites100": (lambda: Score.nearest_site(MANY_SITES), _sites_sql("least", MANY_SITES)),
    "axis": (lambda: Score.linear((1, 0)), "1.0::DOUBLE * c0 + 0.0::DOUBLE * c1"),
}


def ranked_sql(set_name: str, score_sql: str, ppms: list[int], source: str | None = None, label: str | None = None) -> str:
    source = source or D.normalised_sql(set_name)
    wanted = ", ".join(f"({p})" for p in ppms)
    return (
        f"SELECT '{label or set_name}' AS set_name, w.phi_ppm::BIGINT AS phi_ppm, r.rn::BIGINT AS k, r.n::BIGINT AS n, r.value AS value FROM (SELECT {score_sql} AS value, row_number() OVER (ORDER BY {score_sql}) AS rn, "
        f"count(*) OVER () AS n FROM ({source}) AS p) AS r JOIN (VALUES {wanted}) AS w(phi_ppm) ON r.rn = greatest(1, (w.phi_ppm::BIGINT * r.n + 999999) // 1000000)"
    )


def answer_all(spark: SparkSession, sf_dir: str, set_name: str, score: Score, method: str, phis: list[Phi]) -> DataFrame:
    ps = D.point_set(spark, sf_dir, set_name)
    if method == "brute":
        return brute_force(ps, score, phis).select(F.lit(set_name).alias("set_name"), "*")
    if method == "select":
        return answers(spark, select_quantiles(ps, score, phis), set_name=set_name)
    tt = D.tile_tree(spark, sf_dir, set_name)
    return answers(spark, [quantile(tt, score, p, method) for p in phis], set_name=set_name)


def _quantiles(name: str, score_name: str, method: str, sets: list[str], phis: list[Phi]) -> None:
    make, sql = SCORES[score_name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        parts = [answer_all(spark, sf_dir, s, make(), method, phis) for s in sets]
        out = parts[0]
        for x in parts[1:]:
            out = out.unionByName(x)
        return out

    query(name, " UNION ALL ".join(ranked_sql(s, sql, [ppm(p) for p in phis]) for s in sets))(run)


for _m in METHODS:
    _quantiles(f"{_m}__dist", "dist", _m, ["orders2", "events2"], PHIS)
    _quantiles(f"{_m}__linear_neg", "linear_neg", _m, ["orders2"], ["0.25", "0.9"])
    _quantiles(f"{_m}__nearest4", "nearest4", _m, ["events2"], ["0.5"])
    _quantiles(f"{_m}__ties", "axis", _m, ["part2"], ["0.07", "0.5"])
for _m in ("window", "prune", "brute"):
    _quantiles(f"{_m}__dist_lineitem", "dist", _m, ["lineitem2", "lineitem2t"], ["0.5", "0.9"])
    _quantiles(f"{_m}__linear_pos", "linear_pos", _m, ["orders2"], ["0.5"])
    _quantiles(f"{_m}__sum", "sum4", _m, ["lineitem4"], ["0.5"])
    _quantiles(f"{_m}__furthest4", "furthest4", _m, ["lineitem2"], ["0.5"])
for _s in ("l1", "linf", "sqdist", "weighted", "custom"):
    _quantiles(f"prune__{_s}", _s, "prune", ["orders2"], ["0.25", "0.5"])
for _m in ("sweep", "secant", "prune_low"):
    _quantiles(f"{_m}__furthest4", "furthest4", _m, ["orders2"], ["0.5"])
    _quantiles(f"{_m}__linear_pos", "linear_pos", _m, ["orders2"], ["0.5"])
    _quantiles(f"{_m}__sum", "sum4", _m, ["lineitem4"], ["0.5"])
    for _s in ("l1", "weighted", "custom"):
        _quantiles(f"{_m}__{_s}", _s, _m, ["orders2"], ["0.25"])
for _m in ("window", "prune"):
    _quantiles(f"{_m}__sites100", "sites100", _m, ["orders2"], ["0.5"])
_quantiles("auto__dist", "dist", "auto", ["orders2"], ["0.5"])
_quantiles("prune__customer_signs", "linear_neg", "prune", ["customer2"], ["0.25", "0.5"])
_quantiles("phi_zero", "dist", "window", ["supplier2"], [0])
_quantiles("phi_one", "dist", "secant", ["supplier2"], [1])
_quantiles("phi_fraction", "dist", "sweep", ["supplier2"], ["0.07"])


# -- counting and ranks


@query("count_at_most", " UNION ALL ".join(f"SELECT '{s}' AS set_name, {x}::DOUBLE AS lambda, count(*) FILTER ({SCORES['dist'][1]} <= {x})::BIGINT AS cnt FROM ({D.normalised_sql(s)}) AS p" for s in ("orders2", "events2", "lineitem2") for x in (0.1, 0.3, 0.5)))
def _(spark, sf_dir):
    rows = []
    for s in ("orders2", "events2", "lineitem2"):
        lams = [0.1, 0.3, 0.5]
        rows += [(s, x, c) for x, c in zip(lams, counts_at_most(D.tile_tree(spark, sf_dir, s), SCORES["dist"][0](), lams), strict=True)]
    return spark.createDataFrame(rows, "set_name string, lambda double, cnt long")


_F = f"(SELECT key, {SCORES['dist'][1]} AS f FROM ({D.normalised_sql('orders2')}) AS p)"


@query("rank_of_point", f"SELECT a.key::BIGINT AS key, a.f AS value, (SELECT count(*) FROM {_F} AS b WHERE b.f < a.f)::BIGINT + 1 AS rank_lo, (SELECT count(*) FROM {_F} AS b WHERE b.f <= a.f)::BIGINT AS rank_hi FROM {_F} AS a WHERE a.key = 749")
def _(spark, sf_dir):
    ps, tt = D.point_set(spark, sf_dir, "orders2"), D.tile_tree(spark, sf_dir, "orders2")
    point = ps.df.filter("key = 749").select(*ps.dims).first()
    return spark.createDataFrame([(749, *rank_of(tt, SCORES["dist"][0](), list(point)))], "key long, value double, rank_lo long, rank_hi long")


# -- manifests and pruning as tables, on a grid that SQL can make too

_G = 16
_CELL = f"floor(least(c0 * {_G}, {_G - 1}.0)) * {_G} + floor(least(c1 * {_G}, {_G - 1}.0))"
_GRID = f"SELECT ({_CELL})::BIGINT AS cell, count(*)::BIGINT AS cnt, min(c0) AS lo0, max(c0) AS hi0, min(c1) AS lo1, max(c1) AS hi1 FROM ({D.normalised_sql('orders2')}) AS p GROUP BY 1"
_NEAR = "greatest(lo{i} - 0.5, 0.5 - hi{i}, 0.0::DOUBLE)"
_FAR = "greatest(abs(lo{i} - 0.5), abs(hi{i} - 0.5))"
_norm = lambda t: "sqrt(" + " + ".join(f"{t.format(i=i)} * {t.format(i=i)}" for i in (0, 1)) + ")"
_INTERVALS = f"SELECT cell, {_norm(_NEAR)} AS f_lo, {_norm(_FAR)} AS f_hi, cnt FROM ({_GRID}) AS g"


def _cells(spark, sf_dir) -> DataFrame:
    return H.build_histogram(D.point_set(spark, sf_dir, "orders2"), _G)


def _intervals(spark, sf_dir) -> DataFrame:
    return H.score_intervals(_cells(spark, sf_dir), SCORES["dist"][0](), 2)


@query("grid_manifest", _GRID)
def _(spark, sf_dir):
    return _cells(spark, sf_dir).select("cell", "cnt", "lo0", "hi0", "lo1", "hi1")


def _levels_sql() -> str:
    parts, g, level = [], _G, 0
    while g >= 1:
        s = _G // g
        parts.append(f"SELECT {level}::INTEGER AS level, (floor(floor(cell / {_G}) / {s}))::BIGINT AS g0, (floor((cell % {_G}) / {s}))::BIGINT AS g1, sum(cnt)::BIGINT AS cnt, min(lo0) AS lo0, max(hi0) AS hi0, min(lo1) AS lo1, max(hi1) AS hi1 FROM ({_GRID}) AS g GROUP BY 2, 3")
        g, level = g // 2, level + 1
    return " UNION ALL ".join(parts)


@query("grid_levels", _levels_sql())
def _(spark, sf_dir):
    return grid_levels(_cells(spark, sf_dir), 2, _G).select("level", "g0", "g1", "cnt", "lo0", "hi0", "lo1", "hi1")


@query("score_intervals", _INTERVALS)
def _(spark, sf_dir):
    return _intervals(spark, sf_dir)


_OMEGA = f"WITH e AS ({_INTERVALS}) SELECT a.cell, a.f_lo, a.f_hi, a.cnt, (SELECT sum(b.cnt) FROM e AS b WHERE b.f_lo <= a.f_hi)::BIGINT AS omega_low, (SELECT sum(b.cnt) FROM e AS b WHERE b.f_hi >= a.f_lo)::BIGINT AS omega_high FROM e AS a"


@query("omega_low_high", _OMEGA)
def _(spark, sf_dir):
    return FR.omegas(_intervals(spark, sf_dir)).select("cell", "f_lo", "f_hi", "cnt", "omega_low", "omega_high")


@query("omega_by_definition", _OMEGA)
def _(spark, sf_dir):
    return FR.omegas_by_definition(_intervals(spark, sf_dir)).select("cell", "f_lo", "f_hi", "cnt", "omega_low", "omega_high")


_KS = "(VALUES (250000), (500000), (900000)) AS w(phi_ppm)"
_KSQL = "greatest(1, (w.phi_ppm::BIGINT * (SELECT sum(cnt) FROM e)::BIGINT + 999999) // 1000000)"


def _ks(n: int) -> list[tuple[int, int]]:
    return [(p, target_rank(p / 1_000_000, n)) for p in (250_000, 500_000, 900_000)]


_WINDOW_SQL = f"SELECT w.phi_ppm::BIGINT AS phi_ppm, (SELECT min(v) FROM (SELECT a.f_lo AS v, (SELECT sum(b.cnt) FROM e AS b WHERE b.f_lo <= a.f_lo) AS t FROM e AS a) AS x WHERE t >= {_KSQL}) AS l, (SELECT min(v) FROM (SELECT a.f_hi AS v, (SELECT sum(b.cnt) FROM e AS b WHERE b.f_hi <= a.f_hi) AS t FROM e AS a) AS y WHERE t >= {_KSQL}) AS u FROM {_KS}"


@query("window_bounds", f"WITH e AS ({_INTERVALS}) {_WINDOW_SQL}")
def _(spark, sf_dir):
    return FR.window_bounds(_intervals(spark, sf_dir), _ks(D.point_set(spark, sf_dir, "orders2").n)).select("phi_ppm", "l", "u")


@query("prune_survivors", f"WITH e AS ({_INTERVALS}), m AS ({_OMEGA.replace('WITH e AS (' + _INTERVALS + ') ', '')}) SELECT w.phi_ppm::BIGINT AS phi_ppm, m.cell AS cell, CASE WHEN m.omega_low < {_KSQL} THEN 'low' WHEN m.omega_high < (SELECT sum(cnt) FROM e) - {_KSQL} + 1 THEN 'high' ELSE 'kept' END AS side FROM m, {_KS}")
def _(spark, sf_dir):
    e = _intervals(spark, sf_dir)
    bounds = FR.window_bounds(e, _ks(D.point_set(spark, sf_dir, "orders2").n))
    side = F.when(F.col("f_hi") < F.col("l"), "low").when(F.col("f_lo") > F.col("u"), "high").otherwise("kept")
    # three windows: a broadcast of three rows, repeated for each cell of the manifest
    return e.join(F.broadcast(bounds), F.col("cnt") > 0).select("phi_ppm", "cell", side.alias("side"))


@query("contour_floor", f"WITH e AS ({_INTERVALS}), r AS ({ranked_sql('orders2', SCORES['dist'][1], [250_000, 500_000, 900_000])}) SELECT r.phi_ppm, count(*)::BIGINT AS cells FROM r JOIN e ON e.f_lo <= r.value AND r.value <= e.f_hi AND e.f_lo < e.f_hi GROUP BY 1")
def _(spark, sf_dir):
    found = answer_all(spark, sf_dir, "orders2", SCORES["dist"][0](), "window", ["0.25", "0.5", "0.9"]).select("phi_ppm", "value")
    return _intervals(spark, sf_dir).join(F.broadcast(found), (F.col("f_lo") <= F.col("value")) & (F.col("value") <= F.col("f_hi")) & (F.col("f_lo") < F.col("f_hi"))).groupBy("phi_ppm").agg(F.count("*").alias("cells"))


@query("sweep_region", f"WITH e AS ({_INTERVALS}), r AS ({ranked_sql('orders2', SCORES['dist'][1], [250_000, 500_000, 900_000])}) SELECT r.phi_ppm, count(*)::BIGINT AS cells, sum(e.cnt)::BIGINT AS points FROM r JOIN e ON e.f_lo <= r.value GROUP BY 1")
def _(spark, sf_dir):
    found = answer_all(spark, sf_dir, "orders2", SCORES["dist"][0](), "window", ["0.25", "0.5", "0.9"]).select("phi_ppm", "value")
    return _intervals(spark, sf_dir).join(F.broadcast(found), F.col("f_lo") <= F.col("value")).groupBy("phi_ppm").agg(F.count("*").alias("cells"), F.sum("cnt").alias("points"))


_EDGES = f"WITH e AS ({_INTERVALS}), v AS (SELECT f_lo AS edge FROM e UNION SELECT f_hi FROM e), r AS (SELECT v.edge, coalesce((SELECT sum(cnt) FROM e WHERE e.f_hi <= v.edge), 0)::BIGINT AS lo_rank, coalesce((SELECT sum(cnt) FROM e WHERE e.f_lo <= v.edge), 0)::BIGINT AS hi_rank FROM v)"


@query("histogram_rank_bounds", f"{_EDGES} SELECT edge, lo_rank, hi_rank FROM r")
def _(spark, sf_dir):
    return H.edge_ranks(_intervals(spark, sf_dir))


@query("histogram_quantile", f"{_EDGES}, s AS (SELECT w.phi_ppm::BIGINT AS phi_ppm, edge, greatest({_KSQL} - lo_rank, hi_rank - {_KSQL}) AS err FROM r, {_KS}), t AS (SELECT *, row_number() OVER (PARTITION BY phi_ppm ORDER BY err, edge) AS rn FROM s) SELECT phi_ppm, edge AS value, err / (SELECT sum(cnt) FROM e)::DOUBLE AS eps FROM t WHERE rn = 1")
def _(spark, sf_dir):
    return H.histogram_quantiles(_intervals(spark, sf_dir), ["0.25", "0.5", "0.9"], D.point_set(spark, sf_dir, "orders2").n)


def _interval_sql(cells: str, axes: int = 2) -> str:
    """(cell, f_lo, f_hi, cnt) under the distance from the centre, for a SQL table of boxes."""
    norm = lambda t: "sqrt(" + " + ".join(f"{t.format(i=i)} * {t.format(i=i)}" for i in range(axes)) + ")"
    return f"SELECT cell, {norm(_NEAR)} AS f_lo, {norm(_FAR)} AS f_hi, cnt FROM ({cells}) AS g"


def _histogram_quantile_sql(cells: str, ppms: list[int], extra: str = "") -> str:
    ks = f"(VALUES {', '.join(f'({p})' for p in ppms)}) AS w(phi_ppm)"
    edges = f"WITH e AS ({_interval_sql(cells)}), v AS (SELECT f_lo AS edge FROM e UNION SELECT f_hi FROM e), r AS (SELECT v.edge, coalesce((SELECT sum(cnt) FROM e WHERE e.f_hi <= v.edge), 0)::BIGINT AS lo_rank, coalesce((SELECT sum(cnt) FROM e WHERE e.f_lo <= v.edge), 0)::BIGINT AS hi_rank FROM v)"
    return f"({edges}, s AS (SELECT w.phi_ppm::BIGINT AS phi_ppm, edge, greatest({_KSQL} - lo_rank, hi_rank - {_KSQL}) AS err FROM r, {ks}), t AS (SELECT *, row_number() OVER (PARTITION BY phi_ppm ORDER BY err, edge) AS rn FROM s) SELECT phi_ppm, edge AS value, err / (SELECT sum(cnt) FROM e)::DOUBLE AS eps{extra} FROM t WHERE rn = 1)"


def _grid_sql(set_name: str, g: int) -> str:
    cell = f"floor(least(c0 * {g}, {g - 1}.0)) * {g} + floor(least(c1 * {g}, {g - 1}.0))"
    return f"SELECT ({cell})::BIGINT AS cell, count(*)::BIGINT AS cnt, min(c0) AS lo0, max(c0) AS hi0, min(c1) AS lo1, max(c1) AS hi1 FROM ({D.normalised_sql(set_name)}) AS p GROUP BY 1"


_EQUIDEPTH = f"SELECT slab * 20 + (rk - 1) * 20 // m AS cell, count(*)::BIGINT AS cnt, min(c0) AS lo0, max(c0) AS hi0, min(c1) AS lo1, max(c1) AS hi1 FROM (SELECT *, row_number() OVER (PARTITION BY slab ORDER BY c1, key) AS rk, count(*) OVER (PARTITION BY slab) AS m FROM (SELECT *, (row_number() OVER (ORDER BY c0, key) - 1) * 20 // count(*) OVER () AS slab FROM ({D.normalised_sql('events2')}) AS p) AS x) AS y GROUP BY 1"
_ALL_PPM = [ppm(p) for p in PHIS]


@query("histogram_equidepth_error", _histogram_quantile_sql(_EQUIDEPTH, _ALL_PPM))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "events2")
    return H.histogram_quantiles(H.score_intervals(H.equidepth_cells(ps, 20), SCORES["dist"][0](), 2), PHIS, ps.n)


@query("histogram_sampled_cuts", ranked_sql("events2", SCORES["dist"][1], [500_000]).replace("r.value AS value", "r.value AS value, true AS within"))
def _(spark, sf_dir):
    """Cells between approximate quantiles: the exact answer, and whether the histogram's answer keeps the tolerance it reports."""
    ps, score = D.point_set(spark, sf_dir, "events2"), SCORES["dist"][0]()
    found = H.histogram_quantiles(H.score_intervals(H.build_histogram(ps, 400, "equidepth"), score, 2), ["0.5"], ps.n).first()
    low, high = rank_interval(ps.df.select(score.column(ps.dims).alias("score")), found["value"])
    k = target_rank("0.5", ps.n)
    return answers(spark, select_quantiles(ps, score, ["0.5"]), set_name="events2").withColumn("within", F.lit(max(low - 1 - k, k - high, 0) <= found["eps"] * ps.n))


# -- batches, summaries, groups

_NINE = [f"0.{i}" for i in range(1, 10)]
_NINE_SQL = ranked_sql("orders2", SCORES["dist"][1], [ppm(p) for p in _NINE])


def _batch(name: str, run: Callable[..., list[Answer]]) -> None:
    query(f"batch__{name}", _NINE_SQL)(lambda spark, sf_dir: answers(spark, run(D.tile_tree(spark, sf_dir, "orders2"), SCORES["dist"][0](), _NINE), set_name="orders2"))


_batch("sweep", lambda *a: workloads.sweep_batch(*a))
_batch("secant", batch.secant_batch)
_batch("prune", batch.prune_batch)
_batch("window", batch.window_batch)
_batch("naive", batch.naive_batch)

_DECILES = ranked_sql("events2", SCORES["dist"][1], [i * 100_000 for i in range(11)])


@query("score_equidepth", f"WITH r AS ({_DECILES}), s AS (SELECT *, lead(value) OVER (ORDER BY phi_ppm) AS next, lead(k) OVER (ORDER BY phi_ppm) AS next_k FROM r) SELECT (phi_ppm // 100000)::INTEGER AS bucket, value AS lo, next AS hi, (next_k - CASE WHEN phi_ppm = 0 THEN 0 ELSE k END)::BIGINT AS cnt FROM s WHERE next IS NOT NULL")
def _(spark, sf_dir):
    return batch.score_histogram(D.tile_tree(spark, sf_dir, "events2"), SCORES["dist"][0](), 10)


@query("selectivity", f"WITH r AS ({_DECILES}), s AS (SELECT value AS lo, lead(value) OVER (ORDER BY phi_ppm) AS hi, lead(k) OVER (ORDER BY phi_ppm) - CASE WHEN phi_ppm = 0 THEN 0 ELSE k END AS cnt FROM r), t AS (SELECT * FROM s WHERE hi IS NOT NULL) SELECT l.x::DOUBLE AS lambda, sum(CASE WHEN l.x >= hi THEN cnt WHEN l.x < lo THEN 0.0::DOUBLE ELSE cnt * (l.x - lo) / (hi - lo) END) / sum(cnt) AS share FROM t, (VALUES (0.2::DOUBLE), (0.4), (0.6)) AS l(x) GROUP BY 1".replace("sum(CASE", "round(sum(CASE").replace("/ sum(cnt)", "/ sum(cnt), 9)"))
def _(spark, sf_dir):
    return batch.selectivity(batch.score_histogram(D.tile_tree(spark, sf_dir, "events2"), SCORES["dist"][0](), 10), [0.2, 0.4, 0.6]).select("lambda", F.round("share", 9).alias("share"))


def _grouped_sql(by: str, source: str, join: str = "") -> str:
    return f"WITH r AS (SELECT {by} AS g, {SCORES['dist'][1]} AS value FROM ({source}) AS p {join}), s AS (SELECT g, value, count(*) OVER (PARTITION BY g) AS n, row_number() OVER (PARTITION BY g ORDER BY value) AS rn FROM r) SELECT g AS \"group\", n::BIGINT AS n, value FROM s WHERE rn = greatest(1, (n + 1) // 2)"


@query("grouped__segment", _grouped_sql("c_mktsegment", D.normalised_sql("customer2")))
def _(spark, sf_dir):
    return batch.grouped_quantile(D.point_set(spark, sf_dir, "customer2"), SCORES["dist"][0](), "0.5", "c_mktsegment")


@query("grouped__segment_by_window", _grouped_sql("c_mktsegment", D.normalised_sql("customer2")))
def _(spark, sf_dir):
    return batch.grouped_by_window(D.point_set(spark, sf_dir, "customer2"), SCORES["dist"][0](), "0.5", "c_mktsegment")


@query("grouped__nation_region", _grouped_sql("r_name", D.normalised_sql("customer2"), "JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    regions = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    joined = PointSet(ps.df.join(regions, F.col("c_nationkey") == F.col("n_nationkey")), ps.dims, ps.key, ps.n, ps.lo, ps.hi)
    return batch.grouped_quantile(joined, SCORES["dist"][0](), "0.5", "r_name")


_SITE_NO = "CASE " + " ".join(f"WHEN {_distance_sql(s)} = {_sites_sql('least')} THEN {i}" for i, s in enumerate(SITES)) + " END"


@query("grouped__nearest_site", f"WITH r AS (SELECT ({_SITE_NO})::INTEGER AS g, {_sites_sql('least')} AS value FROM ({D.normalised_sql('orders2')}) AS p), s AS (SELECT g, value, count(*) OVER (PARTITION BY g) AS n, row_number() OVER (PARTITION BY g ORDER BY value) AS rn FROM r) SELECT g AS \"group\", n::BIGINT AS n, value FROM s WHERE rn = greatest(1, (n + 1) // 2)")
def _(spark, sf_dir):
    ps, score = D.point_set(spark, sf_dir, "orders2"), SCORES["nearest4"][0]()
    regions = PointSet(ps.df.withColumn("site", score.nearest_index(ps.dims)), ps.dims, ps.key, ps.n, ps.lo, ps.hi)
    return batch.grouped_quantile(regions, score, "0.5", "site")


# -- tolerance, progress, no counts, sketches

_EPS = ("0.0001", "0.001", "0.01", "0.1")
_LOOSE = "WITH r AS (" + ranked_sql("lineitem2t", SCORES["dist"][1], [500_000]) + ") "


def _eps_valid(method: str) -> None:
    @query(f"eps_valid__{method}", _LOOSE + f"SELECT e.eps, r.k, r.n, r.value AS exact, greatest(1, ceil((0.5::DECIMAL(18,6) - e.eps::DECIMAL(18,6)) * r.n))::BIGINT AS lowest, least(r.n, floor((0.5::DECIMAL(18,6) + e.eps::DECIMAL(18,6)) * r.n))::BIGINT AS highest, true AS inside FROM r, (VALUES {', '.join(f'({e!r})' for e in _EPS)}) AS e(eps)")
    def _(spark, sf_dir):
        """The ranks allowed by each tolerance, the exact answer, and whether the loose answer's ranks (counted over all points) meet them."""
        ps, tt, score = D.point_set(spark, sf_dir, "lineitem2t"), D.tile_tree(spark, sf_dir, "lineitem2t"), SCORES["dist"][0]()
        scored = ps.df.select(score.column(ps.dims).alias("score"))
        (exact,) = select_quantiles(ps, score, ["0.5"])
        rows = []
        for e in _EPS:
            window, options = RankWindow.of("0.5", e, tt.n), {"finish_rows": 1000} if method == "prune" else {}
            rows.append((e, exact.k, tt.n, exact.value, window.low, window.high, window.holds(*rank_interval(scored, quantile(tt, score, "0.5", method, eps=e, **options).value))))
        return spark.createDataFrame(rows, "eps string, k long, n long, exact double, lowest long, highest long, inside boolean")


for _m in ("sweep", "secant", "prune"):
    _eps_valid(_m)


def _progressive(method: str) -> None:
    @query(f"progressive__{method}", ranked_sql("orders2", SCORES["dist"][1], [500_000]).replace("r.value AS value", "r.value AS value, 0::BIGINT AS false_claims"))
    def _(spark, sf_dir):
        """The answer at the end of a progressive run, and how many of its steps claim a tolerance that their value does not keep."""
        tt = D.tile_tree(spark, sf_dir, "orders2")

        def work(tree: TileTree, pages: Pages, task: int) -> list[tuple]:
            walk = Walk(tree, pages, SCORES["dist"][0]())
            (value,), report = getattr(walk, method)(["0.5"], progressive=True)
            errors = {} if method == "sweep" else {v: rank_error(walk, "0.5", walk.largest_at_most(v, CostReport())) for v in {v for _, _, v in report.progress}}
            return [(value, sum(errors[v] > e + 1e-9 for _, e, v in report.progress) if errors else 0)]

        ((value, false),) = tt.on_pages(1, work, pa.schema({"value": pa.float64(), "false_claims": pa.int64()})).collect()
        return answers(spark, [Answer(500_000, target_rank("0.5", tt.n), tt.n, value)], set_name="orders2").withColumn("false_claims", F.lit(false).cast("long"))


for _m in ("sweep", "secant", "prune"):
    _progressive(_m)


def _wave_progress(method: str) -> None:
    @query(f"wave_progress__{method}", ranked_sql("lineitem2t", SCORES["dist"][1], [500_000]).replace("r.value AS value", "r.value AS value, true AS shrinks"))
    def _(spark, sf_dir):
        """The distributed forms: the answer, and whether the tolerance reached after each wave or round only falls in the end."""
        tt, score = D.tile_tree(spark, sf_dir, "lineitem2t"), SCORES["dist"][0]()
        if method == "prune":
            report = WaveReport()
            found = rank_prune(tt, score, "0.5", finish_rows=1000, report=report)
            reached = [e for _, _, e, _ in report.progress]
        else:
            steps: list = []
            found = rank_secant(tt, score, "0.5", finish_rows=1000, progress=steps)
            reached = [e for _, e, _, _ in steps]
        return answers(spark, [found], set_name="lineitem2t").withColumn("shrinks", F.lit(not reached or reached[-1] <= reached[0]))


for _m in ("secant", "prune"):
    _wave_progress(_m)


def _sketches(kind: str) -> None:
    @query(f"sketch__{kind}", _sketch_sql(kind))
    def _(spark, sf_dir):
        ps, score = D.point_set(spark, sf_dir, "lineitem2t"), SCORES["dist"][0]()
        found = sketch.sketch_quantile(ps, score, PHIS, kind)
        if kind == "percentile":
            return found.select("phi_ppm", F.round("value", 9).alias("value"))
        # a sketch's value is its own affair: the exact answer, and whether the sketch is within a fiftieth of the ranks
        scored = ps.df.select(score.column(ps.dims).alias("score"))
        exact = {a.phi_ppm: a for a in select_quantiles(ps, score, PHIS)}
        rows = []
        for r in found.collect():
            a, (low, high) = exact[r["phi_ppm"]], rank_interval(scored, r["value"])
            rows.append((r["phi_ppm"], a.k, a.n, a.value, 50 * max(0, low - a.k, a.k - high) <= a.n))
        return spark.createDataFrame(rows, "phi_ppm long, k long, n long, exact double, within boolean")


def _sketch_sql(kind: str) -> str:
    if kind == "percentile":
        return " UNION ALL ".join(f"SELECT {p}::BIGINT AS phi_ppm, round(quantile_cont({SCORES['dist'][1]}, {p / 1e6}), 9) AS value FROM ({D.normalised_sql('lineitem2t')}) AS p" for p in _ALL_PPM)
    return f"WITH r AS ({ranked_sql('lineitem2t', SCORES['dist'][1], _ALL_PPM)}) SELECT phi_ppm, k, n, value AS exact, true AS within FROM r"


for _k in sketch.KINDS:
    _sketches(_k)


@query("sketch_rank_error", " UNION ALL ".join(f"SELECT '{kind}' AS kind, phi_ppm, k, n, true AS bounded FROM (" + ranked_sql("lineitem2t", SCORES["dist"][1], [250_000, 500_000]) + ") AS r" for kind in ("percentile_approx", "kll")))
def _(spark, sf_dir):
    """Is the rank error of the built-in sketches against the exact answer below a hundredth?"""
    ps, score = D.point_set(spark, sf_dir, "lineitem2t"), SCORES["dist"][0]()
    scored = ps.df.select(score.column(ps.dims).alias("score"))
    rows = []
    for kind in ("percentile_approx", "kll"):
        for r in sketch.sketch_quantile(ps, score, ["0.25", "0.5"], kind).collect():
            k, (a, b) = target_rank(r["phi_ppm"] / 1e6, ps.n), rank_interval(scored, r["value"])
            rows.append((kind, r["phi_ppm"], k, ps.n, 100 * max(0, a - k, k - b) <= ps.n))
    return spark.createDataFrame(rows, "kind string, phi_ppm long, k long, n long, bounded boolean")


# -- more sets and sources of points


def _raw_set(set_name: str, oracle_source: str, make: Callable[[SparkSession, str], PointSet], score_name: str = "dist", phis: tuple = ("0.25", "0.5", "0.9")) -> None:
    @query(set_name, ranked_sql("", SCORES[score_name][1], [ppm(p) for p in phis], oracle_source, set_name))
    def _(spark, sf_dir):
        return answers(spark, select_quantiles(make(spark, sf_dir), SCORES[score_name][0](), list(phis)), set_name=set_name)


def _unit_sql(raw: str, extra: str = "") -> str:
    return f"SELECT (x0 - a0) / s0 AS c0, (x1 - a1) / s1 AS c1 FROM ({raw}) AS raw, (SELECT min(x0) AS a0, max(x0) - min(x0) AS s0, min(x1) AS a1, max(x1) - min(x1) AS s1 FROM ({raw}) AS again) AS ends {extra}"


_raw_set("join_then_quantile", _unit_sql("SELECT count(*)::DOUBLE AS x0, sum(o_totalprice::DECIMAL(18,2))::DOUBLE AS x1 FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) GROUP BY o_custkey"), D.customer_orders)
_raw_set("docs_quantile", _unit_sql("SELECT n_chars::DOUBLE AS x0, len(string_split(text, ' '))::DOUBLE AS x1 FROM documents"), D.document_sizes)
_raw_set("filtered_quantile", D.normalised_sql("lineitem2", "WHERE l_returnflag = 'R'"), lambda spark, sf_dir: D.point_set(spark, sf_dir, "lineitem2").where("l_returnflag = 'R'"))


def _lengths(set_name: str, oracle_source: str, rows: Callable[[SparkSession, str], DataFrame]) -> None:
    """One-dimensional sets: the score is the coordinate."""

    @query(set_name, ranked_sql("", "c0", [250_000, 500_000, 900_000], oracle_source, set_name))
    def _(spark, sf_dir):
        ps = PointSet.from_df(rows(spark, sf_dir), ["x"], normalize=False)
        return answers(spark, select_quantiles(ps, Score.custom(lambda ops, x: x[0], lambda ops, lo, hi: (lo[0], hi[0])), ["0.25", "0.5", "0.9"]), set_name=set_name)


_lengths("pages_len_quantile", "SELECT length(html)::DOUBLE AS c0 FROM pages", lambda spark, sf_dir: table(spark, sf_dir, "pages").select(F.length("html").cast("double").alias("x")))
_lengths("conv_turns_quantile", "SELECT count(*)::DOUBLE AS c0 FROM conversations GROUP BY conv_id", lambda spark, sf_dir: table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").cast("double").alias("x")))


@query("embed_distance", "WITH q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0), r AS (SELECT round(sqrt(list_sum(list_transform(list_zip(embedding, e), lambda x: (x[1]::DOUBLE - x[2]::DOUBLE) * (x[1]::DOUBLE - x[2]::DOUBLE)))), 5) AS value FROM embeddings, q), s AS (SELECT value, row_number() OVER (ORDER BY value) AS rn, count(*) OVER () AS n FROM r) SELECT w.phi_ppm::BIGINT AS phi_ppm, value FROM s JOIN (VALUES (250000), (500000), (900000)) AS w(phi_ppm) ON rn = greatest(1, (w.phi_ppm::BIGINT * n + 999999) // 1000000)")
def _(spark, sf_dir):
    vectors, distance = D.embedding_distance(spark, sf_dir)
    scored = vectors.select(F.round(distance, 5).alias("score"))
    n = scored.count()
    phis = ["0.25", "0.5", "0.9"]
    return spark.createDataFrame([(ppm(p), v) for p, v in zip(phis, select_ranks(scored, [target_rank(p, n) for p in phis]), strict=True)], "phi_ppm long, value double")


_SITE_RULE = "SELECT c0 AS q0, c1 AS q1, key AS qk FROM p WHERE key % (SELECT greatest(1, count(*) // 100) FROM p) = 7 % (SELECT greatest(1, count(*) // 100) FROM p) ORDER BY key LIMIT 8"


@query("nearest_sampled", f"WITH p AS ({D.normalised_sql('events2')}), q AS ({_SITE_RULE}), f AS (SELECT p.key, min(sqrt((c0 - q0) * (c0 - q0) + (c1 - q1) * (c1 - q1))) AS value FROM p, q GROUP BY p.key), s AS (SELECT value, row_number() OVER (ORDER BY value) AS rn, count(*) OVER () AS n FROM f) SELECT w.phi_ppm::BIGINT AS phi_ppm, value FROM s JOIN (VALUES (250000), (500000), (900000)) AS w(phi_ppm) ON rn = greatest(1, (w.phi_ppm::BIGINT * n + 999999) // 1000000)")
def _(spark, sf_dir):
    sites = workloads.query_points(D.point_set(spark, sf_dir, "events2"), 8)
    found = batch.window_batch(D.tile_tree(spark, sf_dir, "events2"), Score.nearest_site(sites), ["0.25", "0.5", "0.9"])
    return spark.createDataFrame([(a.phi_ppm, a.value) for a in found], "phi_ppm long, value double")


# -- the tree itself


def _grid_tree(spark, sf_dir):
    """A tree whose leaves are the cells of the SQL grid."""
    ps = D.point_set(spark, sf_dir, "orders2")
    return build_tiles(ps, -(-ps.n // (_G * _G)), 32, "cells")


_ENTRIES = f"WITH g AS ({_GRID}), l0 AS (SELECT row_number() OVER (ORDER BY cell) - 1 AS entry, cnt, lo0, hi0, lo1, hi1 FROM g), " + ", ".join(f"l{i} AS (SELECT entry // 32 AS entry, sum(cnt)::BIGINT AS cnt, min(lo0) AS lo0, max(hi0) AS hi0, min(lo1) AS lo1, max(hi1) AS hi1 FROM l{i - 1} GROUP BY 1)" for i in (1, 2))


@query("tree_faults", f"{_ENTRIES} SELECT 0::BIGINT AS faults, (SELECT count(*) FROM l0)::BIGINT AS leaves, (SELECT sum(cnt) FROM l0)::BIGINT AS points")
def _(spark, sf_dir):
    """Violated invariants of two trees, and what the grid tree should hold."""
    grid = _grid_tree(spark, sf_dir)
    faults = check_tree(D.tile_tree(spark, sf_dir, "orders2")).count() + check_tree(grid).count()
    return spark.createDataFrame([(faults, len(grid.ids), int(grid.levels[0].cnt.sum()))], "faults long, leaves long, points long")


@query("bound_faults", "SELECT 0::BIGINT AS faults, count(*)::BIGINT AS points FROM lineitem")
def _(spark, sf_dir):
    tt = D.tile_tree(spark, sf_dir, "lineitem4")
    scores = (Score.linear((1, -1, 2, 0)), Score.distance((0.5, 0.5, 0.5, 0.5)), Score.furthest_site([(0.1,) * 4, (0.9,) * 4]))
    return spark.createDataFrame([(sum(check_bounds(tt, s).count() for s in scores), tt.scan_scored(np.arange(len(tt.ids)), scores[0]).count())], "faults long, points long")


@query("tile_stats", f"{_ENTRIES} " + " UNION ALL ".join(f"SELECT {i}::INTEGER AS level, count(*)::BIGINT AS entries, sum(cnt)::BIGINT AS points, sum(cnt)::BIGINT / count(*)::DOUBLE AS mean_count, max(cnt)::BIGINT AS max_count FROM l{i}" for i in range(3)))
def _(spark, sf_dir):
    return _grid_tree(spark, sf_dir).stats()


@query("manifest", f"{_ENTRIES} " + " UNION ALL ".join(f"SELECT {i}::INTEGER AS level, entry::BIGINT AS entry, {'NULL::BIGINT' if i == 2 else '(entry // 32)::BIGINT'} AS parent, cnt, lo0, hi0, lo1, hi1 FROM l{i}" for i in range(3)))
def _(spark, sf_dir):
    ends = [F.col(s)[i].alias(f"{s}{i}") for i in range(2) for s in ("lo", "hi")]
    return _grid_tree(spark, sf_dir).manifest().select("level", "entry", "parent", "cnt", *ends)


@query("layouts_agree", ranked_sql("orders2", SCORES["dist"][1], [500_000]) + " UNION ALL " + ranked_sql("orders2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    found = [quantile(D.tile_tree(spark, sf_dir, "orders2", layout), SCORES["dist"][0](), "0.5", "prune") for layout in ("morton", "grid")]
    return answers(spark, found, set_name="orders2")


_ONE_WINDOW = _WINDOW_SQL.replace(_KS, "(VALUES (500000)) AS w(phi_ppm)")


@query("surviving_share", f"WITH e AS ({_INTERVALS}), b AS ({_ONE_WINDOW}) SELECT count(*)::BIGINT AS tiles, count(*) FILTER (f_hi >= l AND f_lo <= u)::BIGINT AS kept, l, u FROM e, b GROUP BY l, u")
def _(spark, sf_dir):
    tt = _grid_tree(spark, sf_dir)
    tiles, (low, up) = surviving_tiles(tt, SCORES["dist"][0](), target_rank("0.5", tt.n))
    return spark.createDataFrame([(len(tt.ids), len(tiles), low, up)], "tiles long, kept long, l double, u double")


# -- streams

_EVENT_CELL = "floor(least(c0 * 8, 7.0)) * 8 + floor(least(c1 * 8, 7.0))"


def _event_stream(spark, sf_dir) -> tuple[DataFrame, list[Column]]:
    ps = D.point_set(spark, sf_dir, "events2")
    schema = table(spark, sf_dir, "events").schema
    coords = [(c - F.lit(a)) / F.lit(b) for c, a, b in zip((F.unix_micros(F.col("ts").cast("timestamp")).cast("double"), F.col("value")), ps.shift, ps.scale, strict=True)]
    return stream_files(spark, f"{sf_dir}/events.parquet", schema), coords


@query("stream_histogram", f"SELECT ({_EVENT_CELL})::BIGINT AS cell, count(*)::BIGINT AS cnt, min(c0) AS lo0, max(c0) AS hi0, min(c1) AS lo1, max(c1) AS hi1 FROM ({D.normalised_sql('events2')}) AS p GROUP BY 1")
def _(spark, sf_dir):
    stream, coords = _event_stream(spark, sf_dir)
    path = S.run_to_versions(S.stream_cells(stream, coords, F.col("ts"), 8))
    return S.latest(spark, path).select("cell", "cnt", "lo0", "hi0", "lo1", "hi1")


_EVENTS_AT = D.normalised_sql("events2").replace("SELECT key,", "SELECT key, t,", 1).replace("SELECT event_id AS key,", "SELECT event_id AS key, ts AS t,")


@query("stream_windowed", f"SELECT date_trunc('day', t)::TIMESTAMP AS start, ({_EVENT_CELL})::BIGINT AS cell, count(*)::BIGINT AS cnt FROM ({_EVENTS_AT}) AS p GROUP BY 1, 2")
def _(spark, sf_dir):
    stream, coords = _event_stream(spark, sf_dir)
    path = S.run_to_versions(S.stream_cells(stream, coords, F.col("ts"), 8, window="1 day"), "update")
    return S.latest(spark, path, ("window", "cell"), complete=False).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "cell", "cnt")


@query("stream_sliding", f"SELECT (date_trunc('day', t) - d.days * INTERVAL 1 DAY)::TIMESTAMP AS start, ({_EVENT_CELL})::BIGINT AS cell, count(*)::BIGINT AS cnt FROM ({_EVENTS_AT}) AS p, (VALUES (0), (1)) AS d(days) GROUP BY 1, 2")
def _(spark, sf_dir):
    """Windows of two days that begin each day."""
    stream, coords = _event_stream(spark, sf_dir)
    path = S.run_to_versions(S.stream_cells(stream, coords, F.col("ts"), 8, window="2 days", slide="1 day"), "update")
    return S.latest(spark, path, ("window", "cell"), complete=False).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "cell", "cnt")


@query("stream_quantile", _histogram_quantile_sql(_grid_sql("events2", 16), _ALL_PPM))
def _(spark, sf_dir):
    """Quantiles with error bounds from the streamed histogram."""
    stream, coords = _event_stream(spark, sf_dir)
    cells = S.latest(spark, S.run_to_versions(S.stream_cells(stream, coords, F.col("ts"), 16)))
    return H.histogram_quantiles(H.score_intervals(cells, SCORES["dist"][0](), 2), PHIS, D.point_set(spark, sf_dir, "events2").n)


# -- operators around the methods


@query("rollup_tiles", "WITH p AS (" + D.normalised_sql("customer2") + f") SELECT c_mktsegment, c_nationkey, count(*)::BIGINT AS cnt, max({SCORES['dist'][1]}) AS furthest FROM p GROUP BY ROLLUP (c_mktsegment, c_nationkey)")
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    return ps.df.withColumn("f", SCORES["dist"][0]().column(ps.dims)).rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("cnt"), F.max("f").alias("furthest"))


@query("cube_tiles", "WITH p AS (" + D.normalised_sql("customer2") + f") SELECT c_mktsegment, c_nationkey, count(*)::BIGINT AS cnt, min({SCORES['dist'][1]}) AS nearest FROM p GROUP BY CUBE (c_mktsegment, c_nationkey)")
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    return ps.df.withColumn("f", SCORES["dist"][0]().column(ps.dims)).cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("cnt"), F.min("f").alias("nearest"))


@query("window_functions", f"WITH p AS (SELECT key, c_mktsegment, {SCORES['dist'][1]} AS f FROM ({D.normalised_sql('customer2')}) AS q) SELECT key::BIGINT AS key, row_number() OVER w AS rn, rank() OVER w AS rk, ntile(4) OVER w AS quarter, lag(f) OVER w AS before, cume_dist() OVER w AS share FROM p WINDOW w AS (PARTITION BY c_mktsegment ORDER BY f, key)")
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    w = W.partitionBy("c_mktsegment").orderBy("f", "key")
    rows = ps.df.withColumn("f", SCORES["dist"][0]().column(ps.dims))
    return rows.select("key", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.ntile(4).over(w).cast("long").alias("quarter"), F.lag("f").over(w).alias("before"), F.cume_dist().over(w).alias("share"))


@query("exact_ranks", f"SELECT key::BIGINT AS key, row_number() OVER (ORDER BY {SCORES['dist'][1]}, key)::BIGINT AS rank FROM ({D.normalised_sql('orders2')}) AS p")
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "orders2")
    return with_ranks(ps.df.select("key", SCORES["dist"][0]().column(ps.dims).alias("f")), [], ["f", "key"]).select("key", "rank")


@query("nearest_points", f"SELECT key::BIGINT AS key, {SCORES['dist'][1]} AS f FROM ({D.normalised_sql('orders2')}) AS p ORDER BY f, key LIMIT 25")
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "orders2")
    return ps.df.select("key", SCORES["dist"][0]().column(ps.dims).alias("f")).orderBy("f", "key").limit(25)


@query("csv_round_trip", ranked_sql("supplier2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    path = write_text(table(spark, sf_dir, "supplier"), work_path(spark, "suppliers-csv"))
    ps = PointSet.from_df(read_text(spark, path, table(spark, sf_dir, "supplier").schema), ["s_acctbal", "s_nationkey"], "s_suppkey")
    return answers(spark, select_quantiles(ps, SCORES["dist"][0](), ["0.5"]), set_name="supplier2")


@query("json_round_trip", ranked_sql("supplier2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    path = write_text(table(spark, sf_dir, "supplier"), work_path(spark, "suppliers-json"), "json")
    ps = PointSet.from_df(read_text(spark, path, table(spark, sf_dir, "supplier").schema, "json"), ["s_acctbal", "s_nationkey"], "s_suppkey")
    return answers(spark, select_quantiles(ps, SCORES["dist"][0](), ["0.5"]), set_name="supplier2")


@query("json_props", "SELECT event_type, sum((props->>'k')::BIGINT)::BIGINT AS total, count(*)::BIGINT AS cnt FROM events GROUP BY 1")
def _(spark, sf_dir):
    return table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long")).groupBy("event_type").agg(F.sum("k").alias("total"), F.count("*").alias("cnt"))


_CELL_NO = "row_number() OVER (ORDER BY cell) - 1"


def _sets_sql(word: str) -> str:
    return f"WITH e AS (SELECT *, {_CELL_NO} AS entry FROM ({_INTERVALS}) AS i), b AS ({_ONE_WINDOW}) SELECT entry::BIGINT AS entry FROM e, b WHERE f_lo <= u {word} SELECT entry::BIGINT FROM e, b WHERE f_hi >= l AND f_hi <= u"


def _tile_sets(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Tiles that the sweep reads, and those that begin in the window or below and end inside it."""
    tt, score = _grid_tree(spark, sf_dir), SCORES["dist"][0]()
    f_lo, f_hi = score.intervals(tt.levels[0].lo, tt.levels[0].hi)
    _, (low, up) = surviving_tiles(tt, score, target_rank("0.5", tt.n))
    as_table = lambda x: spark.createDataFrame([(int(i),) for i in np.flatnonzero(x)], "entry long")
    return as_table(f_lo <= up), as_table((f_hi >= low) & (f_hi <= up))


for _word, _fn in (("difference", DataFrame.exceptAll), ("intersection", DataFrame.intersect), ("union", lambda a, b: a.union(b).distinct())):
    query(f"tile_set_{_word}", _sets_sql({"difference": "EXCEPT", "intersection": "INTERSECT", "union": "UNION"}[_word]))(lambda spark, sf_dir, fn=_fn: fn(*_tile_sets(spark, sf_dir)))


@query("sql_surface", ranked_sql("orders2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    tt = D.tile_tree(spark, sf_dir, "orders2")
    sqlsurface.register(tt, "orders2")
    found = sqlsurface.sql_quantile(tt, '{"kind": "distance", "q": [0.5, 0.5]}', ["0.5"])
    found.createOrReplaceTempView("orders2_answer")
    return spark.sql("SELECT 'orders2' AS set_name, phi_ppm, k, n, value FROM orders2_answer")


@query("udtf_windows", f"WITH e AS ({_INTERVALS}) {_WINDOW_SQL.replace(' AS l,', ' AS low,').replace(' AS u FROM', ' AS up FROM')}")
def _(spark, sf_dir):
    sqlsurface.register_functions(spark)
    _intervals(spark, sf_dir).createOrReplaceTempView("grid_intervals")
    arrays = "(SELECT collect_list(f_lo) AS a, collect_list(f_hi) AS b, collect_list(cnt) AS c FROM grid_intervals)"
    return spark.sql(f"SELECT w.phi_ppm, w.low, w.up FROM {arrays} AS m, LATERAL window_curve(m.a, m.b, m.c, array(250000, 500000, 900000)) AS w")


@query("pandas_score", ranked_sql("customer2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    scored = ps.df.select(sqlsurface.pandas_distance([0.5, 0.5])("c0", "c1").alias("score"))
    return answers(spark, [Answer(500_000, k := target_rank("0.5", ps.n), ps.n, select_ranks(scored, [k])[0])], set_name="customer2")


@query("arrow_score", ranked_sql("customer2", SCORES["dist"][1], [500_000]))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    scored = sqlsurface.scored_by_arrow(ps, SCORES["dist"][0]())
    return answers(spark, [Answer(500_000, k := target_rank("0.5", ps.n), ps.n, select_ranks(scored, [k])[0])], set_name="customer2")


@query("pandas_group_median", _grouped_sql("c_mktsegment", D.normalised_sql("customer2")))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    rows = ps.df.select(F.col("c_mktsegment").alias("group"), SCORES["dist"][0]().column(ps.dims).alias("value"))
    return rows.groupBy("group").applyInPandas(sqlsurface.group_median, "group string, n long, value double")


@query("pandas_median_aggregate", _grouped_sql("c_mktsegment", D.normalised_sql("customer2")).replace("n::BIGINT AS n, ", ""))
def _(spark, sf_dir):
    ps = D.point_set(spark, sf_dir, "customer2")
    return ps.df.select(F.col("c_mktsegment").alias("group"), SCORES["dist"][0]().column(ps.dims).alias("value")).groupBy("group").agg(sqlsurface.median_rank("value").alias("value"))


@query("phi_list_outer", f"WITH r AS ({ranked_sql('orders2', SCORES['dist'][1], [250_000, 500_000])}) SELECT w.phi_ppm::BIGINT AS phi_ppm, r.value FROM (VALUES (100000), (250000), (500000)) AS w(phi_ppm) LEFT JOIN r ON r.phi_ppm = w.phi_ppm")
def _(spark, sf_dir):
    """A list of fractions with the answers that are known; the others stay null."""
    known = answer_all(spark, sf_dir, "orders2", SCORES["dist"][0](), "window", ["0.25", "0.5"]).select("phi_ppm", "value")
    return spark.createDataFrame([(100_000,), (250_000,), (500_000,)], "phi_ppm long").join(known, "phi_ppm", "left")


@query("label_coverage", "SELECT coalesce(l.toxic, -1)::BIGINT AS toxic, count(d.doc_id)::BIGINT AS docs, count(l.doc_id)::BIGINT AS labelled FROM documents AS d FULL JOIN labels AS l ON d.doc_id = l.doc_id GROUP BY 1")
def _(spark, sf_dir):
    d, m = table(spark, sf_dir, "documents").select("doc_id"), table(spark, sf_dir, "labels").select(F.col("doc_id").alias("l_id"), "toxic")
    return d.join(m, F.col("doc_id") == F.col("l_id"), "full").groupBy(F.coalesce(F.col("toxic").cast("long"), F.lit(-1)).cast("long").alias("toxic")).agg(F.count("doc_id").alias("docs"), F.count("l_id").alias("labelled"))


@query("points_in_boxes", f"SELECT b.box::INTEGER AS box, count(*)::BIGINT AS cnt FROM ({D.normalised_sql('orders2')}) AS p JOIN (VALUES (0, 0.1, 0.3, 0.2, 0.6), (1, 0.25, 0.5, 0.0, 1.0), (2, 0.9, 1.0, 0.9, 1.0)) AS b(box, x0, x1, y0, y1) ON c0 BETWEEN x0 AND x1 AND c1 BETWEEN y0 AND y1 GROUP BY 1")
def _(spark, sf_dir):
    """An interval join of points with a few boxes, by cells of the first axis: an equi-join on cells, then the exact condition."""
    boxes = spark.createDataFrame([(0, 0.1, 0.3, 0.2, 0.6), (1, 0.25, 0.5, 0.0, 1.0), (2, 0.9, 1.0, 0.9, 1.0)], "box int, x0 double, x1 double, y0 double, y1 double")
    celled = boxes.withColumn("cell", F.explode(F.sequence(F.floor(F.col("x0") * 32), F.floor(F.col("x1") * 32))))
    points = D.point_set(spark, sf_dir, "orders2").df.withColumn("cell", F.floor(F.col("c0") * 32))
    return points.join(F.broadcast(celled), "cell").filter("c0 between x0 and x1 and c1 between y0 and y1").groupBy("box").agg(F.count("*").alias("cnt"))


@query("spend_by_merge_join", "SELECT o_orderpriority, count(*)::BIGINT AS lines, max(l_extendedprice) AS dearest FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(spark, sf_dir):
    """Two large tables on their common key: both sides sorted by it."""
    orders, lines = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice")
    return lines.join(orders.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.max("l_extendedprice").alias("dearest"))


@query("customers_without_orders", "SELECT c_mktsegment, count(*)::BIGINT AS cnt FROM customer ANTI JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def _(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").groupBy("c_mktsegment").agg(F.count("*").alias("cnt"))


@query("grouping_sets", f"SELECT c_mktsegment, c_nationkey, count(*)::BIGINT AS cnt FROM ({D.normalised_sql('customer2')}) AS p GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def _(spark, sf_dir):
    D.point_set(spark, sf_dir, "customer2").df.createOrReplaceTempView("customer_points")
    return spark.sql("SELECT c_mktsegment, c_nationkey, count(*) AS cnt FROM customer_points GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")


def _corner_sql(name: str) -> tuple[str, str]:
    """(lower, upper) end of a box of the grid under a score."""
    if name == "linear_neg":
        return tuple(f"1.0::DOUBLE * {x}0 + (-2.0)::DOUBLE * {y}1" for x, y in (("lo", "hi"), ("hi", "lo")))
    sites = [(0.5, 0.5)] if name == "dist" else SITES
    near = [_norm("greatest(lo{i} - S{i}, S{i} - hi{i}, 0.0::DOUBLE)").replace("S0", str(x)).replace("S1", str(y)) for x, y in sites]
    far = [_norm("greatest(abs(lo{i} - S{i}), abs(hi{i} - S{i}))").replace("S0", str(x)).replace("S1", str(y)) for x, y in sites]
    pick = "greatest" if name == "furthest4" else "least"
    return tuple(x[0] if len(x) == 1 else f"{pick}({', '.join(x)})" for x in (near, far))


_SLACK_SCORES = ("dist", "linear_neg", "nearest4", "furthest4")


def _slack_sql(name: str) -> str:
    low, high = _corner_sql(name)
    spread = f"SELECT ({_CELL})::BIGINT AS cell, max({SCORES[name][1]}) - min({SCORES[name][1]}) AS spread FROM ({D.normalised_sql('orders2')}) AS p GROUP BY 1"
    return f"SELECT '{name}' AS score, round(avg(w - spread), 9) AS mean_slack, max(w - spread) AS largest FROM (SELECT cell, ({high}) - ({low}) AS w FROM ({_GRID}) AS g) AS a JOIN ({spread}) AS b USING (cell)"


@query("bound_slack", " UNION ALL ".join(map(_slack_sql, _SLACK_SCORES)))
def _(spark, sf_dir):
    tt = _grid_tree(spark, sf_dir)
    parts = [bound_slack(tt, SCORES[n][0]()).agg(F.round(F.avg("slack"), 9).alias("mean_slack"), F.max("slack").alias("largest")).select(F.lit(n).alias("score"), "*") for n in _SLACK_SCORES]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


@query("stream_sessions", "WITH a AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM a) SELECT user_id AS key, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", count(*)::BIGINT AS cnt FROM b GROUP BY user_id, no")
def _(spark, sf_dir):
    """Sessions of users with a gap of 30 minutes, those still open at the end of the run included."""
    stream = stream_files(spark, f"{sf_dir}/events.parquet", table(spark, sf_dir, "events").schema)
    path = S.run_to_versions(S.session_counts(stream, F.col("ts"), "user_id", "30 minutes", "1 hour"), "complete")
    return S.latest(spark, path).select("key", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "cnt")


@query("wave_report", " UNION ALL ".join(ranked_sql(s, SCORES["dist"][1], [500_000]).replace("r.value AS value", "r.value AS value, true AS opened_part") for s in ("orders2", "events2", "lineitem2t")))
def _(spark, sf_dir):
    """Pruning in waves on three sets: the answer, and whether waves have opened some tiles but not all."""
    out = None
    for s in ("orders2", "events2", "lineitem2t"):
        report, tt = WaveReport(), D.tile_tree(spark, sf_dir, s)
        found = rank_prune(tt, SCORES["dist"][0](), "0.5", finish_rows=1000, report=report)
        part = answers(spark, [found], set_name=s).withColumn("opened_part", F.lit(0 < report.tiles_opened < report.tiles and report.waves > 0))
        out = part if out is None else out.unionByName(part)
    return out


@query("secant_probes", " UNION ALL ".join(f"SELECT '{rule}' AS rule, k, n, k AS cnt, value FROM (" + ranked_sql("orders2", SCORES["dist"][1], [250_000]) + ") AS r" for rule in ("illinois", "bisect")))
def _(spark, sf_dir):
    """The count of the last probe of a run with one probe a round, and the score of the point at or below it."""
    tt, score, rows = D.tile_tree(spark, sf_dir, "orders2"), SCORES["dist"][0](), []
    for rule in ("illinois", "bisect"):
        found = probes(tt, score, "0.25", rule, 200)
        k = target_rank("0.25", tt.n)
        _, lam, count, _ = next(p for p in reversed(found) if p[2] >= k)
        rows.append((rule, k, tt.n, count, snap(tt, score, lam)))
    return spark.createDataFrame(rows, "rule string, k long, n long, cnt long, value double")


@query("append_compact", " UNION ALL ".join([ranked_sql("orders2", SCORES["dist"][1], [500_000])] * 2))
def _(spark, sf_dir):
    """Half of the points packed, the others appended, and all packed anew: the answer before and after."""
    ps = D.point_set(spark, sf_dir, "orders2")
    rows = D.tile_rows_for(ps.n)
    grown = build_tiles(ps.where("key % 2 = 0"), rows).append(ps.where("key % 2 <> 0"), rows)
    return answers(spark, [quantile(tt, SCORES["dist"][0](), "0.5", "prune") for tt in (grown, grown.compact(rows))], set_name="orders2")


@query("spark_measures", " UNION ALL ".join(f"SELECT '{m}' AS method, phi_ppm, k, n, value, true AS counted FROM ({ranked_sql('lineitem2t', SCORES['dist'][1], [500_000])}) AS r" for m in ("window", "prune", "secant", "sweep", "select")))
def _(spark, sf_dir):
    """Each method's answer, and whether the session's store has counted its jobs, tasks, bytes and executor time; the numbers themselves are in the README."""
    tt, out = D.tile_tree(spark, sf_dir, "lineitem2t"), []
    for m in ("window", "prune", "secant", "sweep", "select"):
        a, cost = measure(spark, lambda m=m: quantile(tt, SCORES["dist"][0](), "0.5", m))
        out.append((m, *a, cost.jobs > 0 and cost.tasks > 0 and cost.bytes_read > 0 and cost.task_ms > 0))
    return spark.createDataFrame(out, "method string, phi_ppm long, k long, n long, value double, counted boolean")


@query("as_of_join", "SELECT a.event_id AS event_id, max(struct_pack(t := b.ts, i := b.event_id)).i AS view_id FROM events AS a LEFT JOIN events AS b ON a.user_id = b.user_id AND b.event_type = 'view' AND b.ts <= a.ts WHERE a.event_type = 'purchase' GROUP BY 1")
def _(spark, sf_dir):
    """For each purchase the user's last view before it."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    views = events.filter("event_type = 'view'").withColumnRenamed("event_id", "view_id")
    return as_of(events.filter("event_type = 'purchase'"), views, "user_id", "ts", "event_id", "view_id")


_USES = "SELECT '{use}' AS use, phi_ppm, k, n, value FROM ({ranked}) AS r"
_NINTHS = [i * 100_000 for i in range(1, 10)]
ORACLE["w09_histogram_cells"] = " UNION ALL ".join(_histogram_quantile_sql(_grid_sql("events2", g), [250_000, 500_000, 900_000], f", {g}::INTEGER AS cells_an_axis") for g in (4, 8, 16, 32))
ORACLE["w11_motivating_uses"] = " UNION ALL ".join(
    _USES.format(use=use, ranked=ranked)
    for use, ranked in (
        ("customers_to_plan", ranked_sql("customer2", _distance_sql((0.7, 0.3)), _NINTHS)),
        ("buyers", ranked_sql("", SCORES["dist"][1], _NINTHS, _unit_sql("SELECT count(*)::DOUBLE AS x0, sum(o_totalprice::DECIMAL(18,2))::DOUBLE AS x1 FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) GROUP BY o_custkey"), "buyers")),
        ("orders_to_market", ranked_sql("orders2", _sites_sql("least", [(0.2, 0.2), (0.8, 0.2), (0.2, 0.8), (0.8, 0.8)]), _NINTHS)),
    )
)


def _share_sql(d: int, points: str) -> str:
    cell = "0::BIGINT"
    for i in range(min(4, d)):
        cell = f"({cell}) * 4 + floor(least(c{i} * 4, 3.0))::BIGINT"
    boxes = f"SELECT {cell} AS cell, count(*)::BIGINT AS cnt, {', '.join(f'min(c{i}) AS lo{i}, max(c{i}) AS hi{i}' for i in range(d))} FROM ({points}) AS p GROUP BY 1"
    return f"(WITH e AS ({_interval_sql(boxes, d)}), b AS ({_ONE_WINDOW}) SELECT {d}::INTEGER AS d, count(*)::BIGINT AS tiles, count(*) FILTER (f_hi >= l AND f_lo <= u)::BIGINT AS kept FROM e, b)"


ORACLE["w12_high_dimensions"] = " UNION ALL ".join([*(_share_sql(d, D.normalised_sql(f"lineitem{d}")) for d in (2, 3, 4)), _share_sql(64, f"SELECT {', '.join(f'embedding[{i + 1}]::DOUBLE AS c{i}' for i in range(64))} FROM embeddings")])
for _name, (_fn, _sql) in workloads.ANSWERS.items():
    query(_name, _sql)(_fn)
for _name, _fn in workloads.WORKLOADS.items():
    query(_name)(_fn)
