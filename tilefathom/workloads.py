"""The experiments: cost of each method against one parameter, over query points drawn like the data, on trees of the source's page size.

Every experiment is a table of runs, one row for each method, setting and query point, with the answer and the costs; the w.. queries average the costs, the a.. queries return the
answers, which SQL can check. Runs are dealt to tasks: each gets the packed set (checked, MOST_PAGE_ROWS rows at most) by a shuffle, none of it by the driver, and walks it node by node as the measures demand.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.ranks import Phi, ppm
from .functions.scores import Score
from .operators import histogram as H
from .operators.batch import window_batch
from .operators.exact import Answer, answers, select_quantiles
from .operators.metered import Walk, contour_floor, rank_error, search_regions
from .operators.sweep import ordered_sweep_batch
from .plans.frontier import window_bounds
from .plans.meter import CostReport
from .sources import datasets as D
from .sources.points import PointSet
from .sources.tables import table
from .sources.tiles import Pages, TileTree, grid_cell

#: query points for each experimental point, as in the source; n is a parameter for quicker runs
N_QUERIES = 100
#: points of the largest uniform set, as in the source; smaller tables make smaller sets
MOST_POINTS = 600_000
METHODS = ("sweep", "secant", "prune", "prune_low")
COSTS = ("nodes", "buffered", "leaves", "cpu_ms", "peak_percent")


def query_points(ps: PointSet, n: int = N_QUERIES) -> list[tuple[float, ...]]:
    """Rows of the set as query points: those with key = 7 modulo a hundredth of the rows, the first n by key."""
    step = max(1, ps.n // 100)
    rows = ps.df.filter(F.pmod(F.col("key"), F.lit(step)) == 7 % step).orderBy("key").limit(n).select(*ps.dims).collect()
    return [tuple(r) for r in rows]


def run_method(walk: Walk, method: str, phis: list[Phi], eps: Phi = 0, reuse: bool = True, pick: str = "max_component") -> tuple[list[float], CostReport]:
    if method == "sweep":
        return walk.sweep(phis, eps)
    if method == "secant":
        return walk.secant(phis, eps, reuse=reuse)
    return walk.prune(phis, "low" if method == "prune_low" else "both", eps, pick, reuse)


@dataclass(frozen=True)
class Run:
    """One method on one tree with one score. `setting` is what the experiment varies."""

    setting: str
    method: str
    query: int
    score: Score
    phis: tuple[Phi, ...] = ("0.5",)
    eps: Phi = 0
    reuse: bool = True
    pick: str = "max_component"
    counted: bool = True


_LONGS, _DOUBLES = pa.list_(pa.int64()), pa.list_(pa.float64())
_RUN = pa.schema({"setting": pa.string(), "method": pa.string(), "query": pa.int32(), "phi_ppm": _LONGS, "value": _DOUBLES, "nodes": pa.int64(), "buffered": pa.int64(), "leaves": pa.int64(), "cpu_ms": pa.float64(), "peak_percent": pa.float64(), "rank_error": pa.float64(), "floor": pa.int64()})
RUN = "setting string, method string, query int, phi_ppm array<long>, value array<double>, nodes long, buffered long, leaves long, cpu_ms double, peak_percent double, rank_error double, floor long"


def dealt(runs: list[Run], tasks: int) -> list[list[Run]]:
    """The runs of each task, those of a score side by side: whole scores in turn, or even shares of the runs where scores are fewer than tasks."""
    by: dict[int, list[Run]] = {}
    for r in runs:
        by.setdefault(id(r.score), []).append(r)
    groups = list(by.values())
    if len(groups) >= tasks:
        return [[r for own in groups[task::tasks] for r in own] for task in range(tasks)]
    rows = [r for own in groups for r in own]
    return [rows[len(rows) * task // tasks : len(rows) * (task + 1) // tasks] for task in range(tasks)]


def measured(tt: TileTree, runs: list[Run]) -> DataFrame:
    """The runs with answers and costs, dealt to as many tasks as there are cores. The runs of a score share one walk: its points are scored and sorted once."""
    tasks = max(1, min(len(runs), tt.spark.sparkContext.defaultParallelism))
    shares = dealt(runs, tasks)

    def work(tree: TileTree, pages: Pages, task: int) -> list[tuple]:
        blind, rows, exact, guessed = tree.without_counts(), [], None, None
        for r in shares[task]:
            if exact is None or exact.score is not r.score:
                exact = guessed = None  # the last score's arrays go first
                exact, guessed = Walk(tree, pages, r.score), Walk(blind, pages, r.score)
            values, cost = run_method((exact if r.counted else guessed).forget(), r.method, list(r.phis), r.eps, r.reuse, r.pick)
            error = max(rank_error(exact, p, v) for p, v in zip(r.phis, values, strict=True))
            rows.append((r.setting, r.method, r.query, [ppm(p) for p in r.phis], values, cost.node_accesses, cost.buffered_accesses, cost.distinct_leaves, cost.cpu_ms, cost.peak_share(tree.n + tree.nodes), error, contour_floor(exact, values[0])))
        return rows

    return tt.on_pages(tasks, work, _RUN)


_RUNS: dict[tuple, DataFrame] = {}


def _once(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    """A table of runs, made once in a session and read by the queries of costs and of answers."""
    from .sources.tables import work_path

    key = (spark.sparkContext.applicationId, *key)
    for k in [k for k in _RUNS if k[0] != key[0]]:
        del _RUNS[k]
    if key not in _RUNS:
        path = work_path(spark, f"runs-{uuid.uuid4().hex[:6]}")
        make().write.parquet(path)
        _RUNS[key] = spark.read.parquet(path)
    return _RUNS[key]


def _united(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def unit_rows(spark: SparkSession, sf_dir: str) -> int:
    """A twelfth of the largest uniform set: 50,000 where lineitem has 600,000 rows or more."""
    return min(MOST_POINTS, table(spark, sf_dir, "lineitem").count()) // 12


UNIT_SQL = f"SELECT least(count(*), {MOST_POINTS}) // 12 FROM lineitem"


def _runs_over(tt: TileTree, ps: PointSet, n: int, settings: list[tuple[str, dict]], methods=METHODS) -> DataFrame:
    scores = [Score.distance(q) for q in query_points(ps, n)]
    return measured(tt, [Run(name, m, i, f, **options) for name, options in settings for m in methods for i, f in enumerate(scores)])


# -- tables of runs


def runs_by_phi(spark: SparkSession, sf_dir: str, n: int = N_QUERIES, phis=("0.01", "0.1", "0.3", "0.5", "0.7", "0.9", "0.99")) -> DataFrame:
    parts = [_runs_over(D.page_tree(spark, sf_dir, s), D.point_set(spark, sf_dir, s), n, [(p, {"phis": (p,)}) for p in phis]).withColumn("set_name", F.lit(s)) for s in ("orders2", "events2")]
    return _united(parts)


def runs_by_n(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    unit = unit_rows(spark, sf_dir)
    return _united([_runs_over(D.uniform_tree(spark, sf_dir, m * unit, 2), D.uniform_set(spark, sf_dir, m * unit, 2), n, [(str(m), {})]).withColumn("points", F.lit(m * unit)) for m in (1, 2, 4, 8, 12)])


def runs_by_d(spark: SparkSession, sf_dir: str, n: int = N_QUERIES, dims=(2, 3, 4)) -> DataFrame:
    rows = 4 * unit_rows(spark, sf_dir)
    return _united([_runs_over(D.uniform_tree(spark, sf_dir, rows, d), D.uniform_set(spark, sf_dir, rows, d), n, [(str(d), {})]) for d in dims])


def runs_by_eps(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    rows = 4 * unit_rows(spark, sf_dir)
    return _runs_over(D.uniform_tree(spark, sf_dir, rows, 2), D.uniform_set(spark, sf_dir, rows, 2), n, [(e, {"eps": e}) for e in ("0.0001", "0.001", "0.01", "0.1")], ("sweep", "secant", "prune"))


def runs_by_sites(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    tt, points = D.page_tree(spark, sf_dir, "events2"), query_points(D.point_set(spark, sf_dir, "events2"), max(64, n))
    sites = lambda i, m: [points[(i + 7 * j) % len(points)] for j in range(m)]
    return measured(tt, [Run(str(m), method, i, Score.nearest_site(sites(i, m))) for m in (1, 2, 4, 8, 16, 32) for method in ("sweep", "secant", "prune") for i in range(n)])


def runs_without_counts(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    """Counts guessed from the level: on packed tiles, which are all about full, and on grid cells, whose counts differ."""
    parts = []
    for s, layout in (("orders2", "str"), ("events2", "str"), ("orders2", "cells"), ("events2", "cells")):
        settings = [(p, {"phis": (p,), "counted": False}) for p in ("0.01", "0.1", "0.3", "0.5", "0.7", "0.9", "0.99")]
        parts.append(_runs_over(D.page_tree(spark, sf_dir, s, layout), D.point_set(spark, sf_dir, s), n, settings, ("prune",)).withColumns({"set_name": F.lit(s), "layout": F.lit(layout)}))
    return _united(parts)


NINE = tuple(f"0.{i}" for i in range(1, 10))


def runs_of_batches(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    settings = [("together", {"phis": NINE}), *[("alone", {"phis": (p,)}) for p in NINE]]
    return _runs_over(D.page_tree(spark, sf_dir, "orders2"), D.point_set(spark, sf_dir, "orders2"), n, settings, ("sweep", "secant", "prune"))


CORNERS = [(0.25, 0.25), (0.75, 0.25), (0.25, 0.75), (0.75, 0.75)]


def runs_of_other_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    named = (("furthest", Score.furthest_site(CORNERS)), ("sum", Score.linear()), ("difference", Score.linear((1, -2))))
    return _united([measured(D.page_tree(spark, sf_dir, s), [Run(name, m, i, f, (p,)) for i, (name, f) in enumerate(named) for p in ("0.1", "0.5", "0.9") for m in METHODS]).withColumn("set_name", F.lit(s)) for s in ("orders2", "events2")])


def runs_of_rules(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _runs_over(D.page_tree(spark, sf_dir, "orders2"), D.point_set(spark, sf_dir, "orders2"), n, [(rule, {"pick": rule}) for rule in ("max_component", "both_sides", "widest", "random", "fifo")], ("prune",))


# -- costs


def _means(runs: DataFrame, *by: str) -> DataFrame:
    return runs.groupBy(*by, "method").agg(F.count("*").alias("queries"), *[F.avg(c).alias(c) for c in COSTS])


def cost_by_phi(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    runs = _once(spark, (sf_dir, "phi", n), lambda: runs_by_phi(spark, sf_dir, n))
    return _means(runs, "set_name", "setting").withColumn("phi", F.col("setting").cast("double")).drop("setting")


def cost_by_n(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _means(_once(spark, (sf_dir, "n", n), lambda: runs_by_n(spark, sf_dir, n)), "points")


def cost_by_d(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    runs = _once(spark, (sf_dir, "d", n), lambda: runs_by_d(spark, sf_dir, n))
    return _means(runs, "setting").withColumn("d", F.col("setting").cast("int")).drop("setting")


def cost_by_eps(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    runs = _once(spark, (sf_dir, "eps", n), lambda: runs_by_eps(spark, sf_dir, n))
    return _means(runs, "setting").withColumn("eps", F.col("setting").cast("double")).drop("setting")


def cost_by_sites(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    runs = _once(spark, (sf_dir, "sites", n), lambda: runs_by_sites(spark, sf_dir, n))
    return _means(runs, "setting").withColumn("sites", F.col("setting").cast("int")).drop("setting")


def error_without_counts(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    runs = _once(spark, (sf_dir, "blind", n), lambda: runs_without_counts(spark, sf_dir, n))
    return runs.groupBy("set_name", "layout", F.col("phi_ppm")[0].alias("phi_ppm")).agg(F.avg("rank_error").alias("rank_error"), F.max("rank_error").alias("largest"))


def batch_reuse(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    """(method, reuse, nodes): accesses for nine fractions, with and without reuse."""
    runs = _once(spark, (sf_dir, "batch", n), lambda: runs_of_batches(spark, sf_dir, n))
    return runs.groupBy("method", "query", (F.col("setting") == "together").alias("reuse")).agg(F.sum("nodes").alias("nodes")).groupBy("method", "reuse").agg(F.avg("nodes").alias("nodes"))


def other_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Node accesses for furthest-site and weighted-sum scores."""
    runs = _once(spark, (sf_dir, "scores"), lambda: runs_of_other_scores(spark, sf_dir))
    return runs.select("set_name", F.col("setting").alias("score"), "method", F.col("phi_ppm")[0].alias("phi_ppm"), "nodes")


def opening_orders(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    """Node accesses of pruning under other rules for the node to open next, and the floor of leaves that no method avoids."""
    runs = _once(spark, (sf_dir, "rules", n), lambda: runs_of_rules(spark, sf_dir, n))
    return runs.groupBy(F.col("setting").alias("rule")).agg(F.avg("nodes").alias("nodes"), F.avg("floor").alias("floor"))


def progress(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, step, nodes, eps): the tolerance reached after so many node accesses, for one typical query."""
    tt, score = D.page_tree(spark, sf_dir, "orders2"), Score.distance(query_points(D.point_set(spark, sf_dir, "orders2"), 1)[0])
    methods = ("sweep", "secant", "prune")

    def work(tree: TileTree, pages: Pages, task: int) -> list[tuple]:
        _, report = getattr(Walk(tree, pages, score), methods[task])(["0.5"], progressive=True)
        return [(methods[task], i, nodes, eps) for i, (nodes, eps, _) in enumerate(report.progress)]

    return tt.on_pages(len(methods), work, pa.schema({"method": pa.string(), "step": pa.int32(), "nodes": pa.int64(), "eps": pa.float64()}))


def regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    phis = ("0.1", "0.5", "0.9")

    def work(tree: TileTree, pages: Pages, task: int) -> list[tuple]:
        return [(float(phis[task]), m, leaves) for m, leaves in search_regions(Walk(tree, pages, Score.distance((0.5, 0.5))), phis[task])]

    return D.page_tree(spark, sf_dir, "orders2").on_pages(len(phis), work, pa.schema({"phi": pa.float64(), "method": pa.string(), "leaves": pa.int64()}))


# -- answers of the same runs


def _answers(runs: DataFrame, *by: str) -> DataFrame:
    return runs.select(*by, "setting", "method", "query", F.explode(F.arrays_zip("phi_ppm", "value")).alias("a")).select(*by, "setting", "method", "query", "a.phi_ppm", "a.value")


def _drawn_sql(points: str, score: str, n: int = N_QUERIES) -> str:
    """(query, value, rn, n): all scores of the query points of a set, ranked."""
    step = "(SELECT greatest(1, count(*) // 100) FROM p)"
    drawn = f"SELECT *, row_number() OVER (ORDER BY key) - 1 AS query FROM p WHERE key % {step} = 7 % {step} ORDER BY key LIMIT {n}"
    return f"WITH p AS ({points}), q AS ({drawn}), f AS (SELECT q.query, {score} AS value FROM p, q) SELECT query, value, row_number() OVER (PARTITION BY query ORDER BY value) AS rn, count(*) OVER (PARTITION BY query) AS n FROM f"


def _gap_sql(d: int) -> str:
    return "sqrt(" + " + ".join(f"(p.c{i} - q.c{i}) * (p.c{i} - q.c{i})" for i in range(d)) + ")"


def _values(items) -> str:
    return ", ".join(f"({x})" for x in items)


def _answers_sql(ranked: str, settings: list[tuple[str, int]], methods, extra: str = "") -> str:
    wanted = _values(f"'{s}', {p}" for s, p in settings)
    return f"SELECT {extra}w.setting, m.method, r.query::INTEGER AS query, w.phi_ppm::BIGINT AS phi_ppm, r.value FROM ({ranked}) AS r JOIN (VALUES {wanted}) AS w(setting, phi_ppm) ON r.rn = greatest(1, (w.phi_ppm::BIGINT * r.n + 999999) // 1000000), (VALUES {_values(repr(m) for m in methods)}) AS m(method)"


def answers_by_phi(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "phi", n), lambda: runs_by_phi(spark, sf_dir, n)), "set_name")


def answers_by_n(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "n", n), lambda: runs_by_n(spark, sf_dir, n)))


def answers_by_d(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "d", n), lambda: runs_by_d(spark, sf_dir, n)))


def answers_by_eps(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    """The rank error of each answer within the tolerance, beside the exact answer: (setting, method, query, n_points, exact, within)."""
    rows = 4 * unit_rows(spark, sf_dir)
    runs = _once(spark, (sf_dir, "eps", n), lambda: runs_by_eps(spark, sf_dir, n))
    loose = runs.select("setting", "method", "query", (F.col("rank_error") <= F.col("setting").cast("double") + 1e-12).alias("within"))
    exact = _once(spark, (sf_dir, "d", n), lambda: runs_by_d(spark, sf_dir, n)).filter("setting = '2' and method = 'prune'").select("query", F.col("value")[0].alias("exact"))
    return loose.join(F.broadcast(exact), "query").select("setting", "method", "query", F.lit(rows).cast("long").alias("points"), "exact", "within")


def answers_of_batches(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "batch", n), lambda: runs_of_batches(spark, sf_dir, n)))


def answers_of_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "scores"), lambda: runs_of_other_scores(spark, sf_dir)), "set_name")


def answers_of_rules(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "rules", n), lambda: runs_of_rules(spark, sf_dir, n)))


def answers_by_sites(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return _answers(_once(spark, (sf_dir, "sites", n), lambda: runs_by_sites(spark, sf_dir, n)))


def _phi_settings(phis) -> list[tuple[str, int]]:
    return [(p, ppm(p)) for p in phis]


def _scores_sql(s: str) -> str:
    gaps = [f"sqrt((c0 - {x}) * (c0 - {x}) + (c1 - {y}) * (c1 - {y}))" for x, y in CORNERS]
    scores = (f"greatest({', '.join(gaps)})", "1.0::DOUBLE * c0 + 1.0::DOUBLE * c1", "1.0::DOUBLE * c0 + (-2.0)::DOUBLE * c1")
    parts = []
    for i, (name, f) in enumerate(zip(("furthest", "sum", "difference"), scores, strict=True)):
        ranked = f"SELECT {i} AS query, {f} AS value, row_number() OVER (ORDER BY {f}) AS rn, count(*) OVER () AS n FROM ({D.normalised_sql(s)}) AS p"
        parts.append(_answers_sql(ranked, [(name, ppm(p)) for p in ("0.1", "0.5", "0.9")], METHODS, f"'{s}' AS set_name, "))
    return " UNION ALL ".join(parts)


def _sites_sql() -> str:
    step = "(SELECT greatest(1, count(*) // 100) FROM p)"
    drawn = f"SELECT c0, c1, row_number() OVER (ORDER BY key) - 1 AS i FROM p WHERE key % {step} = 7 % {step} ORDER BY key LIMIT {N_QUERIES}"
    sites = "SELECT m.m, a.i AS query, b.c0, b.c1 FROM q AS a, (VALUES (1), (2), (4), (8), (16), (32)) AS m(m), unnest(range(m.m)) AS t(j) JOIN q AS b ON b.i = (a.i + 7 * j) % (SELECT count(*) FROM q)"
    ranked = "SELECT m, query, value, row_number() OVER (PARTITION BY m, query ORDER BY value) AS rn, count(*) OVER (PARTITION BY m, query) AS n FROM f"
    return f"WITH p AS ({D.normalised_sql('events2')}), q AS ({drawn}), s AS ({sites}), f AS (SELECT s.m, s.query, p.key, min(sqrt((p.c0 - s.c0) * (p.c0 - s.c0) + (p.c1 - s.c1) * (p.c1 - s.c1))) AS value FROM p, s GROUP BY 1, 2, 3), r AS ({ranked}) SELECT m::VARCHAR AS setting, x.method, query::INTEGER AS query, 500000::BIGINT AS phi_ppm, value FROM r, (VALUES ('sweep'), ('secant'), ('prune')) AS x(method) WHERE rn = greatest(1, (n + 1) // 2)"


_HALF = lambda name: [(name, 500_000)]
_UNIFORM = lambda m, d: D.uniform_sql(f"{m} * ({UNIT_SQL})", d)

#: queries of answers with their SQL
ANSWERS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "a01_answers_by_phi": (answers_by_phi, " UNION ALL ".join("(" + _answers_sql(_drawn_sql(D.normalised_sql(s), _gap_sql(2)), _phi_settings(("0.01", "0.1", "0.3", "0.5", "0.7", "0.9", "0.99")), METHODS, f"'{s}' AS set_name, ") + ")" for s in ("orders2", "events2"))),
    "a02_answers_by_n": (answers_by_n, " UNION ALL ".join("(" + _answers_sql(_drawn_sql(_UNIFORM(m, 2), _gap_sql(2)), _HALF(m), METHODS) + ")" for m in (1, 2, 4, 8, 12))),
    "a03_answers_by_d": (answers_by_d, " UNION ALL ".join("(" + _answers_sql(_drawn_sql(_UNIFORM(4, d), _gap_sql(d)), _HALF(d), METHODS) + ")" for d in (2, 3, 4))),
    "a04_answers_by_eps": (answers_by_eps, f"SELECT e.setting, m.method, r.query::INTEGER AS query, r.n::BIGINT AS points, r.value AS exact, true AS within FROM ({_drawn_sql(_UNIFORM(4, 2), _gap_sql(2))}) AS r, (VALUES ('0.0001'), ('0.001'), ('0.01'), ('0.1')) AS e(setting), (VALUES ('sweep'), ('secant'), ('prune')) AS m(method) WHERE r.rn = greatest(1, (r.n + 1) // 2)"),
    "a06_answers_by_sites": (answers_by_sites, _sites_sql()),
    "a08_answers_of_batches": (answers_of_batches, _answers_sql(_drawn_sql(D.normalised_sql("orders2"), _gap_sql(2)), [(s, ppm(p)) for s in ("together", "alone") for p in NINE], ("sweep", "secant", "prune"))),
    "a10_answers_of_scores": (answers_of_scores, " UNION ALL ".join(_scores_sql(s) for s in ("orders2", "events2"))),
    "a14_answers_of_rules": (answers_of_rules, _answers_sql(_drawn_sql(D.normalised_sql("orders2"), _gap_sql(2)), [(r, 500_000) for r in ("max_component", "both_sides", "widest", "random", "fifo")], ("prune",))),
}


# -- the rest


def histogram_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reported tolerance of histogram answers against the number of cells."""
    ps, score = D.point_set(spark, sf_dir, "events2"), Score.distance((0.5, 0.5))
    return _united([H.histogram_quantiles(H.score_intervals(H.build_histogram(ps, g), score, 2), ["0.25", "0.5", "0.9"], ps.n).withColumn("cells_an_axis", F.lit(g)) for g in (4, 8, 16, 32)])


def motivating_uses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances of customers to a new plan, of buyers by orders and spend, and of orders to the nearest of four markets: deciles of each."""
    phis = [f"0.{i}" for i in range(1, 10)]
    out = answers(spark, window_batch(D.tile_tree(spark, sf_dir, "customer2"), Score.distance((0.7, 0.3)), phis), use="customers_to_plan")
    out = out.unionByName(answers(spark, select_quantiles(D.customer_orders(spark, sf_dir), Score.distance((0.5, 0.5)), phis), use="buyers"))
    return out.unionByName(answers(spark, window_batch(D.tile_tree(spark, sf_dir, "orders2"), Score.nearest_site([(0.2, 0.2), (0.8, 0.2), (0.2, 0.8), (0.8, 0.8)]), phis), use="orders_to_market"))


def _vectors(spark: SparkSession, sf_dir: str) -> PointSet:
    return PointSet.from_df(table(spark, sf_dir, "embeddings"), [F.col("embedding")[i] for i in range(64)], "vec_id", normalize=False)


def high_dimensions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(d, tiles, kept): tiles that one prune keeps, on a grid of four cells along each of the first four axes at most; in 64 dimensions all, which is when a plain selection takes over.
    Manifest, intervals and window are tables here."""
    parts = []
    for d, ps in [*((d, D.point_set(spark, sf_dir, f"lineitem{d}")) for d in (2, 3, 4)), (64, _vectors(spark, sf_dir))]:
        boxes = ps.df.groupBy(grid_cell(ps.dims[:4], 4).alias("cell")).agg(F.count("*").alias("cnt"), *[f(c).alias(f"{s}{i}") for i, c in enumerate(ps.dims) for s, f in (("lo", F.min), ("hi", F.max))])
        entries = H.score_intervals(boxes, Score.distance((0.5,) * d), d)
        window = F.broadcast(window_bounds(entries, [(500_000, max(1, (ps.n + 1) // 2))]))
        # one window: a broadcast of one row
        kept = entries.join(window, F.col("cnt") > 0).agg(F.count("*").alias("tiles"), F.count_if((F.col("f_hi") >= F.col("l")) & (F.col("f_lo") <= F.col("u"))).alias("kept"))
        parts.append(kept.select(F.lit(d).alias("d"), "tiles", "kept"))
    return _united(parts)


def sweep_batch(tt: TileTree, score: Score, phis: list[Phi]) -> list[Answer]:
    return ordered_sweep_batch(tt, score, phis)


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "w01_cost_by_phi": cost_by_phi,
    "w02_cost_by_n": cost_by_n,
    "w03_cost_by_d": cost_by_d,
    "w04_cost_by_eps": cost_by_eps,
    "w05_progress": progress,
    "w06_cost_by_sites": cost_by_sites,
    "w07_error_without_counts": error_without_counts,
    "w08_batch_reuse": batch_reuse,
    "w09_histogram_cells": histogram_cells,
    "w10_other_scores": other_scores,
    "w11_motivating_uses": motivating_uses,
    "w12_high_dimensions": high_dimensions,
    "w13_regions": regions,
    "w14_opening_orders": opening_orders,
}
