import heapq

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tilefathom.functions.ranks import RankWindow, ppm, target_rank
from tilefathom.functions.scores import Score
from tilefathom.operators import sketch
from tilefathom.operators.counting import count_at_most, counts_at_most, rank_of, snap
from tilefathom.operators.exact import brute_force, rank_interval, select_ranks, with_ranks
from tilefathom.operators.metered import Walk, contour_floor, rank_error, search_regions
from tilefathom.operators.prune import WaveReport, quantile, rank_prune
from tilefathom.operators.secant import probes
from tilefathom.operators.sweep import ordered_sweep_batch
from tilefathom.plans.frontier import Frontier
from tilefathom.sources import datasets as D
from tilefathom.sources.points import PointSet
from tilefathom.sources.tiles import bound_slack, build_tiles, check_bounds, check_tree

from .test_core import SCORES, SITES

PHIS = [0, 0.01, 0.07, 0.25, 0.5, 0.75, 0.9, 0.99, 1]


def point_set(spark, x, **options):
    return PointSet.from_df(spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "key long, " + ", ".join(f"x{i} double" for i in range(x.shape[1]))), [f"x{i}" for i in range(x.shape[1])], "key", **options)


def expected(ps, score, phis=PHIS):
    x = ps.df.select(*ps.dims).toPandas().to_numpy()
    f = np.sort(score.of(x))
    return [float(f[target_rank(p, len(f)) - 1]) for p in phis]


@pytest.fixture(scope="module")
def uniform(spark):
    ps = point_set(spark, np.random.default_rng(0).uniform(-3, 5, (3000, 2)))
    ps.df.cache()
    return ps, build_tiles(ps, 60, 8)


@pytest.fixture(scope="module")
def lattice(spark):
    ps = point_set(spark, np.random.default_rng(1).integers(0, 7, (800, 2)).astype(float))
    ps.df.cache()
    return ps, build_tiles(ps, 40, 4)


@pytest.mark.parametrize("layout", ["str", "morton", "grid", "cells"])
def test_trees_are_sound(spark, uniform, layout):
    ps, _ = uniform
    tt = build_tiles(ps, 60, 8, layout)
    assert check_tree(tt).count() == 0 and tt.levels[0].cnt.sum() == ps.n and len(tt.levels[-1]) == 1
    assert all(check_bounds(tt, s).count() == 0 for s in SCORES[:3])
    assert bound_slack(tt, SCORES[0]).filter("slack < 0").count() == 0
    assert quantile(tt, SCORES[0], 0.5, "prune").value == expected(ps, SCORES[0], [0.5])[0]
    assert tt.manifest().filter("level = 0").count() == len(tt.ids) and tt.stats().count() == tt.height


@pytest.mark.parametrize("which", ["uniform", "lattice"])
@pytest.mark.parametrize("score", SCORES)
def test_metered_methods_are_exact(request, which, score):
    ps, tt = request.getfixturevalue(which)
    walk = Walk(tt, tt.pages(), score)
    want = expected(ps, score)
    assert walk.sweep(PHIS)[0] == want
    for rule in ("none", "illinois", "bisect"):
        assert walk.secant(PHIS, accelerate=rule)[0] == want
    for sides in ("both", "low"):
        assert walk.prune(PHIS, sides)[0] == want
        assert [walk.prune([p], sides)[0][0] for p in PHIS] == want
    for pick in ("fifo", "random", "widest", "both_sides"):
        assert walk.prune([0.3, 0.8], pick=pick)[0] == expected(ps, score, [0.3, 0.8])


@pytest.mark.parametrize("method", ["auto", "select", "window", "prune", "prune_low", "secant", "sweep"])
def test_wave_methods_are_exact(uniform, lattice, method):
    options = {"finish_rows": 100} if method in ("prune", "prune_low", "secant") else {}
    for ps, tt in (uniform, lattice):
        for score, phis in ((SCORES[0], [0, 0.07, 0.5, 0.9, 1]), (SCORES[7], [0.25, 0.99]), (SCORES[9], [0.5]), (SCORES[10], [0.5])):
            assert [quantile(tt, score, p, method, **options).value for p in phis] == expected(ps, score, phis)


def test_selection_narrows_and_survives_ties(spark):
    rng = np.random.default_rng(5)
    for x in (rng.normal(size=5000), rng.integers(0, 3, 5000).astype(float), np.zeros(500)):
        frame = spark.createDataFrame([(float(v),) for v in x], "score double").repartition(4)
        ks = [1, len(x) // 3, len(x) // 2, len(x)]
        assert select_ranks(frame, ks, finish_rows=50) == [float(np.sort(x)[k - 1]) for k in ks]
        assert rank_interval(frame, float(np.sort(x)[10])) == (int((x < np.sort(x)[10]).sum()) + 1, int((x <= np.sort(x)[10]).sum()))


def test_tied_rows_are_spread(spark):
    """Nine rows of ten with one value: no partition of the sorted rows holds more than a few times its share."""
    rows = spark.range(80_000).select(F.when(F.col("id") % 10 > 0, 0.5).otherwise(F.rand(1)).alias("v"))
    ranked = with_ranks(rows, [], ["v"])
    assert ranked.agg(F.countDistinct("rank"), F.max("rank")).first() == (80_000, 80_000)
    sizes = [r["count"] for r in spark.read.parquet(ranked.inputFiles()[0].rsplit("/", 1)[0]).groupBy("__part").count().collect()]
    assert max(sizes) <= 3 * 80_000 / len(sizes)


def test_a_node_is_always_left_to_open(uniform, monkeypatch):
    """With distinct scores an unsettled frontier has a node that overlaps the preferred end."""
    _, tt = uniform
    pick = Frontier.pick

    def checked(self, rule, phi, sides, rng):
        nodes = self.level >= 0
        end = self.f_hi >= self.f_lo[self.high_entry()] if sides == "both" and phi > 0.5 else self.f_lo <= self.f_hi[self.low_entry()]
        assert (nodes & end).any()
        return pick(self, rule, phi, sides, rng)

    monkeypatch.setattr(Frontier, "pick", checked)
    walk = Walk(tt, tt.pages(), SCORES[0])
    for phi in (0.05, 0.3, 0.5, 0.8):
        for sides in ("both", "low"):
            walk.prune([phi], sides)


def test_compaction(spark):
    x = np.random.default_rng(9).uniform(size=(700, 2))
    first, second = point_set(spark, x[:400], normalize=False), point_set(spark, x[400:], normalize=False)
    tt = build_tiles(first, 50, 4).append(second, 50).compact(50)
    assert check_tree(tt).count() == 0 and tt.n == 700 and len(tt.ids) <= 25


def test_brute_force_and_group_ranks(spark, lattice):
    ps, _ = lattice
    assert [r.value for r in brute_force(ps, SCORES[0], PHIS).orderBy("k", "phi_ppm").collect()] == expected(ps, SCORES[0])
    frame = spark.createDataFrame([(i % 3, float(i * 7 % 100)) for i in range(300)], "g int, v double")
    got = with_ranks(frame, ["g"], ["v"]).collect()
    for g in range(3):
        own = sorted((r.v, r["rank"]) for r in got if r.g == g)
        assert [r for _, r in own] == list(range(1, 101)) and [v for v, _ in own] == sorted(v for v, _ in own)


def test_counting(uniform):
    ps, tt = uniform
    f = SCORES[0].of(tt.pages().points)
    lams = [0.1, 0.3, 0.5, 9.0, -1.0]
    assert counts_at_most(tt, SCORES[0], lams) == [int((f <= x).sum()) for x in lams]
    assert count_at_most(tt, SCORES[0], 0.3) == int((f <= 0.3).sum())
    assert snap(tt, SCORES[0], 0.3) == f[f <= 0.3].max()
    p = tt.pages().points[17]
    value, first, last = rank_of(tt, SCORES[0], p)
    assert first == int((f < value).sum()) + 1 and last == int((f <= value).sum())


def test_probes_keep_the_rank_in_the_bracket(uniform):
    _, tt = uniform
    k, low, high = target_rank(0.25, tt.n), -1.0, 9.0
    for _, lam, count, tiles in probes(tt, SCORES[0], 0.25):
        assert low <= lam <= high and tiles <= len(tt.ids)
        low, high = (lam, high) if count < k else (low, lam)
    assert count == k


@pytest.mark.parametrize("eps", [0.0001, 0.001, 0.01, 0.1])
def test_tolerance(uniform, eps):
    ps, tt = uniform
    walk = Walk(tt, tt.pages(), SCORES[0])
    f = np.sort(SCORES[0].of(tt.pages().points))
    for phi in (0.3, 0.5, 0.9):
        w = RankWindow.of(phi, eps, tt.n)
        values = [walk.sweep([phi], eps)[0][0], walk.secant([phi], eps)[0][0], walk.prune([phi], eps=eps)[0][0], quantile(tt, SCORES[0], phi, "prune", eps=eps).value, quantile(tt, SCORES[0], phi, "secant", eps=eps).value, quantile(tt, SCORES[0], phi, "sweep", eps=eps).value]
        for v in values:
            assert w.holds(int((f < v).sum()) + 1, int((f <= v).sum()))
    exact, loose = walk.prune([0.5])[1], walk.prune([0.5], eps=0.1)[1]
    assert loose.node_accesses <= exact.node_accesses


def test_progress(uniform):
    _, tt = uniform
    walk = Walk(tt, tt.pages(), SCORES[0])
    f = np.sort(SCORES[0].of(tt.pages().points))
    for run in (walk.sweep, walk.secant, walk.prune):
        _, report = run([0.5], progressive=True)
        eps = [e for _, e, _ in report.progress]
        assert eps[-1] <= 1e-3 and report.node_accesses >= report.progress[-1][0]
    for _, e, v in walk.prune([0.5], progressive=True)[1].progress:
        assert abs((f <= v).sum() / tt.n - 0.5) <= e + 1e-9


def test_batch_opens_no_node_twice_and_costs_less(uniform):
    _, tt = uniform
    walk = Walk(tt, tt.pages(), SCORES[0])
    phis = [i / 10 for i in range(1, 10)]
    alone = lambda run, **o: sum(run([p], **o)[1].node_accesses for p in phis)
    batch = walk.prune(phis)[1]
    assert batch.node_accesses <= tt.nodes and batch.node_accesses <= alone(walk.prune)
    assert walk.secant(phis)[1].node_accesses <= alone(walk.secant)
    assert walk.sweep(phis)[1].node_accesses == walk.sweep([0.9])[1].node_accesses
    assert [a.value for a in ordered_sweep_batch(tt, SCORES[0], phis)] == walk.prune(phis)[0]


def test_cost_shape(uniform):
    _, tt = uniform
    walk = Walk(tt, tt.pages(), SCORES[0])
    sweep = [walk.sweep([p])[1].node_accesses for p in (0.1, 0.5, 0.9)]
    prune = [walk.prune([p])[1] for p in (0.1, 0.5, 0.9)]
    assert sweep == sorted(sweep) and all(p.node_accesses <= s for p, s in zip(prune[1:], sweep[1:], strict=True))
    assert all(p.distinct_leaves >= contour_floor(walk, p.value) for p in prune)
    regions = dict(search_regions(walk, 0.5))
    assert regions["floor"] <= regions["prune"] <= regions["sweep"]


def test_without_counts(uniform):
    _, tt = uniform
    exact, plain = Walk(tt, tt.pages(), SCORES[0]), Walk(tt.without_counts(), tt.pages(), SCORES[0])
    for phi in (0.01, 0.5, 0.99):
        assert rank_error(exact, phi, plain.prune([phi])[0][0]) < 0.1


def test_edges(spark):
    one = point_set(spark, np.array([[3.0, 4.0]]))
    same = point_set(spark, np.full((50, 2), 2.0))
    for ps in (one, same):
        tt = build_tiles(ps, 8, 4)
        for method in ("window", "prune", "secant", "sweep", "select"):
            assert quantile(tt, Score.linear((0, 0)), 0.5, method).value == 0.0
            assert quantile(tt, SCORES[0], 1, method).value == expected(ps, SCORES[0], [1])[0]
    rows = spark.createDataFrame([(1, 1.0, None), (2, float("nan"), 1.0), (3, 2.0, 5.0)], "key long, a double, b double")
    with pytest.raises(ValueError):
        PointSet.from_df(rows, ["a", "b"], "key")
    assert PointSet.from_df(rows, ["a", "b"], "key", null_policy="drop").n == 1
    with pytest.raises(ValueError):
        PointSet.from_df(rows.limit(0), ["a", "b"], "key")
    with pytest.raises(TypeError):
        PointSet.from_df(rows.withColumn("s", F.lit("x")), ["s"])


def test_appended_tiles(spark):
    x = np.random.default_rng(8).uniform(size=(900, 2))
    first, second = point_set(spark, x[:600], normalize=False), point_set(spark, x[600:], normalize=False)
    tt = build_tiles(first, 50, 4).append(second, 50)
    assert check_tree(tt).count() == 0 and tt.n == 900
    assert quantile(tt, SCORES[0], 0.5, "prune", finish_rows=50).value == float(np.sort(SCORES[0].of(x))[449])


def test_waves_shrink_and_reader_skips(uniform):
    ps, tt = uniform
    report = WaveReport()
    assert rank_prune(tt, SCORES[0], 0.5, finish_rows=50, report=report).value == expected(ps, SCORES[0], [0.5])[0]
    assert report.waves >= 1 and report.tiles_opened < report.tiles
    widths = [b - a for a, b in report.windows]
    assert widths[-1] <= widths[0]
    plan = tt.scan_scored(np.array([0, 1]), SCORES[0], high=0.2)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "tile_id" in plan.split("PushedFilters")[1] and "PartitionFilters" in plan and "Cartesian" not in plan and "c0" in plan.split("PushedFilters")[1]
    assert SITES


def plain_sweep(walk, k):
    """One point at a time: (value, nodes, leaves, most entries held, progress at fraction 1)."""
    heap, pending, certain, nodes, leaves, peak, progress = [(float(walk.bounds[walk.root[0]][0][0]), *walk.root)], [], [], 0, 0, 0, []
    while heap and len(certain) < k:
        _, level, entry = heapq.heappop(heap)
        nodes, leaves = nodes + 1, leaves + (level == 0)
        for child in walk.tt.children(level, entry) if level else []:
            heapq.heappush(heap, (float(walk.bounds[level - 1][0][child]), level - 1, int(child)))
        for x in [] if level else walk.leaf_scores(entry).tolist():
            heapq.heappush(pending, x)
        reach = heap[0][0] if heap else np.inf
        while pending and (pending[0] < reach or not heap):
            certain.append(heapq.heappop(pending))
        peak = max(peak, len(heap) + len(pending) + max(0, len(certain) - k))
        progress.append((nodes, 1 - len(certain) / walk.tt.n, reach))
    return certain[k - 1], nodes, leaves, peak, progress


@pytest.mark.parametrize("which", ["uniform", "lattice"])
@pytest.mark.parametrize("score", SCORES)
def test_stretches_of_a_sweep_cost_what_single_openings_do(request, which, score):
    _, tt = request.getfixturevalue(which)
    walk = Walk(tt, tt.pages(), score)
    for phi in PHIS:
        (value,), report = walk.sweep([phi])
        assert (value, report.node_accesses, report.distinct_leaves, report.peak_entries) == plain_sweep(walk, target_rank(phi, tt.n))[:4]
    np.testing.assert_allclose(walk.sweep([1], progressive=True)[1].progress, plain_sweep(walk, tt.n)[4], atol=1e-12)


def test_tasks_get_each_page_once(spark, uniform):
    ps, tt = uniform
    wanted = [np.sort(tt.pages().of(leaf), axis=0).tolist() for leaf in range(len(tt.ids))]

    def work(tree, pages, task):
        return [(task, sum(np.sort(pages.of(leaf), axis=0).tolist() == x for leaf, x in enumerate(wanted)))]

    rows = tt.on_pages(3, work, pa.schema({"task": pa.int32(), "right": pa.int64()})).collect()
    assert sorted(map(tuple, rows)) == [(t, len(wanted)) for t in range(3)]


def test_interpolated_quantiles_without_a_table_of_values(spark, uniform, lattice, monkeypatch):
    def refused(*_):
        raise AssertionError("all values in one task")

    monkeypatch.setattr(sketch.F, "percentile", refused)
    one = point_set(spark, np.array([[1.0, 2.0]]))
    for ps in (uniform[0], lattice[0], one):
        f = SCORES[0].of(ps.df.select(*ps.dims).toPandas().to_numpy())
        got = {r["phi_ppm"]: r["value"] for r in sketch.sketch_quantile(ps, SCORES[0], PHIS, "percentile").collect()}
        np.testing.assert_allclose([got[ppm(p)] for p in PHIS], np.quantile(f, PHIS), atol=1e-12)


@pytest.mark.parametrize("n", [5_000_000, 6_000_000, 9_000_000, 36_000_000, 10**9, 10**11])
def test_large_sets_have_tiles_to_prune(n):
    assert 1000 <= n / D.tile_rows_for(n) <= 1_000_000
