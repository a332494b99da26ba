"""The registered experiments take the source's number of query points, its page size, and whole tables."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tilefathom import catalog, workloads
from tilefathom.functions.ranks import target_rank
from tilefathom.functions.scores import Score
from tilefathom.operators.metered import Walk, contour_floor
from tilefathom.plans import frontier as FR
from tilefathom.sources import datasets as D
from tilefathom.sources.points import PointSet
from tilefathom.sources.tiles import TileTree, build_tiles, page_capacity, sort_tile_codes, with_slab

from .conftest import TINY


@pytest.fixture
def runs(monkeypatch):
    """(points of the tree, largest leaf, runs) of each table of runs."""
    seen = []

    def note(tt, own):
        seen.append((tt.n, int(tt.levels[0].cnt.max()), own))
        return tt.spark.createDataFrame([], workloads.RUN)

    monkeypatch.setattr(workloads, "measured", note)
    return seen


def test_hundred_query_points_of_the_same_set(spark, sf, runs):
    workloads.runs_by_phi(spark, sf)
    workloads.runs_by_sites(spark, sf)
    assert all(len(own) % 100 == 0 and {r.query for r in own} == set(range(100)) for _, _, own in runs)
    points = {tuple(r) for r in D.point_set(spark, sf, "orders2").df.select("c0", "c1").collect()}
    assert all(r.score.sites[0] in points for r in runs[0][2])
    assert all(most <= 2 * page_capacity(2)[0] for _, most, _ in runs)


def test_sizes_and_dimensions(spark, sf, runs):
    unit = min(spark.read.parquet(f"{sf}/lineitem.parquet").count(), 600_000) // 12
    workloads.runs_by_n(spark, sf, 3)
    assert [n for n, _, _ in runs] == [m * unit for m in (1, 2, 4, 8, 12)]
    del runs[:]
    workloads.runs_by_d(spark, sf, 3)
    assert [(n, len(own[0].score.sites[0])) for n, _, own in runs] == [(4 * unit, d) for d in (2, 3, 4)]


def test_uniform_sets_are_uniform(spark, sf):
    x = D.uniform_set(spark, sf, 20_000, 3).df.select("c0", "c1", "c2").toPandas().to_numpy()
    assert (0 <= x).all() and (x < 1).all() and len(np.unique(x[:, 0])) > 19_990
    assert np.abs(np.corrcoef(x.T) - np.eye(3)).max() < 0.03
    assert np.abs(np.histogram(x[:, 1], 20, (0, 1))[0] - 1000).max() < 150


def test_accesses_fall_with_the_tolerance(spark, sf):
    costs = {(r.method, r.eps): r.nodes for r in workloads.cost_by_eps(spark, sf, 10).collect()}
    for method in ("sweep", "secant", "prune"):
        own = [costs[method, e] for e in (0.0001, 0.001, 0.01, 0.1)]
        assert own == sorted(own, reverse=True) and own[-1] < own[0]


@pytest.mark.parametrize("name", ["a10_answers_of_scores", "progressive__prune", "progressive__secant", "progressive__sweep", "w05_progress", "w10_other_scores", "w13_regions"])
def test_points_stay_off_the_driver(spark, monkeypatch, name):
    def refused(tt):
        raise AssertionError("points on the driver")

    monkeypatch.setattr(TileTree, "pages", refused)
    monkeypatch.setattr(workloads, "_RUNS", {})
    assert catalog.QUERIES[name](spark, TINY).count()


@pytest.mark.parametrize("scores", [1, 3, 100])
def test_runs_of_a_score_share_a_task_and_one_sort(spark, monkeypatch, scores):
    sites = [Score.distance((i / scores, 0.5)) for i in range(scores)]
    runs = [workloads.Run(p, m, i, f, (p,)) for p in ("0.1", "0.5", "0.9") for m in workloads.METHODS for i, f in enumerate(sites)]
    shares = workloads.dealt(runs, 6)
    assert sorted(id(r) for own in shares for r in own) == sorted(map(id, runs)) and max(map(len, shares)) - min(map(len, shares)) <= len(runs) // scores
    if scores >= 6:
        homes = {(id(r.score), task) for task, own in enumerate(shares) for r in own}
        assert len(homes) == scores
    tt = D.page_tree(spark, TINY, "orders2")
    walk, sorts = Walk(tt, tt.pages(), sites[0]), []
    monkeypatch.setattr(Walk.ranked, "func", lambda w, make=Walk.ranked.func: sorts.append(1) or make(w))
    values = [walk.forget().sweep([p])[0] for p in ("0.1", "0.5", "0.9")]
    assert len(sorts) == 1 and values == [walk.forget().prune([p])[0] for p in ("0.1", "0.5", "0.9")]


def test_manifest_of_a_packed_set_comes_without_rows(spark, monkeypatch):
    def refused(*_):
        raise AssertionError("rows on the driver")

    for name in ("collect", "toPandas"):
        monkeypatch.setattr(type(spark.range(0)), name, refused)
    ps = D.point_set(spark, TINY, "orders2")
    tt = build_tiles(ps, 51, 25)
    assert (np.diff(tt.ids) > 0).all() and tt.levels[0].cnt.sum() == ps.n


def test_plan_of_a_packing_does_not_grow_with_the_tiles(spark, sf):
    """Each step of the search for a slab was a projection of its own, which took the driver seconds and hundreds of MB to optimise."""
    ps = D.point_set(spark, TINY, "orders2")
    plans = [sort_tile_codes(ps.df, ps.dims, tiles)._jdf.queryExecution().optimizedPlan().toString() for tiles in (10, 100_000)]
    assert plans[1].count("\n") == plans[0].count("\n") < 10 and len(plans[1]) < 1.1 * len(plans[0])


@pytest.mark.parametrize("steps", [1, 2, 3, 7, 8, 100])
def test_slabs_count_the_cuts_below(spark, steps):
    cuts = {code: np.sort(np.round(np.random.default_rng(code).random(steps), 1)) for code in (5, 0, 3)}
    rows = [(code, v) for code in cuts for v in np.round(np.linspace(-0.1, 1.1, 13), 1).tolist()]
    table = pa.table({"code": pa.array(list(cuts), pa.int64()), "cuts": pa.array([x.tolist() for x in cuts.values()])})
    found = with_slab(spark.createDataFrame(rows, "code long, x double"), "x", table).collect()
    assert len(found) == len(rows) and all(r["__slab"] == (cuts[r["code"]] < r["x"]).sum() for r in found)


@pytest.mark.parametrize("seed", range(40))
def test_rank_near_any_hint(seed):
    r = np.random.default_rng(seed)
    n = int(r.integers(1, 400))
    values, cnt = np.round(r.random(n), int(r.integers(1, 4))), r.integers(1, 9, n).astype(float)
    for k in {1, int(cnt.sum()), int(cnt.sum()) + 1, *r.integers(1, cnt.sum() + 1, 20).tolist()}:
        right = FR.weighted_rank(values, cnt, k)
        assert all(FR.rank_near(values, cnt, k, h) == right for h in (right, -1.0, 2.0, 0.0, 1.0, *r.choice(values, 5), *r.random(5)))


def test_pruning_does_not_sort_its_frontier_at_each_opening(spark, sf, monkeypatch):
    """Same answers and costs as with the whole frontier sorted each time, which took nearly half of the time of w01."""
    tt, looked, held = D.page_tree(spark, sf, "orders2"), [], []
    pages, rank, prune = tt.pages(), FR.weighted_rank, FR.Frontier.prune
    monkeypatch.setattr(FR, "weighted_rank", lambda values, cnt, k: looked.append(len(values)) or rank(values, cnt, k))
    monkeypatch.setattr(FR.Frontier, "prune", lambda s, *a: held.append(len(s.cnt)) or prune(s, *a))
    walk = Walk(tt, pages, Score.distance((0.4, 0.6)))
    args = [(phis, sides, eps) for phis in (["0.1"], ["0.5"], ["0.9", "0.3", "0.6"]) for sides in ("both", "low") for eps in (0, "0.01")]
    found = [walk.forget().prune(*a) for a in args]
    assert sum(looked) < sum(held) / 2
    monkeypatch.setattr(FR, "rank_near", lambda values, cnt, k, hint: rank(values, cnt, k))
    for (values, cost), a in zip(found, args, strict=True):
        plain, same = walk.forget().prune(*a)
        assert values == plain and (cost.node_accesses, cost.peak_entries, cost.leaves) == (same.node_accesses, same.peak_entries, same.leaves)


RULES = ("max_component", "both_sides", "widest", "random", "fifo")


def plain_frontier(walk, k):
    return FR.Frontier(k, walk.tt.n, **walk._opened(*walk.root), whole=True)


@pytest.mark.parametrize("name", ["orders2", "ties"])
@pytest.mark.parametrize("rule", RULES)
def test_points_apart_make_no_difference(spark, sf, monkeypatch, name, rule):
    """Same answers and costs as with points among the nodes, for each rule, several fractions, and ties."""
    tied = lambda: build_tiles(PointSet.from_df(spark.range(3000).select((F.col("id") % 7).alias("x"), (F.col("id") % 11).alias("y")), ["x", "y"]), 20, 5)
    tt = D.page_tree(spark, TINY, name) if name != "ties" else tied()
    pages = tt.pages()
    for score in (Score.distance((0.4, 0.6)), Score.linear((1, -2)), Score.furthest_site([(0.1, 0.2), (0.8, 0.7)])):
        walk = Walk(tt, pages, score)
        args = [(phis, sides, 0, rule, reuse) for phis in (["0"], ["0.5"], ["1"], ["0.9", "0.2", "0.5"]) for sides in ("both", "low") for reuse in (True, False)]
        found = [walk.forget().prune(*a) for a in args]
        with monkeypatch.context() as m:
            m.setattr(Walk, "_split", plain_frontier)
            for (values, cost), a in zip(found, args, strict=True):
                plain, same = walk.forget().prune(*a)
                assert values == plain == [float(walk.ranked[target_rank(p, tt.n) - 1]) for p in a[0]]
                assert (cost.node_accesses, cost.peak_entries, cost.leaves) == (same.node_accesses, same.peak_entries, same.leaves)


@pytest.mark.parametrize("rule", RULES)
def test_an_opening_does_not_touch_all_points_held(spark, sf, monkeypatch, rule):
    """Each opening made anew five arrays of all entries held, most of them points that stay: a random order had not ended after 9 s on 9 million points, with 88,953 entries."""
    tt, touched, pick = D.page_tree(spark, sf, "orders2"), [], FR.Frontier.pick
    monkeypatch.setattr(FR.Frontier, "pick", lambda s, *a: touched.append(len(s.cnt)) or pick(s, *a))
    _, cost = Walk(tt, tt.pages(), Score.distance((0.4, 0.6))).prune(["0.5"], pick=rule)
    assert len(touched) == cost.node_accesses - 1 and max(touched) < cost.peak_entries / 2


@pytest.mark.parametrize("seed", range(40))
def test_rank_among_runs_any_hint(seed):
    r = np.random.default_rng(seed)
    n, digits = int(r.integers(0, 200)), int(r.integers(1, 4))
    values, cnt = np.round(r.random(n), digits), r.integers(1, 9, n).astype(float)
    runs = [np.sort(np.round(r.random(int(r.integers(0, 300))), digits)) for _ in range(2)] + [np.array([0.5])]
    every, weight = np.concatenate([values, *runs]), np.concatenate([cnt, np.ones(sum(map(len, runs)))])
    for k in {1, int(weight.sum()), int(weight.sum()) + 1, *r.integers(1, weight.sum() + 1, 20).tolist()}:
        right = FR.weighted_rank(every, weight, k)
        assert all(FR.rank_among(values, cnt, runs, k, h) == right for h in (right, -1.0, 2.0, -np.inf, np.inf, *r.choice(every, 5), *r.random(5)))


def test_window_is_looked_for_only_where_it_can_move(spark, sf, monkeypatch):
    """Both ends were looked for at each opening, also of a node well inside the window: over half of the time of a random order."""
    tt, looked, rank = build_tiles(D.uniform_set(spark, sf, 60_000, 2), 8, 8), [], FR.rank_among
    monkeypatch.setattr(FR, "rank_among", lambda *a: looked.append(1) or rank(*a))
    _, cost = Walk(tt, tt.pages(), Score.distance((0.4, 0.6))).prune(["0.5"], pick="random")
    assert 0 < len(looked) < cost.node_accesses, (len(looked), cost.node_accesses)


def test_costs_of_the_opening_orders(spark, sf):
    """Mean accesses and floor of each rule as in single walks with a plain frontier."""
    n, tt = 5, D.page_tree(spark, sf, "orders2")
    walks = [Walk(tt, tt.pages(), Score.distance(q)) for q in workloads.query_points(D.point_set(spark, sf, "orders2"), n)]
    for row in workloads.opening_orders(spark, sf, n).collect():
        runs = []
        for walk in walks:
            s, nodes, rng = plain_frontier(walk, (tt.n + 1) // 2), 1, np.random.default_rng(0)
            while (ends := s.prune())[0] < ends[1]:
                at = s.pick(row["rule"], 0.5, "both", rng)
                s.open(at, **walk._opened(int(s.level[at]), int(s.ident[at])))
                nodes += 1
            runs.append((nodes, contour_floor(walk, ends[0])))
        assert (row["nodes"], row["floor"]) == tuple(np.mean(runs, axis=0))
