import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tilefathom.functions.ranks import RankWindow, ppm, target_rank
from tilefathom.functions.scores import NUMPY, Score, product_score
from tilefathom.plans import frontier as FR
from tilefathom.plans.meter import NodeBuffer


def test_ranks_are_exact():
    assert target_rank(0.07, 100) == 7 and target_rank(0, 5) == 1 and target_rank(1, 5) == 5 and target_rank("0.5", 3) == 2
    assert ppm(0.07) == 70_000
    assert RankWindow.of(0.5, 0.1, 100) == RankWindow(40, 60) and RankWindow.of(0.5, 0, 7) == RankWindow(4, 4)
    with pytest.raises(ValueError):
        target_rank(1.1, 3)


SITES = [(0.25, 0.25), (0.75, 0.25), (0.25, 0.75), (0.75, 0.75)]
SCORES = [
    Score.distance((0.5, 0.5)), Score.distance((0.3, 0.9), "l1"), Score.distance((0.3, 0.9), "linf"), Score.distance((0.3, 0.9), "sq"), Score.distance((0.3, 0.9), "lp", 3.0),
    Score.distance((0.3, 0.9), "wl2", weights=(2.0, 0.5)), Score.linear((1, 1)), Score.linear((1, -2)), Score.linear(), Score.nearest_site(SITES), Score.furthest_site(SITES), product_score(),
]


@pytest.mark.parametrize("score", SCORES)
def test_bounds_hold_all_points_and_implied_boxes_too(score):
    rng = np.random.default_rng(3)
    lo = rng.uniform(0, 1, (300, 2))
    hi = np.minimum(1, lo + rng.uniform(0, 0.3, (300, 2)) * (rng.uniform(size=(300, 1)) > 0.1))
    low, high = score.intervals(lo, hi)
    tolerance = 1e-12 if getattr(score, "metric", "") == "lp" else 0
    for _ in range(30):
        x = np.clip(lo + rng.uniform(size=lo.shape) * (hi - lo), lo, hi)
        f = score.of(x)
        assert (f >= low - tolerance).all() and (f <= high + tolerance).all()
    x, cut = rng.uniform(size=(2000, 2)), 0.4
    box = score.implied_box(cut, [0.0, 0.0], [1.0, 1.0])
    if box:
        own = x[score.of(x) <= cut]
        assert all(((own[:, i] >= a) & (own[:, i] <= b)).all() for i, (a, b) in enumerate(box))


def test_site_order_does_not_matter_and_columns_equal_numpy(spark):
    rng = np.random.default_rng(1)
    x = rng.uniform(size=(200, 2))
    frame = spark.createDataFrame([tuple(map(float, r)) for r in x], "c0 double, c1 double")
    many = [tuple(map(float, s)) for s in rng.uniform(size=(70, 2))]
    for score in [*SCORES, Score.nearest_site(many), Score.furthest_site(many)]:
        got = np.array([r[0] for r in frame.select(score.column(["c0", "c1"])).collect()])
        same = score.of(x)
        assert np.allclose(got, same, rtol=1e-14) if getattr(score, "metric", "") == "lp" else (got == same).all()
    assert (Score.nearest_site(SITES).of(x) == Score.nearest_site(SITES[::-1]).of(x)).all()
    assert Score.nearest_site(SITES).sources == 4 and Score.linear().sources == 0


def test_user_errors():
    for bad in (lambda: Score.distance((0, 0), "cosine"), lambda: Score.nearest_site([]), lambda: Score.distance((0, 0), "wl2")):
        with pytest.raises(ValueError):
            bad()
    assert NUMPY.const(1) == 1.0


#: four intervals with counts 10, 10, 15, 15: with k = 25 of 50 the second goes (20 < 25) and the first stays (35)
HAND = {"f_lo": np.array([1.0, 0, 4, 7]), "f_hi": np.array([5.0, 3, 8, 9]), "cnt": np.array([10, 10, 15, 15])}


def test_worked_pruning():
    assert FR.omega_low(**HAND).tolist() == [35, 20, 50, 50]
    assert FR.omega_high(**HAND).tolist() == [50, 50, 40, 30]
    assert FR.feasible_window(**HAND, k=25) == (4.0, 8.0)


intervals = st.lists(st.tuples(st.integers(0, 9), st.integers(0, 6), st.integers(1, 5)), min_size=1, max_size=14)


@settings(max_examples=200, deadline=None)
@given(intervals, st.data())
def test_pruning_rule_is_the_window(rows, data):
    f_lo = np.array([a for a, _, _ in rows], float)
    f_hi, cnt = f_lo + np.array([w for _, w, _ in rows]), np.array([c for _, _, c in rows])
    n = int(cnt.sum())
    k = data.draw(st.integers(1, n))
    low, up = FR.feasible_window(f_lo, f_hi, cnt, k)
    by_low, by_high = FR.omega_low(f_lo, f_hi, cnt), FR.omega_high(f_lo, f_hi, cnt)
    assert ((by_low < k) == (f_hi < low)).all() and ((by_high < n - k + 1) == (f_lo > up)).all()
    assert (by_low == FR.omega_incremental(f_lo, f_hi, cnt)).all()
    assert (by_low == [(cnt[f_lo <= h]).sum() for h in f_hi]).all() and (by_high == [(cnt[f_hi >= x]).sum() for x in f_lo]).all()


def test_table_forms(spark):
    rng = np.random.default_rng(2)
    f_lo = rng.integers(0, 20, 60).astype(float)
    f_hi, cnt = f_lo + rng.integers(0, 9, 60), rng.integers(1, 9, 60)
    frame = spark.createDataFrame([(i, float(a), float(b), int(c)) for i, (a, b, c) in enumerate(zip(f_lo, f_hi, cnt, strict=True))], "cell long, f_lo double, f_hi double, cnt long")
    by_sum = {r.cell: (r.omega_low, r.omega_high) for r in FR.omegas(frame).collect()}
    assert by_sum == {r.cell: (r.omega_low, r.omega_high) for r in FR.omegas_by_definition(frame).collect()}
    assert by_sum == dict(enumerate(zip(FR.omega_low(f_lo, f_hi, cnt).tolist(), FR.omega_high(f_lo, f_hi, cnt).tolist(), strict=True)))
    n = int(cnt.sum())
    ks = [(p, target_rank(p / 1e6, n)) for p in (10_000, 500_000, 1_000_000)]
    assert {r.phi_ppm: (r.l, r.u) for r in FR.window_bounds(frame, ks).collect()} == {p: FR.feasible_window(f_lo, f_hi, cnt, k) for p, k in ks}


def test_buffer():
    b = NodeBuffer(40, 0.05)
    assert [b.read((0, x)) for x in (1, 2, 1, 3, 2, 1)] == [False, False, True, False, False, False]
