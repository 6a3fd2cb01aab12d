"""Worked examples, invariants and brute force for the kernels."""

import numpy as np
import pytest

from seriesmend.kernels import causal as C
from seriesmend.kernels import paths as P
from seriesmend.model import Params, SpeedBounds


def col(*v):
    return np.array(v, float)[:, None]


E3 = col(0.35, 0.4, 0.45, 0.5, 0.9, 1.15, 0.65, 0.6, 0.55)


def test_four_rows():
    x, t, b = col(1, 2, 4, 1), np.arange(1.0, 5), SpeedBounds(-2, 2)
    s = P.scores(x, *P.moments(x), 1.0)
    dp, prev, keep = P.path_dp(x, t, s, b, Params(alpha=1))
    assert np.allclose(s, [0.4420, 1, 0.1953, 0.4420], atol=1e-4) and np.allclose(dp, [0.4420, 1.3468, 1.5236, 1.7087], atol=1e-4)
    assert keep.tolist() == [True, True, False, True] and P.interpolate(x, t, keep)[2, 0] == 1.5


@pytest.mark.parametrize("kind,last", [("abs", 3.8965), ("signed_z", 11.2779)])
def test_nine_rows(kind, last):
    t, b = np.arange(1.0, 10), SpeedBounds(-0.5, 0.3)
    s = P.scores(E3, *P.moments(E3), 1.0, kind)
    dp, _, keep = P.path_dp(E3, t, s, b, Params(alpha=1))
    assert dp[-1] == pytest.approx(last, abs=1e-4) and (np.flatnonzero(keep) + 1).tolist() == [1, 2, 3, 4, 7, 8, 9]
    assert np.allclose(P.interpolate(E3, t, keep)[4:6, 0], [0.55, 0.60])
    hard = P.path_dp(E3, t, s, b, Params(soft=False))[2]
    assert P.interpolate(E3, t, hard)[3, 0] == pytest.approx(0.675)
    for solver in ("bnb", "enumerate"):
        assert (P.exact_path(E3, t, s, b, 0.1, solver) == keep).all()


@pytest.mark.parametrize("search", ["direct", "tree", "envelope"])
def test_stream_example(search):
    x, t, b = col(5, 3, 2, 3, 1, 4), np.arange(2.0, 8), SpeedBounds(-2, 2)
    s = P.scores(x, *P.moments(x), 0.01)
    for anchor, want in (("successor", 2.5), ("terminal", 1.8)):
        a = P.best_anchor(x, t, s, b, Params(window=6, anchor=anchor, search=search))
        assert P.egress(np.array([2.0]), 1.0, x[0], t[0], x[a], t[a], b) == (pytest.approx(want), True)


def test_paths_against_brute_force():
    rng = np.random.default_rng(0)
    for n in range(1, 10):
        for _ in range(12):
            x, t, b = rng.normal(size=(n, 1)), np.cumsum(rng.integers(1, 4, n)).astype(float), SpeedBounds(-0.8, 0.8)
            s = P.scores(x, *P.moments(x), 0.5)
            dp, prev, keep = P.path_dp(x, t, s, b, Params(alpha=0.5, k=None))
            brute = P.exact_path(x, t, s, b, 0.1, "enumerate")
            weight = lambda k: (lambda i: s[i[0]] + sum(s[c] * np.exp(-0.1 * (t[c] - t[a])) for a, c in zip(i, i[1:], strict=False)))(np.flatnonzero(k))  # noqa: B023, E731
            assert weight(keep) == pytest.approx(weight(brute)) == pytest.approx(dp.max())
            on = np.flatnonzero(keep)
            assert all(P.feasible(x[c], t[c], x[a : a + 1], t[a : a + 1], b)[0] for a, c in zip(on, on[1:], strict=False))
            totals = [P.path_dp(x, t, s, b, Params(alpha=0.5, k=k))[0].max() for k in (1, 2, 3, 5)]
            assert all(u <= v + 1e-12 for u, v in zip(totals, totals[1:], strict=False))
            env = P.tree_path(x, t, s, b, Params(alpha=0.5, search="envelope"))[0]
            assert np.allclose(env, dp)
            tdp, tprev = P.tree_path(x, t, s, b, Params(alpha=0.5, search="tree"))
            assert (tdp <= dp + 1e-9).all() and all(p == i or P.feasible(x[i], t[i], x[p : p + 1], t[p : p + 1], b)[0] for i, p in enumerate(tprev))


def test_repaired_surrogate_drops_no_pair():
    rng = np.random.default_rng(1)
    x, t, b = rng.normal(size=(40, 3)), np.arange(40.0), SpeedBounds(0, 0.7, "norm")
    a, bb = P.surrogates(x, t, b)
    for i in range(40):
        for j in range(i):
            if P.feasible(x[i], t[i], x[j : j + 1], t[j : j + 1], b)[0]:
                assert a[j] <= a[i] + 1e-9 and bb[j] >= bb[i] - 1e-9


def test_prefix_max():
    rng, tree, naive = np.random.default_rng(2), P.PrefixMax(20), {}
    for k in range(200):
        at, v = int(rng.integers(20)), float(rng.normal())
        tree.update(at, v, k)
        naive[at] = max(naive.get(at, (-np.inf, -1)), (v, k))
        u = int(rng.integers(20))
        assert tree.query(u) == max([naive[q] for q in naive if q <= u], default=(-np.inf, -1))
    tree.clear()
    assert tree.query(19)[1] == -1


def test_edges_and_missing():
    b, p = SpeedBounds(-1, 1), Params()
    for v in ([], [3.0], [np.nan], [1.0, np.nan, 2.0], [5.0] * 6):
        x, t = np.array(v, float).reshape(-1, 1), np.arange(float(len(v)))
        s = P.scores(np.nan_to_num(x), *P.moments(x), 0.01) if len(v) else np.zeros(0)
        _, _, keep = P.path_dp(x, t, s, b, p)
        out = P.interpolate(x, t, keep)
        assert not keep[np.isnan(x[:, 0])].any()
        if v and np.isfinite(v).any():
            assert np.isfinite(out).all()
    assert (P.interpolate(x, t, keep) == x).all()
    with pytest.raises(ValueError):
        Params(gap="weeks")


def test_monotone_bounds_give_monotone_output():
    rng = np.random.default_rng(3)
    x, t = np.cumsum(rng.random(60))[:, None], np.arange(60.0)
    x[rng.integers(0, 60, 9)] += rng.normal(size=(9, 1)) * 8
    b = SpeedBounds.monotone()
    _, _, keep = P.path_dp(x, t, P.scores(x, *P.moments(x), 0.01), b, Params())
    assert (np.diff(P.interpolate(x, t, keep)[:, 0]) >= -1e-12).all()


def test_acceleration_path_respects_bounds():
    rng = np.random.default_rng(4)
    x, t = rng.normal(size=(30, 1)).cumsum(axis=0), np.arange(30.0)
    p = Params(accel=(-0.5, 0.5))
    on = np.flatnonzero(P.path_accel(x, t, P.scores(x, *P.moments(x), 0.01), SpeedBounds(-2, 2), p))
    v = np.diff(x[on, 0]) / np.diff(t[on])
    assert (np.abs(np.diff(v) / np.diff(t[on])[1:]) <= 0.5 + 1e-9).all()


def test_dtw():
    assert P.dtw(np.array([1.0, 2, 3]), np.array([1.0, 2, 2, 3])) == 0 and P.dtw(np.array([0.0, 0]), np.array([1.0, 3])) == 4


def test_causal_algebra():
    assert C.p_value(0.5, 10) == pytest.approx(0.0978546, abs=1e-6) and C.p_value(0.0, 5) == pytest.approx(1.0) and C.p_value(0.9, 30) < 1e-9
    p = np.array([0.01, 0.04, 0.03, 0.5])
    q = C.bh(p)
    assert np.allclose(q, [0.04, 0.04 * 4 / 3, 0.04 * 4 / 3, 0.5]) and (q >= p).all()
    rng = np.random.default_rng(5)
    x = rng.normal(size=(4000, 2))
    for i in range(1, 4000):
        x[i, 1] += 0.8 * x[i - 1, 0]
    f = np.column_stack([x[2:], x[1:-1], x[:-2]])
    cov, mean = np.cov(f.T, bias=True), f.mean(axis=0)
    parents = C.select_parents(cov, len(f), 2, 2)
    tests = C.conditional_tests(cov, len(f), 2, 2, parents, 2)
    q = C.bh(np.array([r[4] for r in tests]))
    assert {r[:3] for r, v in zip(tests, q, strict=True) if v < 0.01} == {(0, 1, 1)}
    theta, bias = C.ols(cov, mean, 2, [[], [0]])
    assert theta[1, 0] == pytest.approx(0.8, abs=0.05) and np.isnan(bias[0])


# ---- second round ----


def _random_series(rng, n, d):
    x = np.cumsum(rng.normal(size=(n, d)), axis=0)
    x[rng.random(n) < 0.2] += 10 * rng.normal()
    return x


def test_envelope_gives_the_additive_recurrence():
    rng = np.random.default_rng(5)
    for trial in range(40):
        n, d = int(rng.integers(1, 50)), 1 + trial % 3
        x, t = _random_series(rng, n, d), np.cumsum(rng.integers(1, 4, n)).astype(float)
        b = SpeedBounds(-2, 2, "signed", 1.0) if d == 1 else SpeedBounds(0, 3, "norm", 1.0)
        s = P.scores(x, *P.moments(x), 0.3)
        want, _, _ = P.path_dp(x, t, s, b, Params(k=None))
        got, prev = P.tree_path(x, t, s, b, Params(k=None, search="envelope"))
        assert np.allclose(got, want)
        assert all(j == i or P.feasible(x[i], t[i], x[j : j + 1], t[j : j + 1], b)[0] for i, j in enumerate(prev))


def test_envelope_updates_stay_near_linear():
    rng, counts = np.random.default_rng(6), []
    for n in (64, 128, 256):
        x, t, stats = _random_series(rng, n, 1), np.arange(float(n)), {}
        P.tree_path(x, t, P.scores(x, *P.moments(x), 0.3), SpeedBounds(-2, 2, "signed", 1.0), Params(k=None, search="envelope"), stats=stats)
        counts.append(stats["updates"] / (n * np.log2(n) ** 2))
    assert max(counts) < 1.5


@pytest.mark.parametrize("anchor", ["successor", "terminal"])
def test_windows_side_by_side_equal_each_window(anchor):
    rng = np.random.default_rng(7)
    for trial in range(30):
        n, d = int(rng.integers(0, 50)), 1 + trial % 3
        x, t = _random_series(rng, n, d), np.cumsum(rng.integers(0, 3, n)).astype(float)
        if trial % 3 == 0:
            x[rng.random(n) < 0.1] = np.nan
        b = SpeedBounds(-2, 2, "signed", 1.0) if d == 1 else SpeedBounds(0, 3, "norm", 1.0)
        p = Params(window=int(rng.integers(2, 12)), anchor=anchor, k=(None, 2, 5)[trial % 3])
        got, _ = P.window_anchors(x, t, b, p, block=16)
        out, changed = P.egress_chain(x, t, got, b)
        last = None
        for og in range(n):
            xs, ts = x[og : og + p.window], t[og : og + p.window]
            a = P.best_anchor(xs, ts, P.scores(np.nan_to_num(xs), *P.moments(xs), p.alpha), b, p)
            assert got[og] == (-1 if a is None else og + a)
            prev = (None, None) if last is None else last
            want, flag = P.egress(*prev, x[og], t[og], None if a is None else xs[a], None if a is None else ts[a], b)
            assert np.allclose(out[og], want, equal_nan=True) and changed[og] == flag
            last = (want, t[og])


def test_pairs_tested_grow_with_k_not_with_length():
    rng, stats = np.random.default_rng(9), []
    for n in (200, 400):
        x, t, one, every = _random_series(rng, n, 1), np.arange(float(n)), {}, {}
        s = P.scores(x, *P.moments(x), 0.01)
        P.path_dp(x, t, s, SpeedBounds(-20, 20), Params(), one)
        P.path_dp(x, t, s, SpeedBounds(-20, 20), Params(k=None), every)
        stats.append((one["tested"], every["tested"]))
    assert stats[1][0] < 3 * stats[0][0] and stats[1][1] > 3.5 * stats[0][1]


def test_best_end_of_heavy_paths():
    dp, prev = np.array([1.0, 20_000.0, 20_000.0]), np.array([0, 0, 1])
    assert P.trace(dp, prev, Params()).tolist() == [True, True, False]


@pytest.mark.parametrize("search", ["tree", "literal"])
@pytest.mark.parametrize("anchor", ["successor", "terminal"])
def test_tree_windows_side_by_side_equal_one_by_one(search, anchor):
    rng = np.random.default_rng(5)
    for k, (d, mode) in enumerate([(1, "signed"), (2, "norm"), (3, "per_dim")] * 6):
        n = int(rng.integers(1, 90))
        x = rng.normal(0, 1, (n, d)).cumsum(axis=0)
        x = np.round(x) if k % 3 == 1 else x
        x[rng.random(x.shape) < 0.03] = np.nan
        t = np.sort(np.round(rng.random(n) * n, 1))
        hi = float(rng.random() * 2)
        b, p = SpeedBounds(0.0 if mode == "norm" else -hi, hi, mode, 1.0), Params(search=search, anchor=anchor, window=int(rng.integers(2, 12)))
        got, _, sure = P.window_anchors_tree(x, t, b, p, block=16)
        for og in np.flatnonzero(sure):
            xs = x[og : og + p.window]
            a = P.best_anchor(xs, t[og : og + p.window], P.scores(xs, *P.moments(xs), p.alpha), b, p)
            assert got[og] == (-1 if a is None else og + a)
    # Without equal values every whole window is decided side by side.
    x, t = rng.normal(0, 1, (500, 2)).cumsum(axis=0), np.arange(500.0)
    assert P.window_anchors_tree(x, t, SpeedBounds(0.0, 2.0, "norm", 1.0), Params(search=search, anchor=anchor))[2][:490].all()
