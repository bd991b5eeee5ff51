"""Worked example, exact optimiser against enumeration, invariants of the kernels."""

import itertools

import numpy as np
import pytest

from mendline.operators import baselines as B
from mendline.operators import cleaners as C
from mendline.operators import kernels as K

X = np.array([13, 6, 0, 12, 7, 1, 14, 7, 0, 20, 8, 14, 12, 6, 2, 11], float)
TRUTH = X.copy()
TRUTH[9], TRUTH[11] = 14, 3


def example():
    c = K.kmeans_1d(X, 4)
    b = K.midpoints(c)
    y = K.encode(X, b)
    return c, b, y, K.markov(y, 4, 2)


def test_example_codebook_and_likelihood():
    c, b, y, m = example()
    assert K.choose_r(X)[0] == 4 and np.allclose(c, [0.75, 6.8, 12.6667, 20], atol=1e-4) and np.allclose(c, K.kmeans_exact_1d(X, 4))
    assert np.allclose(b, [3.775, 9.7333, 16.3333], atol=1e-4) and "".join(map(str, y)) == "2102102103122102"
    assert m.log_likelihood(y) == pytest.approx(-12.4485, abs=1e-4) and m.perplexity(y) == pytest.approx(2.1772, abs=1e-4)


def test_example_curves_budget_and_repair():
    c, b, y, m = example()
    curve, at = K.optimize_global(y, m, 5)
    assert np.allclose(curve, [-12.448, -12.448, -10.948, -10.948, -10.948, -10.948], atol=1e-3)
    greedy, steps = K.optimize_greedy(y, m, 3)
    assert [s[:3] for s in steps[:2]] == [(9, 3, 2), (11, 2, 0)] and np.allclose(greedy[:3], [-12.448, -12.849, -10.948], atol=1e-3)
    assert K.expected_gain(np.array([1, 2]) / 16, 2, 4).sum() == pytest.approx(2.8676, abs=1e-4)
    assert K.select_budget(curve, 16, 4, 2) == 2 == K.select_budget(greedy, 16, 4, 2)
    value, how = K.reconstruct(X, y, at(2), b, c, 2)
    assert value[9] == pytest.approx(14.5) and value[11] == pytest.approx(3.775) and how[9] == how[11] == "lr"
    assert C.rmse(X, TRUTH) == pytest.approx(3.1325, abs=1e-4) and C.rmse(value, TRUTH) < 0.24
    assert (value == X).sum() == 14


@pytest.mark.parametrize("n,r,k", [(7, 2, 1), (6, 3, 2), (6, 3, 1)])
def test_exact_optimiser_equals_enumeration(n, r, k):
    y = np.random.default_rng(n * r * k).integers(0, r, n)
    m = K.markov(y, r, k)
    best = np.full(n + 1, -np.inf)
    for z in itertools.product(range(r), repeat=n):
        z = np.array(z)
        c = int((z != y).sum())
        best[c] = max(best[c], m.log_likelihood(z))
    curve, at = K.optimize_global(y, m, n)
    assert np.allclose(curve, np.maximum.accumulate(best))
    for c in range(n + 1):
        assert (at(c) != y).sum() <= c and m.log_likelihood(at(c)) == pytest.approx(curve[c])


def series(n=600, rate=0.1, seed=3):
    r = np.random.default_rng(seed)
    i = np.arange(n)
    t = 50 + 20 * np.sin(2 * np.pi * i / 24) + r.random(n)
    x = t.copy()
    d = r.random(n) < rate
    x[d] += r.choice([-1, 1], d.sum()) * r.uniform(20, 40, d.sum())
    return x, t


def test_exact_optimiser_bounds_the_greedy_one():
    x, _ = series()
    y, _, c = C.symbolize(x, C.CleanerConfig(r=5))
    m = K.markov(y, len(c), 2)
    full, at = K.optimize_global(y, m, 60)
    greedy, _ = K.optimize_greedy(y, m, 60)
    assert (greedy[:61] <= full + 1e-9).all() and (np.diff(full) >= -1e-9).all() and m.log_likelihood(at(60)) == pytest.approx(full[60])
    strings = at.all()
    assert all(m.log_likelihood(z.astype(int)) == pytest.approx(full[i]) and (z != y).sum() <= i for i, z in enumerate(strings))


@pytest.mark.parametrize("k,r", [(1, 4), (2, 5), (3, 6)])
def test_rebuilder_equals_rebuilding_anew(k, r):
    x, _ = series(300)
    y, breaks, centroids = C.symbolize(x, C.CleanerConfig(r=r, k=k))
    rng, z, built = np.random.default_rng(k), y.copy(), K.Rebuilder(x, y, breaks, centroids, k)
    for _ in range(40):
        for i in rng.integers(0, len(x), 3).tolist():
            z[i] = rng.integers(len(centroids)) if rng.random() < 0.8 else y[i]
        values, how = K.reconstruct(x, y, z, breaks, centroids, k)
        assert np.array_equal(values, built.update(z)) and how == built.how()


def test_homomorphic_sets():
    x, _ = series()
    cfg = C.CleanerConfig.greedy_homo()
    y, _, c = C.symbolize(x, cfg)
    own, members, _ = K.homomorphic_sets(y, c, 3, 0.02)
    assert len(own) == len(members) and members == K.homomorphic_sets(y, c, 3, 0.02, "scan")[1]
    for codes in members.values():
        rows = c[K.digits(np.array(codes[:10]), len(c), 4)]
        assert all(K.pattern_distance(a, b) <= 0.02 + 1e-9 for a, b in itertools.combinations(rows, 2))
    assert np.allclose(K.markov_homomorphic(y, c, 3, 0.0).logp[3], K.markov(y, len(c), 3).logp[3])


@pytest.mark.parametrize("name", list(C.CLEANERS))
def test_cleaners_reduce_the_error(name):
    x, t = series(800, 0.08)
    done = C.clean_series(x, C.CLEANERS[name] if name == "greedy_homo" else C.CleanerConfig(optimizer=name, r=6))
    assert C.rmse(done["value"], t) < C.rmse(x, t)
    same = done["sym"] == done["sym_clean"]
    assert (done["value"][same] == x[same]).all()


@pytest.mark.parametrize("x", [np.zeros(0), np.ones(1), np.ones(50), np.array([1.0, 2.0]), np.array([1.0, 2.0] * 20)])
def test_degenerate_series(x):
    for cfg in C.CLEANERS.values():
        assert len(C.clean_series(x, cfg)["value"]) == len(x)
    if len(x) > 2:
        for f, _ in B.METHODS.values():
            assert len(f(x, x)) == len(x)


def test_baselines_run_and_keep_length():
    x, t = series(400)
    for name, (f, _) in B.METHODS.items():
        out = f(x, t)
        assert len(out) == len(x) and np.isfinite(out).all(), name
    assert C.rmse(B.with_truth_bounds(x, t), t) < C.rmse(x, t)
