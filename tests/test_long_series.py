"""Series of a million points: bounded memory, no work that grows with the square, same results as the plain forms."""

import time
import tracemalloc

import numpy as np
import pytest

from mendline import registry
from mendline.operators import baselines as B
from mendline.operators import cleaners as C
from mendline.operators import kernels as K
from mendline.operators import stopping as S
from mendline.plans import workloads
from mendline.sources import planted


def test_lstm_training_holds_blocks_only(monkeypatch):
    x = np.random.default_rng(0).exponential(50, 30_000)
    tracemalloc.start()
    B.ar_lstm(x, epochs=1)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40e6  # all windows at once: over 100 MB
    short = x[:1500]
    whole = B.ar_lstm(short, epochs=3)
    monkeypatch.setattr(B, "BLOCK", 100)
    np.testing.assert_allclose(B.ar_lstm(short, epochs=3), whole, rtol=1e-9)


@pytest.mark.parametrize("rounds", [0, 2, 64])
def test_sweep_of_rows_is_the_sweep(rounds):
    x = np.random.default_rng(1).normal(size=700).round(2)
    x[300:] += 4  # from here on nearly every point is replaced
    rule = lambda w: 0.5 * w[:, -1] + 0.25 * w[:, -3]
    want = B.sweep(x, 3, lambda past: float(rule(past[None])[0]), 1.0)
    assert np.array_equal(B.sweep_rows(x, 3, rule, 1.0, 256, rounds), want) and (want != x).sum() > 300


@pytest.mark.parametrize("even", [True, False])
def test_joined_conditionals_are_made_when_asked_for(even):
    x = np.random.default_rng(2).exponential(50, 70)
    cfg = C.CleanerConfig.greedy_homo(eps=0.2) if even else C.CleanerConfig(r=6, k=3, eps=0.2)
    y, _, c = C.symbolize(x, cfg)
    r, m = len(c), K.markov_homomorphic(y, c, 3, cfg.eps)
    _, members, bases = K.homomorphic_sets(y, c, 3, cfg.eps)
    codes = np.random.default_rng(3).choice(r**4, 500, replace=False)
    got = m.logp[3][codes]
    assert np.isfinite(m.logp[3].known).sum() == 500
    full, context = K.gram_counts(y, r, 4), K.gram_counts(y, r, 3)
    for code, v in zip(codes.tolist(), got.tolist()):
        d = np.sqrt(((K.znorm_rows(c[K.digits(np.array([code]), r, 4)]) - np.array(bases.rows)) ** 2).mean(1))
        own = members[int(d.argmin())] if d.min() < cfg.eps / 2 else [code]
        assert v == pytest.approx(np.log((full[own].sum() + 1) / (context[np.array(own) // r].sum() + r)))
    assert np.array_equal(m.logp[3].reshape(r**3, r).reshape(-1)[codes], got)


def test_greedy_ends_at_the_budget_of_the_stop_rule():
    x = np.random.default_rng(4).exponential(50, 400)
    for cfg in (C.CleanerConfig(r=8), C.CleanerConfig.greedy_homo()):
        y, _, c = C.symbolize(x, cfg)
        m = K.markov_homomorphic(y, c, cfg.k, cfg.eps) if cfg.eps else K.markov(y, len(c), cfg.k)
        curve, steps = K.optimize_greedy(y, m, 200)
        short, some = K.optimize_greedy(y, m, 200, 5)
        budget = K.select_budget(curve, 400, len(c), cfg.k)
        assert len(some) == budget == K.select_budget(short, 400, len(c), cfg.k) < 200 and some == steps[:budget]
        assert np.array_equal(curve[: budget + 1], short)


@pytest.mark.parametrize("k,r", [(1, 3), (3, 4)])
def test_gains_inside_and_at_the_ends_agree(k, r):
    y = np.random.default_rng(5).integers(0, r, 60)
    m = K.markov(y, r, k)
    whole = K.gains_at(y, m, np.arange(60))
    assert np.array_equal(K.gains_at(y, m, np.arange(k, 60 - k)), whole[k : 60 - k])


@pytest.mark.parametrize("name", ["clean_global_ev_type", "clean_greedy_homo_ev_user", "baseline_ar_lstm_ev_type"])
def test_series_are_spread_over_all_partitions(spark, sf, name):
    assert registry.queries()[name](spark, sf).rdd.getNumPartitions() > int(spark.conf.get("spark.sql.shuffle.partitions"))


def test_settings_of_a_workload_are_spread(spark, sf):
    points = planted.injected(spark, sf, "p_passenger")
    done = workloads.settings(points, [("greedy", b, C.CleanerConfig(r=4, budget=b)) for b in ("auto", "best_rmse")])
    assert done.rdd.getNumPartitions() > 4 * int(spark.conf.get("spark.sql.shuffle.partitions")) and done.count() == 2


def test_a_cleaned_series_is_taken_back_once(monkeypatch):
    calls, plain = [], C.candidates

    def counted(*given):
        curve, at, c = plain(*given)
        return curve, lambda b: calls.append(b) or at(b), c

    monkeypatch.setattr(C, "candidates", counted)
    done = C.clean_series(np.random.default_rng(6).exponential(50, 200), C.CleanerConfig.global_(r=3))
    assert calls == [done["budget"]]


def waves(n, seed):
    rng = np.random.default_rng(seed)
    return 50 + 20 * np.sin(np.arange(n) / 4) + rng.normal(0, 15, n) * (rng.random(n) < 0.2)


@pytest.mark.parametrize("n,r,k,m", [(1500, 5, 2, 5), (1200, 2, 3, 5), (1501, 3, 1, 5), (400, 4, 2, 1), (30, 3, 2, 10**6), (9, 2, 3, 5)])
def test_exact_optimiser_up_to_the_stop_rule(n, r, k, m):
    for x in (np.random.default_rng(n).exponential(50, n), waves(n, n), np.repeat(waves(n // 3, n), 3)):
        cfg = C.CleanerConfig.global_(r=r, k=k, m=m)
        y, _, c = C.symbolize(x, cfg)
        model, most = K.markov(y, len(c), k), len(y) // 2
        whole, at = K.optimize_global(y, model, most)
        budget = K.select_budget(whole, len(y), len(c), k, m)
        curve, symbols, stop = S.optimize_to_stop(y, model, most, m)
        known = np.isfinite(curve)
        assert stop == budget and known[stop] and np.array_equal(curve[known], whole[known])
        assert np.array_equal(symbols(stop), at(budget))


def test_bounds_hold_and_bands_are_narrow(monkeypatch):
    x, widths, made = np.random.default_rng(12).exponential(50, 3000), [], S.Band.__init__
    y, _, c = C.symbolize(x, C.CleanerConfig.global_(r=6))
    model = K.markov(y, len(c), 2)
    whole, _ = K.optimize_global(y, model, 400)
    bounds = S.Bounds(S.Steps(y, model), 400)
    bounds.add([4.0, 2.0, 1.5, 1.0])
    assert (bounds.below <= whole + bounds.slack).all() and (whole <= bounds.above + bounds.slack).all()
    monkeypatch.setattr(S.Band, "__init__", lambda self, *given: made(self, *given) or widths.append(self.widest))
    assert C.clean_series(x, C.CleanerConfig.global_(r=6))["budget"] > 100 > max(widths)


def test_work_of_the_exact_cleaner_does_not_grow_with_points_times_budget():
    began = time.perf_counter()
    C.clean_series(np.random.default_rng(13).exponential(50, 30_000), C.CleanerConfig.global_(r=7))
    assert time.perf_counter() - began < 25  # a column for each budget: over a minute


def plain_rules(symbols):
    """The most frequent digram, counted anew each time."""
    text, spans, fresh = [(s, i, i + 1) for i, s in enumerate(symbols)], [], max(symbols, default=0) + 1
    while True:
        seen, last = {}, {}
        for i in range(len(text) - 1):
            d = text[i][0], text[i + 1][0]
            if d[0] != d[1] or last.get(d) != i - 1:
                seen[d], last[d] = seen.get(d, 0) + 1, i
        top = max(seen, key=lambda d: (seen[d], -d[0], -d[1]), default=None)
        if top is None or seen[top] < 2:
            return spans
        out, i = [], 0
        while i < len(text):
            if i + 1 < len(text) and (text[i][0], text[i + 1][0]) == top:
                out.append((fresh, text[i][1], text[i + 1][2]))
                spans.append(out[-1][1:])
                i += 1
            else:
                out.append(text[i])
            i += 1
        text, fresh = out, fresh + 1


@pytest.mark.parametrize("n,r", [(0, 1), (1, 1), (2, 1), (31, 1), (200, 2), (300, 3), (900, 20)])
def test_digram_spans_are_those_of_counting_anew(n, r):
    text = np.random.default_rng(n).integers(0, r, n).tolist()
    assert B.digram_rules(text) == plain_rules(text)
    spans = B.digram_spans(text)
    for leaf in range(n):
        s, around = int(spans.home[leaf]), []
        while s >= 0:
            around.append((int(spans.first[s]), int(spans.end[s])))
            s = int(spans.parent[s])
        assert sorted(around) == sorted(s for s in B.digram_rules(text) if s[0] <= leaf < s[1])


def test_work_of_rules_does_not_grow_with_text_times_rules():
    began = time.perf_counter()
    x = np.random.default_rng(8).exponential(50, 25_000)
    B.grammar_rules(x, truth=x)
    assert time.perf_counter() - began < 12  # counting anew and trying every span for every run: over a minute


@pytest.mark.parametrize("share", [0.1, 0.6])
def test_blocks_of_stretches_give_the_search_over_all(monkeypatch, share):
    monkeypatch.setattr(B.Stretches, "BLOCK", 37)
    rng = np.random.default_rng(9)
    x, flagged = rng.integers(0, 9, 500).astype(float), np.repeat(rng.random(125) < share, 4)
    search, bad, sound = B.Stretches(x, flagged), np.concatenate([[0], np.cumsum(flagged)]), np.flatnonzero(~flagged)
    for lo, hi in B.runs_of(flagged):
        size = min(hi - lo, 6)
        starts = np.flatnonzero(bad[size:] == bad[: 500 - size + 1])
        near = np.concatenate([sound[sound < lo][-12:], sound[sound >= hi][:12]])
        assert np.array_equal(search.all(size, near - lo, x[near], 3), search.of(starts, near - lo, x[near], 3))


@pytest.mark.parametrize("share,kinds", [(0.02, 9), (0.1, 1000), (0.4, 9)])
def test_groups_of_windows_give_the_search_over_all(monkeypatch, share, kinds):
    monkeypatch.setattr(B.Stretches, "BLOCK", 64)
    rng = np.random.default_rng(14)
    x, flagged = rng.integers(0, kinds, 2000).astype(float), np.repeat(rng.random(500) < share, 4)
    search, sound = B.Stretches(x, flagged), np.flatnonzero(~flagged)
    for lo, hi in B.runs_of(flagged):
        size, at = min(hi - lo, 6), int(np.searchsorted(sound, lo))
        near = np.concatenate([sound[max(0, at - 6) : at], sound[at : at + 6]])
        assert np.array_equal(search.nearest(size, near - lo, x[near], 3), search.all(size, near - lo, x[near], 3))


def test_work_of_fills_does_not_grow_with_points_times_runs():
    rng = np.random.default_rng(15)
    x, flagged = np.tile(rng.exponential(50, 10_000), 40) * (1 + 1e-3 * rng.normal(size=400_000)), np.zeros(400_000, bool)
    for i in rng.choice(399_000, 3000, replace=False).tolist():
        flagged[i : i + 12] = True
    began = time.perf_counter()
    B.replaced_by_neighbours(x, flagged, 12, x)
    assert time.perf_counter() - began < 12  # every run against every stretch: not ended after 60 seconds


def test_density_scores_hold_no_square():
    x = np.random.default_rng(10).exponential(50, 12_000)
    tracemalloc.start()
    B.density_scores(x)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 60e6  # 512 rows against all windows: over 100 MB


def test_density_scores_are_those_of_all_pairs():
    x = np.random.default_rng(11).exponential(50, 700)
    wins = np.lib.stride_tricks.sliding_window_view(x, 12)
    far, at = np.sqrt(((wins[:, None] - wins[None]) ** 2).sum(2)), np.arange(len(wins))
    far[np.abs(at[:, None] - at[None]) < 12] = np.inf
    near = np.argsort(far, 1)[:, :5]
    reach = np.take_along_axis(far, near, 1).mean(1)
    np.testing.assert_allclose(B.density_scores(x, most=50), reach / reach[near].mean(1), rtol=1e-9)
    assert (B.density_scores(np.tile(x, 7))[:600] == 0).all()  # copies
