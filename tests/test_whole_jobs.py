"""Nothing is cut: whole texts, whole series, all budgets."""

import datetime
import itertools
import math
from collections import Counter

import numpy as np
import pytest

from mendline import registry
from mendline.operators import baselines as B
from mendline.operators import chunked
from mendline.operators import cleaners as C
from mendline.operators import frames as A
from mendline.operators import kernels as K
from mendline.plans import workloads
from mendline.sources import carriers, planted


def symbol(c):
    return 0 if c in "aeiou" else 1 if "a" <= c <= "z" else 2 if c in " \t\n\x0b\f\r" else 3 if c in "0123456789" else 4


def test_text_symbols_and_perplexity_of_whole_texts(spark):
    texts = {"a": "Abc 12, é\n" * 300, "b": "x" * 512 + "aeiou 7" * 90, "c": "short"}
    symbols = carriers.text_symbols(spark.createDataFrame(list(texts.items()), "k string, t string"), "k", "t")
    want = {k: [symbol(c) for c in t.lower()] for k, t in texts.items()}
    got = {k: {} for k in texts}
    for r in symbols.collect():
        got[r.series_id][r.idx] = r.sym
    assert {k: [v[i] for i in sorted(v)] for k, v in got.items()} == want
    for r in A.log_likelihood(symbols, 2, 5).collect():
        y = want[r.series_id]
        grams = Counter(tuple(y[i : i + j]) for j in (1, 2, 3) for i in range(len(y) - j + 1)) + Counter({(): len(y)})
        l = sum(math.log((grams[g] + 1) / (grams[g[:-1]] + 5)) for g in (tuple(y[max(0, i - 2) : i + 1]) for i in range(len(y))))
        assert r.n == len(y) and math.isclose(r.loglik, l, rel_tol=1e-9)


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """A folder whose events table has 2,000 rows in 300 hours, three types and seven users."""
    rng, path = np.random.default_rng(2), str(tmp_path_factory.mktemp("events"))
    start = datetime.datetime(2024, 1, 1)
    rows = [(i, start + datetime.timedelta(minutes=9 * i), i % 7, "abc"[i % 3], float(v)) for i, v in enumerate(rng.normal(size=2000).round(3))]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double").write.parquet(f"{path}/events.parquet")
    return path


def test_density_scores_of_all_hours(spark, events):
    x = np.array([r.value for r in carriers.ev_hour(spark, events).orderBy("idx").collect()])
    wins = np.stack([x[i : i + 12] for i in range(len(x) - 11)])
    far = np.sqrt(((wins[:, None] - wins[None]) ** 2).sum(2)).round(9)
    at = np.arange(len(wins))
    far[np.abs(at[:, None] - at[None]) < 12] = np.inf
    near = np.argsort(far, 1, kind="stable")[:, :5]
    reach = np.take_along_axis(far, near, 1).mean(1)
    got = {r.idx: r.score for r in registry.queries()["density_scores"](spark, events).collect()}
    assert len(x) == 300 and sorted(got) == list(range(1, 290))
    assert np.allclose([got[i + 1] for i in at], reach / reach[near].mean(1), atol=2e-5)


@pytest.mark.parametrize("name", ["clean_greedy", "baseline_ewma", "baseline_discard", "baseline_grammar_rules_ev_type", "baseline_triple_es_ev_user"])
def test_cleaners_and_baselines_see_all_rows(spark, events, name):
    dirty = planted.injected(spark, events, "p_energy").where("dirty").count() if name == "baseline_discard" else 0
    assert registry.queries()[name](spark, events).count() == 2000 - dirty


def test_wide_greedy_equals_scoring_all_options_at_each_step():
    y = np.random.default_rng(7).integers(0, 3, 60)
    m = K.markov(y, 3, 2)
    for most in (7, 30):
        curve, moves = K.optimize_greedy_wide(y, m, most)
        z, free, spent = y.copy(), set(range(60)), 0
        for move in moves:
            pairs = [[i] for i in free] + [[i, j] for i in free for j in (i + 1, i + 2) if j in free and most - spent > 1]
            rates = []
            for at in pairs:
                for to in itertools.product(*[[s for s in range(3) if s != z[i]] for i in at]):
                    t = z.copy()
                    t[at] = to
                    rates.append((m.log_likelihood(t) - m.log_likelihood(z)) / len(at))
            before = m.log_likelihood(z)
            for i, s in move:
                z[i] = s
                free.remove(i)
            spent += len(move)
            assert (m.log_likelihood(z) - before) / len(move) == pytest.approx(max(rates))
            assert curve[spent] == pytest.approx(m.log_likelihood(z))
        assert spent == most


def test_wide_cleaner_takes_a_budget_over_sixty():
    x = np.tile([1.0, 1.0, 5.0, 9.0], 100)
    x[::5] = np.random.default_rng(1).choice([1.0, 5.0, 9.0], 80)
    done = C.clean_series(x, C.CleanerConfig(optimizer="wide", r=3, budget=120))
    assert done["budget"] == 120 == (done["sym"] != done["sym_clean"]).sum()


def test_comparisons_choose_r_and_sweeps_are_whole(spark, sf, monkeypatch):
    seen = {}

    def settings(points, configs):
        seen["points"], seen["configs"] = points, configs
        raise InterruptedError

    monkeypatch.setattr(workloads, "settings", settings)

    def swept(name):
        with pytest.raises(InterruptedError):
            workloads.QUERIES[name](spark, sf)
        return {(c, value) for c, value, _ in seen["configs"]}

    assert workloads.COMPARED["global"].r == workloads.COMPARED["greedy"].r == "dbi"
    assert swept("w6_kmeans_r") == {(c, f"{r:02d}") for c in ("global", "greedy") for r in range(2, 16)}
    assert swept("w8_order_k") == {(c, str(k)) for c in workloads.COMPARED for k in range(1, 6)}
    assert swept("w10_auto_budget") == {(c, b) for c in workloads.COMPARED for b in ("auto", "best_rmse")}
    names = {r.series_id for r in seen["points"].select("series_id").distinct().collect()}
    assert {s for s in planted.SETS if not s.startswith("p_energy")} < names and len(names) == 30


@pytest.mark.parametrize("optimizer", ["greedy", "global"])
def test_best_budget_is_the_best_of_all(spark, optimizer):
    rng = np.random.default_rng(4)
    truth = np.tile([1.0, 1.0, 5.0, 9.0, 5.0], 60) + rng.normal(0, 0.1, 300)
    x = truth.copy()
    at = rng.choice(300, 60, replace=False)
    x[at] += rng.normal(0, 3, 60)
    cfg = C.CleanerConfig(optimizer=optimizer, r=3, budget="best_rmse", max_rate=0.5)
    done = C.clean_series(x, cfg, truth)
    y, breaks, centroids = C.symbolize(x, cfg)
    curve, symbols, _ = C.candidates(y, K.markov(y, 3, 2), cfg, 300, True)
    errors = [C.rmse(K.reconstruct(x, y, symbols(b), breaks, centroids, 2)[0], truth) for b in range(len(curve))]
    assert len(errors) == 151 and done["budget"] == int(np.argmin(errors)) and C.rmse(done["value"], truth) == min(errors)
    points = spark.createDataFrame([("s", i + 1, float(v), float(t)) for i, (v, t) in enumerate(zip(x, truth))], "series_id string, idx long, value double, truth double")
    rows = C.budget_curve(points, cfg).orderBy("c").collect()
    assert np.allclose([r.rmse for r in rows], errors)


@pytest.mark.parametrize("lo,hi", [(24, 36), (30, 60), (0, 7), (113, 125), (60, 61)])
@pytest.mark.parametrize("given", [True, False])
def test_each_flagged_run_is_repaired_whole(lo, hi, given):
    truth = np.tile(np.arange(10.0), 13)[:125]
    x, flagged = truth.copy(), np.zeros(125, bool)
    x[lo:hi], flagged[lo:hi] = 99, True
    assert np.array_equal(B.replaced_by_neighbours(x, flagged, 12, truth if given else None), truth)


def test_run_longer_than_any_clean_stretch_is_repaired_in_parts():
    truth = np.tile([1.0, 2.0, 3.0, 4.0], 20)
    x, flagged = truth.copy(), np.zeros(80, bool)
    flagged[15:65] = True
    x[flagged] = 99
    assert x.max() == 99 and B.replaced_by_neighbours(x, flagged, 12, truth).max() < 99


def test_fills_come_from_the_aligned_starts_first():
    x, flagged = np.concatenate([np.arange(40.0), np.arange(40.0)]), np.zeros(80, bool)
    flagged[50:54] = True
    asked = []
    out = B.replaced_by_neighbours(x, flagged, 12, None, aligned=lambda lo, hi: asked.append((lo, hi)) or [20, 49])
    assert asked == [(50, 54)] and out[50:54].tolist() == [20, 21, 22, 23]


def test_exact_optimiser_carries_states_over_chunks():
    y = np.random.default_rng(5).integers(0, 3, 90)
    m = K.markov(y, 3, 2)
    curve, at = K.optimize_global(y, m, 40)
    for c in range(41):
        assert (at(c) != y).sum() <= c and m.log_likelihood(at(c)) == pytest.approx(curve[c])


@pytest.mark.parametrize("chunk", [8, 50])
def test_giant_series_in_many_chunks_is_the_unchunked_one(spark, sf, chunk):
    points = planted.injected(spark, sf, "p_energy", 800)
    one, cut = (chunked.clean_giant(points, r=6, k=2, chunk=c, budget=160) for c in (10_000, chunk))
    key = lambda df: sorted((r.idx, r.sym_clean) for r in df.collect())
    assert key(one) == key(cut)
