"""The assembled cleaners: symbolise, count, optimise under a budget, rebuild values. One grouped map by series."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import baselines, stopping
from . import kernels as K

REPAIR = "series_id string, idx bigint, value double, sym bigint, sym_clean bigint, changed boolean, value_clean double, how string"


@dataclass(frozen=True)
class CleanerConfig:
    symbolizer: str = "kmeans"  # kmeans, uniform, gaussian
    r: int | str = "dbi"  # a number; 'dbi' (k-means); 'loose', 'mid', 'strict' (uniform)
    k: int = 2
    optimizer: str = "greedy"  # global, greedy, wide
    eps: float = 0.0  # over 0: homomorphic aggregation
    budget: int | float | str = "auto"  # auto, best_rmse, a number or a share of the points
    m: int = 5  # occurrences that a pattern should have
    reconstruct: str = "lr"  # lr, centroid
    max_rate: float = 0.5
    r_max: int | None = None
    index: str = "grid"

    @staticmethod
    def global_(**kw) -> CleanerConfig:
        return replace(CleanerConfig(optimizer="global"), **kw)

    @staticmethod
    def greedy(**kw) -> CleanerConfig:
        return replace(CleanerConfig(), **kw)

    @staticmethod
    def greedy_homo(**kw) -> CleanerConfig:
        return replace(CleanerConfig(symbolizer="uniform", r=25, k=3, eps=0.02), **kw)


def uniform_r_range(x: np.ndarray) -> tuple[float, float]:
    """(loose, strict) r by the mean absolute speed."""
    speed = float(np.abs(np.diff(x)).mean()) if len(x) > 1 else 0.0
    span = float(x.max() - x.min())
    return (span / (2 * speed), 2 * span / speed) if speed > 0 else (2.0, 2.0)


def symbolize(x: np.ndarray, cfg: CleanerConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(symbols, breakpoints, centroids)."""
    if x.max() == x.min():
        return np.zeros(len(x), np.int64), np.zeros(0), x[:1].copy()
    if cfg.symbolizer == "kmeans":
        r = K.choose_r(x, cfg.r_max)[0] if cfg.r == "dbi" else int(cfg.r)
        centroids = K.kmeans_1d(x, r)
        breaks = K.midpoints(centroids)
        return K.encode(x, breaks), breaks, centroids
    if cfg.symbolizer == "gaussian":
        r = 6 if isinstance(cfg.r, str) else int(cfg.r)
        breaks = x.mean() + x.std() * baselines.gaussian_breaks(r)
        y = K.encode(x, breaks)
        edges = np.concatenate([[x.min()], breaks, [x.max()]])
        return y, breaks, np.array([x[y == s].mean() if (y == s).any() else (edges[s] + edges[s + 1]) / 2 for s in range(r)])
    lo, hi = uniform_r_range(x)
    r = {"loose": lo, "strict": hi, "mid": (lo + hi) / 2, "dbi": (lo + hi) / 2}[cfg.r] if isinstance(cfg.r, str) else cfg.r
    r = int(min(max(round(r), 2), 60))
    breaks, centroids = K.uniform_breaks(x, r)
    return np.minimum(K.encode(x, breaks), r - 1), breaks, centroids


def candidates(y: np.ndarray, m: K.Markov, cfg: CleanerConfig, n: int, whole: bool = False) -> tuple[np.ndarray, Callable[[int], np.ndarray], int]:
    """(likelihood by budget, budget -> symbols, auto budget). The exact optimiser doubles its cap until the stop rule fires and the
    greedy one ends there, unless the whole curve is asked for; for long series the exact one works out those parts of its curve only
    that tell where the rule fires (elsewhere it is nan)."""
    most = max(1, int(cfg.max_rate * n))
    if cfg.optimizer == "global" and not whole and stopping.suits(m, most):
        return stopping.optimize_to_stop(y, m, most, cfg.m)
    if cfg.optimizer == "global":
        # the greedy's budget tells about how far the curve is needed
        guess = K.select_budget(K.optimize_greedy(y, m, most, cfg.m)[0], n, m.r, m.k, cfg.m)
        cap = most if whole else guess + guess // 4 + 64
        while True:
            cap = min(cap, most)
            curve, at = K.optimize_global(y, m, cap)
            if whole and cap == most and len(y) > m.k and m.r > 1:
                strings = at.all()
                at = lambda b: strings[b]
            c = K.select_budget(curve, n, m.r, m.k, cfg.m)
            if c < cap or cap == most:
                return curve, at, c
            cap *= 2
    if cfg.optimizer == "wide":
        curve, moves = K.optimize_greedy_wide(y, m, most)
        flat = [c for move in moves for c in move]
    else:
        curve, steps = K.optimize_greedy(y, m, most, None if whole else cfg.m)
        flat = [(i, s) for i, _, s, _ in steps]

    places, symbols = np.array([i for i, _ in flat], np.int64), np.array([s for _, s in flat], np.int64)

    def at(c: int) -> np.ndarray:
        out = y.copy()
        out[places[:c]] = symbols[:c]
        return out

    return curve, at, K.select_budget(curve, n, m.r, m.k, cfg.m)


def rmse(a: np.ndarray, b: np.ndarray) -> float:
    return float(np.sqrt(((a - b) ** 2).mean()))


def clean_series(x: np.ndarray, cfg: CleanerConfig, truth: np.ndarray | None = None) -> dict:
    """All phases on one series. Series too short to tell stay as they are."""
    n = len(x)
    y, breaks, centroids = symbolize(x, cfg) if n else (np.zeros(0, np.int64), np.zeros(0), np.zeros(0))
    r, k = len(centroids), cfg.k
    if n <= k + 1 or r < 2:
        return {"sym": y, "sym_clean": y.copy(), "value": x.copy(), "how": ["keep"] * n, "budget": 0, "r": r, "curve": np.zeros(1)}
    m = K.markov_homomorphic(y, centroids, k, cfg.eps, cfg.index) if cfg.eps > 0 else K.markov(y, r, k)
    curve, at, c = candidates(y, m, cfg, n, cfg.budget != "auto")
    if cfg.budget == "best_rmse":
        tried = K.Rebuilder(x, y, breaks, centroids, k, cfg.reconstruct)
        c = min(range(len(curve)), key=lambda b: (rmse(tried.update(at(b)), truth), b))
    elif not isinstance(cfg.budget, str):
        c = min(int(cfg.budget * n) if isinstance(cfg.budget, float) else int(cfg.budget), len(curve) - 1)
    built = K.Rebuilder(x, y, breaks, centroids, k, cfg.reconstruct)
    clean = at(c).astype(np.int64)  # once: the exact optimiser runs its stretches again for it
    return {"sym": y, "sym_clean": clean, "value": built.update(clean), "how": built.how(), "budget": c, "r": r, "curve": curve}


def apart(points: DataFrame, *keys: str, times: int = 1) -> DataFrame:
    """Points by series over all shuffle partitions. A series takes far longer than its bytes suggest, so adaptive execution must
    not put many of them into one task; a given number of partitions stays (one other than the default: an equal exchange below
    would take this one's place). `times` more of them where groups are few and long."""
    return points.repartition(1 + times * int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


def clean(points: DataFrame, cfg: CleanerConfig) -> DataFrame:
    """POINT -> REPAIR. Each series is one group; for one series beyond a worker's memory see chunked.clean_giant."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("idx")
        x = pdf["value"].to_numpy(float)
        d = clean_series(x, cfg, pdf["truth"].to_numpy(float) if "truth" in pdf else None)
        return pd.DataFrame({"series_id": pdf["series_id"], "idx": pdf["idx"], "value": x, "sym": d["sym"], "sym_clean": d["sym_clean"], "changed": d["sym"] != d["sym_clean"], "value_clean": d["value"], "how": d["how"]})

    cols = ["series_id", "idx", "value"] + (["truth"] if cfg.budget == "best_rmse" else [])
    return apart(points.select(*cols), "series_id").groupBy("series_id").applyInPandas(run, REPAIR)


def budget_curve(points: DataFrame, cfg: CleanerConfig) -> DataFrame:
    """CURVE with the stop rule's sides: c, lik, growth over k changes, expectation; with truth, the RMSE of each budget."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("idx")
        x, n = pdf["value"].to_numpy(float), len(pdf)
        y, breaks, centroids = symbolize(x, cfg)
        m = K.markov_homomorphic(y, centroids, cfg.k, cfg.eps) if cfg.eps > 0 else K.markov(y, len(centroids), cfg.k)
        curve, at, auto = candidates(y, m, cfg, n, True)
        c = np.arange(len(curve))
        gain = np.concatenate([np.full(min(cfg.k, len(c)), np.nan), curve[cfg.k :] - curve[: -cfg.k]])
        omega = np.concatenate([[0.0], np.cumsum(K.expected_gain(np.minimum(c[1:] / n, 0.999), cfg.k, m.r, cfg.m))])
        want = np.concatenate([np.full(min(cfg.k, len(c)), np.nan), omega[cfg.k :] - omega[: -cfg.k]])
        error = [np.nan] * len(c)
        if "truth" in pdf:
            built = K.Rebuilder(x, y, breaks, centroids, cfg.k, cfg.reconstruct)
            error = [rmse(built.update(at(b)), pdf["truth"].to_numpy(float)) for b in c.tolist()]
        return pd.DataFrame({"series_id": pdf["series_id"].iloc[0], "c": c, "lik": curve, "growth": gain, "expected": want, "rmse": error, "auto": c == auto})

    return apart(points, "series_id").groupBy("series_id").applyInPandas(run, "series_id string, c bigint, lik double, growth double, expected double, rmse double, auto boolean")


def run_method(points: DataFrame, method: str) -> DataFrame:
    """A baseline over every series: series_id, idx, value, value_clean. `points` may carry truth."""
    kernel, _ = baselines.METHODS[method]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("idx")
        truth = pdf["truth"].to_numpy(float) if "truth" in pdf else None
        x = pdf["value"].to_numpy(float)
        return pd.DataFrame({"series_id": pdf["series_id"], "idx": pdf["idx"], "value": x, "value_clean": kernel(x, truth if truth is not None else x)})

    kept = points.select(*[c for c in ("series_id", "idx", "value", "truth") if c in points.columns])
    return apart(kept, "series_id").groupBy("series_id").applyInPandas(run, "series_id string, idx bigint, value double, value_clean double")


def discard(points: DataFrame, flags: str = "dirty") -> DataFrame:
    """Drop flagged points (the straw man: what is left isn't comparable point by point)."""
    return points.where(~F.col(flags))


CLEANERS = {"global": CleanerConfig.global_(r_max=8), "greedy": CleanerConfig.greedy(r_max=8), "greedy_homo": CleanerConfig.greedy_homo()}


def compare(points: DataFrame, methods: list[str], cleaners: dict[str, CleanerConfig] | None = None) -> DataFrame:
    """series_id, method, n, rmse_dirty, rmse_cleaned, changed, uses_truth: every method on every series, each pair a group of
    its own, so methods and series run side by side."""
    cleaners = CLEANERS if cleaners is None else cleaners
    names = F.array(*[F.lit(x) for x in [*cleaners, *methods]])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        import time

        pdf = pdf.sort_values("idx")
        x, t, method = pdf["value"].to_numpy(float), pdf["truth"].to_numpy(float), pdf["method"].iloc[0]
        began = time.perf_counter()
        if method in cleaners:
            done = clean_series(x, cleaners[method], t)
            out, uses = done["value"], False
        else:
            out, uses = baselines.METHODS[method][0](x, t), baselines.METHODS[method][1]
        return pd.DataFrame({"series_id": [pdf["series_id"].iloc[0]], "method": [method], "n": [len(x)], "rmse_dirty": [rmse(x, t)], "rmse_cleaned": [rmse(out, t)], "changed": [int((out != x).sum())], "uses_truth": [uses], "seconds": [time.perf_counter() - began]})

    rows = points.select("series_id", "idx", "value", "truth", F.explode(names).alias("method"))
    return apart(rows, "series_id", "method", times=4).groupBy("series_id", "method").applyInPandas(run, "series_id string, method string, n bigint, rmse_dirty double, rmse_cleaned double, changed bigint, uses_truth boolean, seconds double")
