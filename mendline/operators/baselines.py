"""Baseline cleaners as array kernels: (values, **parameters) -> cleaned values. Families as described, in textbook forms."""

from __future__ import annotations

import heapq
import math
from array import array
from collections.abc import Callable
from dataclasses import dataclass
from statistics import NormalDist

import numpy as np


def moving_average(x: np.ndarray, w: int = 2, triangular: bool = False) -> np.ndarray:
    """Mean (or triangular mean) of the w neighbours on each side; replaces every point."""
    weight = np.concatenate([np.arange(1, w + 2), np.arange(w, 0, -1)]).astype(float) if triangular else np.ones(2 * w + 1)
    top, bottom = np.convolve(x, weight), np.convolve(np.ones(len(x)), weight)
    return top[w : w + len(x)] / bottom[w : w + len(x)]


def ewma(x: np.ndarray, alpha: float = 0.5) -> np.ndarray:
    out, s = np.empty(len(x)), None
    for i, v in enumerate(x.tolist()):
        s = v if s is None else alpha * v + (1 - alpha) * s
        out[i] = s
    return out


def lags(x: np.ndarray, p: int) -> np.ndarray:
    """Row i holds x[i+p-1] .. x[i], the predecessors of x[i+p]."""
    return np.lib.stride_tricks.sliding_window_view(x, p)[:-1, ::-1]


def ar_fit(x: np.ndarray, p: int) -> tuple[np.ndarray, float, float]:
    """(weights, mean, sd of residuals) of a least-squares autoregression on the centred series."""
    mean = float(x.mean())
    a, b = lags(x - mean, p), (x - mean)[p:]
    w = np.linalg.lstsq(a, b, rcond=None)[0]
    return w, mean, float((b - a @ w).std()) or 1e-12


def sweep(x: np.ndarray, p: int, predict, limit: float) -> np.ndarray:
    """Left to right: replace a point that is farther than `limit` from its prediction by repaired predecessors."""
    out = x.copy()
    for i in range(p, len(x)):
        v = predict(out[i - p : i])
        if abs(out[i] - v) > limit:
            out[i] = v
    return out


def ar_linear(x: np.ndarray, p: int = 3, theta: float = 2.5) -> np.ndarray:
    if len(x) < 3 * p + 2:
        return x.copy()
    w, mean, sd = ar_fit(x, p)
    return sweep(x, p, lambda past: mean + float((past[::-1] - mean) @ w), theta * sd)


#: Windows that the LSTM takes at a time, so that its trace stays small however long the series.
BLOCK = 4096


class Lstm:
    """One LSTM layer with a linear read-out, trained by Adam on windows of p values."""

    def __init__(self, hidden: int, rng: np.random.Generator):
        s = 1 / math.sqrt(hidden)
        self.h = hidden
        self.p = [rng.uniform(-s, s, (4 * hidden, 1 + hidden)), np.zeros(4 * hidden), rng.uniform(-s, s, hidden), np.zeros(1)]
        self.p[1][hidden : 2 * hidden] = 1
        self.m, self.v, self.t = [np.zeros_like(q) for q in self.p], [np.zeros_like(q) for q in self.p], 0

    def states(self, windows: np.ndarray, traced: bool = False) -> tuple[np.ndarray, np.ndarray, list]:
        """(outputs, last hidden state, trace) of one block; a column for each window."""
        H, n = self.h, len(windows)
        z, c, trace = np.zeros((1 + H, n)), np.zeros((H, n)), []
        for t in range(windows.shape[1]):
            z[0] = windows[:, t]
            g = self.p[0] @ z + self.p[1][:, None]
            g[3 * H :] *= 2
            s = 1 / (1 + np.exp(-g))
            i, f, o, u = s[:H], s[H : 2 * H], s[2 * H : 3 * H], 2 * s[3 * H :] - 1  # the last is tanh
            before, c = c, f * c + i * u
            tc = 2 / (1 + np.exp(-2 * c)) - 1
            if traced:
                trace.append((z.copy(), i, f, o, u, before, tc))
            np.multiply(o, tc, out=z[1:])
        return self.p[2] @ z[1:] + self.p[3], z[1:], trace

    def forward(self, windows: np.ndarray) -> np.ndarray:
        return np.concatenate([self.states(windows[lo : lo + BLOCK])[0] for lo in range(0, len(windows), BLOCK)])

    def train(self, windows: np.ndarray, target: np.ndarray, rate: float = 0.01) -> None:
        """One step by the gradient over all windows, which is summed over blocks of them."""
        H, grads = self.h, [np.zeros_like(q) for q in self.p]
        for lo in range(0, len(windows), BLOCK):
            y, h, trace = self.states(windows[lo : lo + BLOCK], True)
            d = 2 * (y - target[lo : lo + BLOCK]) / len(target)
            grads[2] += h @ d
            grads[3] += d.sum()
            dh, dc, g = self.p[2][:, None] * d[None], np.zeros_like(h), np.empty((4 * H, len(d)))
            for z, i, f, o, u, before, tc in reversed(trace):
                dc = dc + dh * o * (1 - tc * tc)
                g[:H], g[H : 2 * H] = dc * u * i * (1 - i), dc * before * f * (1 - f)
                g[2 * H : 3 * H], g[3 * H :] = dh * tc * o * (1 - o), dc * i * (1 - u * u)
                grads[0] += g @ z.T
                grads[1] += g.sum(1)
                dh, dc = self.p[0][:, 1:].T @ g, dc * f
        self.t += 1
        for q, g, m, v in zip(self.p, grads, self.m, self.v):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            q -= rate * (m / (1 - 0.9**self.t)) / (np.sqrt(v / (1 - 0.999**self.t)) + 1e-8)


def sweep_rows(x: np.ndarray, p: int, predict, limit: float, stretch: int = 1 << 16, rounds: int = 64) -> np.ndarray:
    """sweep() with a predictor of many windows at once. In a stretch all points are decided together, then those again whose
    predecessors have changed, until none is left: each round settles at least one more point from the left. What `rounds`
    rounds leave open is decided point by point."""
    out = x.copy()
    windows = np.lib.stride_tricks.sliding_window_view(out, p)  # shows every change of out
    for lo in range(p, len(x), stretch):
        hi = min(len(x), lo + stretch)
        todo = np.arange(lo, hi)
        for _ in range(rounds):
            v = predict(windows[todo - p])
            new = np.where(np.abs(x[todo] - v) > limit, v, x[todo])
            moved = todo[new != out[todo]]
            out[todo] = new
            todo = np.unique(moved[:, None] + np.arange(1, p + 1)[None])
            todo = todo[todo < hi]
            if not len(todo):
                break
        for i in range(todo[0], hi) if len(todo) else ():
            v = float(predict(windows[i - p : i - p + 1])[0])
            out[i] = v if abs(x[i] - v) > limit else x[i]
    return out


def ar_lstm(x: np.ndarray, p: int = 8, hidden: int = 8, epochs: int = 30, theta: float = 2.5, seed: int = 0) -> np.ndarray:
    if len(x) < 3 * p + 2 or x.std() == 0:
        return x.copy()
    mean, sd = float(x.mean()), float(x.std())
    z = (x - mean) / sd
    windows, target = lags(z, p)[:, ::-1], z[p:]
    net = Lstm(hidden, np.random.default_rng(seed))
    for _ in range(epochs):
        net.train(windows, target)
    limit = theta * float((target - net.forward(windows)).std())
    return mean + sd * sweep_rows(z, p, net.forward, limit)


def speed_bounds(truth: np.ndarray, q: float = 0.0) -> tuple[float, float]:
    v = np.diff(truth)
    return (float(np.quantile(v, q)), float(np.quantile(v, 1 - q))) if len(v) else (0.0, 0.0)


def speed_repair(x: np.ndarray, bounds: list[tuple[float, float]], window: int = 5) -> np.ndarray:
    """Sequential repair under speed intervals: the median of the candidates given by successors, put into the nearest interval
    that the repaired predecessor allows. One interval is the single-speed form, more are the multi-speed form."""
    out = x.copy()
    smin, smax = min(b[0] for b in bounds), max(b[1] for b in bounds)
    for i in range(1, len(x)):
        allowed = [(out[i - 1] + a, out[i - 1] + b) for a, b in bounds]
        if any(a - 1e-9 <= out[i] <= b + 1e-9 for a, b in allowed):
            continue
        ahead = x[i + 1 : i + 1 + window]
        d = np.arange(1, len(ahead) + 1)
        value = float(np.median(np.concatenate([[x[i]], ahead - smax * d, ahead - smin * d])))
        out[i] = min((min(max(value, a), b) for a, b in allowed), key=lambda v: abs(v - value))
    return out


def speed_likelihood(x: np.ndarray, theta: float | None = None, bins: int = 32, budget: float = 0.1, grid: int = 9) -> np.ndarray:
    """Greatest sum of log p(speed change) by a DP over the last two offsets, offsets on a grid within +-theta; every changed
    point pays a price, which is doubled until at most `budget` of the points change."""
    n = len(x)
    if n < 4 or x.std() == 0:
        return x.copy()
    theta = theta if theta is not None else float(x.std())
    change = np.diff(x, 2)
    edges = np.linspace(change.min() - 1e-9, change.max() + 1e-9, bins + 1)
    logp = np.log((np.histogram(change, edges)[0] + 1) / (len(change) + bins + 1))
    floor = math.log(1 / (len(change) + bins + 1))
    offsets = np.linspace(-theta, theta, grid)
    zero = grid // 2
    offsets[zero] = 0.0

    def score(u: np.ndarray) -> np.ndarray:
        at = np.searchsorted(edges, u, side="right") - 1
        return np.where((at >= 0) & (at < bins), logp[np.clip(at, 0, bins - 1)], floor)

    price = 0.5
    while True:
        pay = np.where(np.arange(grid) == zero, 0.0, -price)
        best, back = pay[:, None] + pay[None], []
        for i in range(2, n):
            u = (x[i] + offsets)[None, None] - 2 * (x[i - 1] + offsets)[None, :, None] + (x[i - 2] + offsets)[:, None, None]
            total = best[:, :, None] + score(u) + pay[None, None]
            back.append(total.argmax(0).astype(np.uint8))
            best = total.max(0)
        a, b = np.unravel_index(best.argmax(), best.shape)
        path = [int(b), int(a)]
        for step in reversed(back):
            path.append(int(step[path[-1], path[-2]]))
        chosen = np.array(path[::-1])
        if (chosen != zero).sum() <= budget * n or price > 64:
            return x + offsets[chosen]
        price *= 2


def reservoir_scores(x: np.ndarray, size: int = 50, horizon: int = 8, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(forecasts, window errors) of a fixed random recurrent state with a ridge read-out."""
    rng = np.random.default_rng(seed)
    mean, sd = float(x.mean()), float(x.std()) or 1.0
    z = (x - mean) / sd
    w = rng.normal(0, 1, (size, size)) * (rng.random((size, size)) < 0.2)
    w *= 0.9 / max(np.abs(np.linalg.eigvals(w)).max(), 1e-9)
    win, state, states = rng.uniform(-0.5, 0.5, size), np.zeros(size), np.empty((len(x), size))
    for i, v in enumerate(z.tolist()):
        state = np.tanh(w @ state + win * v)
        states[i] = state
    a, b = np.column_stack([np.ones(len(x) - 1), states[:-1]]), z[1:]
    coef = np.linalg.solve(a.T @ a + 1.0 * np.eye(size + 1), a.T @ b)
    forecast = np.concatenate([[x[0]], mean + sd * (a @ coef)])
    error = np.abs(x - forecast)
    starts = np.arange(0, len(x), horizon)
    return forecast, np.array([error[s : s + horizon].mean() for s in starts])


def reservoir_forecast(x: np.ndarray, size: int = 50, horizon: int = 8, quantile: float = 0.9, seed: int = 0) -> np.ndarray:
    if len(x) < 4 * horizon:
        return x.copy()
    forecast, score = reservoir_scores(x, size, horizon, seed)
    flagged = np.repeat(score > np.quantile(score, quantile), horizon)[: len(x)]
    return np.where(flagged, forecast, x)


def model_forecast(x: np.ndarray, p: int = 3, season: int | None = None, theta: float = 2.5, replace: str = "flagged") -> np.ndarray:
    """Difference once, regress on p lags and one seasonal lag (of the best autocorrelation), forecast one step."""
    n = len(x)
    if n < 12:
        return x.copy()
    d = np.diff(x)
    if season is None:
        most = min(len(d) // 3, 200)
        c = d - d.mean()
        power = np.array([float(c[s:] @ c[:-s]) for s in range(p + 1, most + 1)]) if most > p else np.zeros(0)
        season = int(power.argmax()) + p + 1 if len(power) else p + 1
    first = max(p, season)
    if len(d) < first + p + 4:
        return x.copy()
    cols = [np.ones(len(d) - first), *[d[first - j : len(d) - j] for j in range(1, p + 1)], d[first - season : len(d) - season]]
    a, b = np.column_stack(cols), d[first:]
    step = a @ np.linalg.lstsq(a, b, rcond=None)[0]
    forecast = x.copy()
    forecast[first + 1 :] = x[first:-1] + step
    error = np.abs(x - forecast)
    flagged = np.ones(n, bool) if replace == "all" else error > theta * (error[first + 1 :].std() or 1e-12)
    return np.where(flagged, forecast, x)


def triple_es_forecast(x: np.ndarray, a: float = 0.3, b: float = 0.05, g: float = 0.2, period: int = 12) -> np.ndarray:
    """One-step forecasts of additive level, trend and season recursions; the first period is taken as it is."""
    out = x.copy()
    if len(x) <= period:
        return out
    level, trend = float(x[:period].mean()), 0.0
    season = [float(v) - level for v in x[:period]]
    for i in range(period, len(x)):
        s = season[i % period]
        out[i] = level + trend + s
        new = a * (x[i] - s) + (1 - a) * (level + trend)
        trend = b * (new - level) + (1 - b) * trend
        season[i % period] = g * (x[i] - new) + (1 - g) * s
        level = new
    return out


def triple_es(x: np.ndarray, a: float = 0.3, b: float = 0.05, g: float = 0.2, period: int = 12, theta: float = 2.5) -> np.ndarray:
    forecast = triple_es_forecast(x, a, b, g, period)
    error = np.abs(x - forecast)
    return np.where(error > theta * (error[period:].std() if len(x) > period else math.inf), forecast, x)


def fft_lowpass(x: np.ndarray, share: float = 0.1) -> np.ndarray:
    f = np.fft.rfft(x)
    f[max(1, int(share * len(x) / 2)) + 1 :] = 0
    return np.fft.irfft(f, len(x))


def fft_reconstruct(x: np.ndarray, share: float = 0.1, theta: float = 2.5) -> np.ndarray:
    if len(x) < 4:
        return x.copy()
    low = fft_lowpass(x, share)
    error = np.abs(x - low)
    return np.where(error > theta * (error.std() or 1e-12), low, x)


def gaussian_breaks(alphabet: int) -> np.ndarray:
    return np.array([NormalDist().inv_cdf(i / alphabet) for i in range(1, alphabet)])


def grammar_words(x: np.ndarray, w: int = 24, paa: int = 4, alphabet: int = 4) -> list[str]:
    """Gaussian-area word of each z-scored sliding window."""
    windows, codes = np.lib.stride_tricks.sliding_window_view(x, w), []
    for lo in range(0, len(windows), 1 << 15):
        part = windows[lo : lo + (1 << 15)]
        sd = part.std(1, keepdims=True)
        z = np.where(sd > 1e-9, (part - part.mean(1, keepdims=True)) / np.where(sd > 1e-9, sd, 1), 0.0)
        letters = np.searchsorted(gaussian_breaks(alphabet), z.reshape(len(z), paa, w // paa).mean(2), side="right")
        codes.append(letters @ alphabet ** np.arange(paa - 1, -1, -1))
    kinds, at = np.unique(np.concatenate(codes), return_inverse=True)
    words = ["".join(chr(97 + c // alphabet**j % alphabet) for j in range(paa - 1, -1, -1)) for c in kinds.tolist()]
    return [words[i] for i in at.tolist()]


@dataclass
class Spans:
    """Rule occurrences: words [first, end), the rule, and the next larger occurrence around each (-1: none); `home` is the
    smallest occurrence around each word."""

    first: np.ndarray
    end: np.ndarray
    rule: np.ndarray
    parent: np.ndarray
    home: np.ndarray


def digram_spans(symbols: list[int]) -> Spans:
    """All rule occurrences when the most frequent repeated digram (ties: the smallest) is replaced again and again, from the left
    and without overlap. Counts move with each replacement, so the work grows with the replacements, not with text times rules.
    A digram's count only falls once the round that made it is over, so a heap of counts is brought up to date when read."""
    n = len(symbols)
    text, left, right = array("q", symbols), array("q", range(-1, n - 1)), array("q", [*range(1, n), -1] if n else [])
    node, end = array("q", [-1]) * n, array("q", range(1, n + 1))
    home, parent = array("q", [-1]) * n, array("q")
    first, last, rule = array("q"), array("q"), array("q")
    count: dict[tuple[int, int], int] = {}
    places: dict[tuple[int, int], array] = {}

    def note(d: tuple[int, int], i: int, by: int = 1) -> None:
        count[d] = count.get(d, 0) + by
        if d not in places:
            places[d] = array("q")
        places[d].append(i)

    def run(i: int, way: array) -> int:
        s, size = text[i], 0
        while i >= 0 and text[i] == s:
            i, size = way[i], size + 1
        return size

    def note_at(spots) -> set:
        """Count the digrams that begin at the spots, which go from left to right; of a run of equal symbols every other one."""
        met, run_end, odd = set(), -2, False
        for i in spots:
            j = right[i]
            if j >= 0:
                d = text[i], text[j]
                odd = not odd if d[0] == d[1] and run_end == i else True
                run_end = j if d[0] == d[1] else -2
                note(d, i, 1 if d[0] != d[1] or odd else 0)
                met.add(d)
        return met

    heap: list[tuple[int, int, int]] = []

    def enter(met) -> None:
        for d in met:
            if count[d] >= 2:
                heapq.heappush(heap, (-count[d], *d))
            else:
                del count[d], places[d]

    enter(note_at(range(n)))
    fresh = max(symbols, default=0) + 1
    while heap:
        c, a, b = heapq.heappop(heap)
        now = count.get((a, b), 0)
        if now != -c:
            if now >= 2:
                heapq.heappush(heap, (-now, a, b))
            else:
                count.pop((a, b), None)
                places.pop((a, b), None)
            continue
        made = []
        for i in places[a, b]:
            j = right[i]
            if text[i] != a or j < 0 or text[j] != b:
                continue
            before, after = left[i], right[j]
            if before >= 0 and text[before] != fresh and (text[before] != a or run(i, left) % 2 == 0):
                d = text[before], a
                if d in count:
                    count[d] -= 1
            if after >= 0 and (text[after] != b or run(j, right) % 2 == 0):
                d = b, text[after]
                if d in count:
                    count[d] -= 1
            new = len(first)
            for at in (i, j):
                if node[at] < 0:
                    home[at] = new
                else:
                    parent[node[at]] = new
            first.append(i)
            last.append(end[j])
            rule.append(fresh)
            parent.append(-1)
            text[i], text[j], node[i], end[i], right[i] = fresh, -1, new, end[j], after
            if after >= 0:
                left[after] = i
            made.append(i)
        del count[a, b], places[a, b]
        spots = []
        for i in made:
            if left[i] >= 0 and text[left[i]] != fresh:
                spots.append(left[i])
            spots.append(i)
        enter(note_at(spots))
        fresh += 1
    return Spans(*(np.array(v, np.int64) for v in (first, last, rule, parent, home)))


def digram_rules(symbols: list[int]) -> list[tuple[int, int]]:
    """Spans [first, end) of all rule occurrences of digram_spans()."""
    spans = digram_spans(symbols)
    return list(zip(spans.first.tolist(), spans.end.tolist()))


def grammar_rules(x: np.ndarray, w: int = 24, paa: int = 4, alphabet: int = 4, truth: np.ndarray | None = None, share: float = 0.1) -> np.ndarray:
    """Points that few rule spans cover are anomalous; they take the values at the same places of another occurrence of a rule
    that spans them, else of the best matching stretch (of the three nearest ones the closest to truth, where truth is given)."""
    n = len(x)
    if n < 3 * w:
        return x.copy()
    words = grammar_words(x, w, paa, alphabet)
    kept = np.array([0] + [i for i in range(1, len(words)) if words[i] != words[i - 1]])
    number = {v: i for i, v in enumerate(sorted(set(words)))}
    numbers = [number[words[i]] for i in kept.tolist()]
    del words
    spans = digram_spans(numbers)
    begin, stop = kept[spans.first], np.minimum(n, kept[spans.end - 1] + w)
    cover = np.cumsum(np.bincount(begin, minlength=n + 1) - np.bincount(stop, minlength=n + 1))[:n]
    flagged = cover <= np.quantile(cover, share)
    # occurrences of rules that write the same words go together
    rules, one = np.unique(spans.rule, return_index=True)
    alike: dict[tuple[int, ...], int] = {}
    group = np.array([alike.setdefault(tuple(numbers[lo:hi]), len(alike)) for lo, hi in zip(spans.first[one].tolist(), spans.end[one].tolist())], np.int64)
    group = group[np.searchsorted(rules, spans.rule)]
    order = np.argsort(group, kind="stable")
    edges = np.searchsorted(group[order], np.arange(len(alike) + 1))

    def occurrences(lo: int, hi: int) -> np.ndarray:
        """Starts of the run's places in the other occurrences of the rules that span it."""
        last, ahead = int(np.searchsorted(kept, lo, side="right")) - 1, int(np.searchsorted(kept, hi - w))
        around: set[int] = set()  # occurrences with a word up to `last` and one from `ahead` on
        for leaf in range(min(last, ahead), last + 1):
            s = int(spans.home[leaf])
            while s >= 0 and s not in around:
                around.add(s)
                s = int(spans.parent[s])
        found = [np.zeros(0, np.int64)]
        for s in around:
            if begin[s] <= lo and hi <= stop[s]:
                others = order[edges[group[s]] : edges[group[s] + 1]]
                c = begin[others]
                found.append(c[(c != begin[s]) & (c + hi - begin[s] <= stop[others])] + lo - begin[s])
        return np.unique(np.concatenate(found))

    return replaced_by_neighbours(x, flagged, w, truth, aligned=occurrences)


def runs_of(flagged: np.ndarray) -> list[tuple[int, int]]:
    """[first, end) of each run of flagged points."""
    edges = np.flatnonzero(np.diff(np.concatenate([[0], flagged.astype(np.int8), [0]])))
    return list(zip(edges[::2].tolist(), edges[1::2].tolist()))


def replaced_by_neighbours(x: np.ndarray, flagged: np.ndarray, w: int, truth: np.ndarray | None, options: int = 3, aligned: Callable[[int, int], list[int]] | None = None) -> np.ndarray:
    """Each run of flagged points takes the values of an unflagged stretch as long as itself, by the nearest unflagged points
    (half a window of them on either side). A run that no such stretch can fill is filled in parts of half its length. `aligned` names
    starts to be tried first, in place of all."""
    out, n, side = x.copy(), len(x), max(1, w // 2)
    bad, sound = np.concatenate([[0], np.cumsum(flagged)]), np.flatnonzero(~flagged)
    longest = max((hi - lo for lo, hi in runs_of(~flagged)), default=0)
    search, todo = Stretches(x, flagged), runs_of(flagged)[::-1]
    while todo:
        lo, hi = todo.pop()
        size = hi - lo
        if size > longest:
            if size > 1:
                todo += [(lo + size // 2, hi), (lo, lo + size // 2)]
            continue
        given = np.array(aligned(lo, hi), np.int64) if aligned else np.zeros(0, np.int64)
        given = given[(given >= 0) & (given + size <= n)]
        given = given[bad[given + size] == bad[given]]
        at = int(np.searchsorted(sound, lo))
        near = np.concatenate([sound[max(0, at - side) : at], sound[at : at + side]])
        best = search.of(given, near - lo, x[near], options) if len(given) else search.nearest(size, near - lo, x[near], options)
        fills = [x[j : j + size] for j in best.tolist()]
        if truth is not None:
            fills.sort(key=lambda f: float(((f - truth[lo:hi]) ** 2).sum()))
        out[lo:hi] = fills[0]
    return out


class Stretches:
    """Search for the unflagged stretches whose surroundings are nearest: mean squared difference over the unflagged points of the
    surroundings, of which at least half must be there (where no stretch has so many: at least one). Ties go to the earlier."""

    BLOCK, SPAN = 1 << 16, 6

    def __init__(self, x: np.ndarray, flagged: np.ndarray):
        self.x, self.sound, self.n = x, ~flagged, len(x)
        self.bad = np.concatenate([[0], np.cumsum(flagged)])
        self.pad, self.index = 0, None

    def padded(self, offsets: np.ndarray) -> None:
        """Values and weights that can be read at all offsets of all starts."""
        reach = int(np.abs(offsets).max(initial=0)) + 1
        if reach > self.pad:
            self.pad = 2 * reach
            self.weight = np.pad(self.sound.astype(float), self.pad)
            self.count = self.weight.astype(np.uint8)
            self.value = np.pad(self.x, self.pad)

    def distances(self, some: np.ndarray, offsets: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(points seen, mean squared difference over them) of each start."""
        at = some[:, None] + offsets[None]
        inside = (at >= 0) & (at < self.n)
        at = np.clip(at, 0, self.n - 1)
        inside &= self.sound[at]
        seen = inside.sum(1)
        return seen, np.where(inside, (self.x[at] - values[None]) ** 2, 0).sum(1) / np.maximum(seen, 1)

    def of(self, some: np.ndarray, offsets: np.ndarray, values: np.ndarray, options: int) -> np.ndarray:
        seen, d = self.distances(some, offsets, values)
        enough = 2 * seen >= len(offsets) if (2 * seen >= len(offsets)).any() else seen > 0
        return some[np.argsort(np.where(enough, d, np.inf), kind="stable")[:options]]

    def all(self, size: int, offsets: np.ndarray, values: np.ndarray, options: int) -> np.ndarray:
        """of() for all unflagged stretches, a block of starts at a time. A start is dropped once what a part of the points adds
        exceeds what the best ones so far have in all."""
        self.padded(offsets)
        total, few = len(offsets), max(1, len(offsets) // 3)
        starts = range(0, self.n - size + 1, self.BLOCK)
        for need in (-(-total // 2), 1):
            best, dist = np.zeros(0, np.int64), np.zeros(0)
            for lo in starts:
                hi = min(lo + self.BLOCK, self.n - size + 1)
                slices = [slice(self.pad + lo + o, self.pad + hi + o) for o in offsets.tolist()]
                seen = np.zeros(hi - lo, np.uint8 if total < 256 else np.int64)
                for part in slices:
                    seen += self.count[part]
                fit = (self.bad[lo + size : hi + size] == self.bad[lo:hi]) & (seen >= need)
                if len(best) == options:
                    most, miss = dist[-1] * total * (1 + 1e-9), np.zeros(hi - lo)
                    for part, v in zip(slices[:few], values[:few].tolist()):
                        d = self.value[part] - v
                        d *= d
                        d *= self.weight[part]
                        miss += d
                    fit &= miss <= most
                    some = np.flatnonzero(fit)
                    part = miss[some]
                    for o, v in zip(offsets[few:].tolist(), values[few:].tolist()):
                        if not len(some):
                            break
                        at = some + (lo + o + self.pad)
                        part = part + (self.value[at] - v) ** 2 * self.weight[at]
                        left = part <= most
                        some, part = some[left], part[left]
                else:
                    some = np.flatnonzero(fit)
                if len(some):
                    some = some + lo
                    both, d = np.concatenate([best, some]), np.concatenate([dist, self.distances(some, offsets, values)[1]])
                    first = np.argsort(d, kind="stable")[:options]
                    best, dist = both[first], d[first]
            if len(best):
                break
        if len(best) < options:  # the others are as good as each other
            rest = np.flatnonzero(self.bad[size:] == self.bad[: self.n - size + 1])
            best = np.concatenate([best, rest[~np.isin(rest, best)]])[:options]
        return best

    def ready(self) -> None:
        """Groups by value of the windows of SPAN points beside an unflagged point, and their bounds. Windows of a group are flagged at the
        same places, which have no bounds."""
        w, n = self.SPAN, self.n
        starts, mask = np.arange(n - w + 1), np.zeros(n - w + 1, np.int64)
        for j in range(w):
            mask += (~self.sound[starts + j]).astype(np.int64) << j
        mask[~(np.pad(self.sound, 1)[starts] | np.pad(self.sound, 1)[starts + w + 1])] = -1
        plain, order, groups = np.where(self.sound, self.x, 0), np.argsort(mask, kind="stable"), []
        for some in np.split(order, np.flatnonzero(np.diff(mask[order])) + 1):
            if mask[some[0]] >= 0:
                groups += halved(plain, w, 256, some)
        low, high = (np.array([[f(self.x[g + j]) if self.sound[g[0] + j] else end for j in range(w)] for g in groups]).reshape(-1, w) for f, end in ((np.min, -np.inf), (np.max, np.inf)))
        self.index = groups, low, high

    def nearest(self, size: int, offsets: np.ndarray, values: np.ndarray, options: int) -> np.ndarray:
        """all() by groups of windows: where the SPAN points next to the run are unflagged, a stretch is looked at only if the bounds of the
        group of its own such window are as near as the best ones so far."""
        w, n, total = self.SPAN, self.n, len(offsets)
        left, right = (len(o) == w and o[-1] - o[0] == w - 1 for o in (offsets[:w], offsets[-w:]))
        left, right = left and offsets[w - 1] == -1, right and offsets[-w] == size
        if n < self.BLOCK or not (left or right):
            return self.all(size, offsets, values, options)
        if self.index is None:
            self.ready()
        groups, low, high = self.index
        self.padded(offsets)
        o, v = (int(offsets[0]), values[:w]) if left else (int(offsets[-w]), values[-w:])
        best, dist, need = np.zeros(0, np.int64), np.zeros(0), -(-total // 2)

        def look(some: np.ndarray) -> None:
            nonlocal best, dist
            some = some[(some >= 0) & (some + size <= n)]
            some = some[self.bad[some + size] == self.bad[some]]
            if len(best) == options:
                part, most = np.zeros(len(some)), dist[-1] * total * (1 + 1e-9)
                for a, b in zip(offsets.tolist(), values.tolist()):
                    at = some + (a + self.pad)
                    part = part + (self.value[at] - b) ** 2 * self.weight[at]
                    keep = part <= most
                    some, part = some[keep], part[keep]
            if len(some):
                seen, d = self.distances(some, offsets, values)
                both, d = np.concatenate([best, some[seen >= need]]), np.concatenate([dist, d[seen >= need]])
                first = np.lexsort((both, d))[:options]
                best, dist = both[first], d[first]

        bound = (np.maximum(np.maximum(low - v, v - high), 0) ** 2).sum(1)
        order = np.argsort(bound, kind="stable")
        at, many = 0, 4
        while at < len(order) and (len(best) < options or bound[order[at]] <= dist[-1] * total * (1 + 1e-9)):
            part = order[at : at + many]
            if len(best) == options:
                part = part[bound[part] <= dist[-1] * total * (1 + 1e-9)]
            look(np.concatenate([groups[g] for g in part.tolist()]) - o)
            at, many = at + many, min(2 * many, 256)
        ends = np.unique(np.concatenate([np.arange(min(max(-o, 0), n)), np.arange(max(n - w + 1 - o, 0), n)]))  # their windows are not all there
        look(ends)
        return best if len(best) == options else self.all(size, offsets, values, options)


def halved(x: np.ndarray, w: int, most: int, starts: np.ndarray | None = None) -> list[np.ndarray]:
    """Starts of all (or the given) windows of w points in groups of at most `most`, halved by the place where a group varies most."""
    groups, todo = [], [np.arange(len(x) - w + 1) if starts is None else starts]
    while todo:
        some = todo.pop()
        if len(some) <= most:
            groups.append(some)
            continue
        at = int(np.argmax([x[some + j].var() for j in range(w)]))
        cut = np.argpartition(x[some + at], len(some) // 2)
        todo += [some[cut[: len(some) // 2]], some[cut[len(some) // 2 :]]]
    return groups


def density_scores(x: np.ndarray, w: int = 12, k: int = 5, most: int = 1024) -> np.ndarray:
    """Mean distance to the k nearest non-overlapping windows over the same mean of these neighbours. Windows are grouped by value;
    a window is compared with a group only where the group's bounds are nearer than its k-th neighbour so far, so neither all
    distances are made nor held."""
    windows = np.lib.stride_tricks.sliding_window_view(x, w)
    n, groups = len(windows), halved(x, w, most)
    low, high = (np.array([[f(x[g + j]) for j in range(w)] for g in groups]) for f in (np.min, np.max))
    near, reach, square = np.zeros((n, k), np.int64), np.empty(n), (windows**2).sum(1)
    for own, g in enumerate(groups):
        mine = windows[g]
        best, at = np.full((len(g), k), np.inf), np.zeros((len(g), k), np.int64)
        kth = np.full(len(g), np.inf)

        def visit(other: int, rows: np.ndarray) -> None:
            them = groups[other]
            d = mine[rows] @ windows[them].T
            d *= -2
            d += square[g[rows], None]
            d += square[them]
            some = np.flatnonzero((d < kth[rows, None]).any(1))
            rows, d = rows[some], d[some]
            if not len(rows):
                return
            d[np.abs(g[rows, None] - them[None]) < w] = np.inf
            both = np.concatenate([best[rows], d], 1)
            take = np.argpartition(both, k - 1, 1)[:, :k]
            best[rows] = np.take_along_axis(both, take, 1)
            at[rows] = np.where(take < k, np.take_along_axis(at[rows], np.minimum(take, k - 1), 1), them[np.maximum(take - k, 0)])
            kth[rows] = best[rows].max(1)

        visit(own, np.arange(len(g)))
        apart = (np.maximum(np.maximum(low - high[own], low[own] - high), 0) ** 2).sum(1)
        others = np.flatnonzero(apart < kth.max())
        others = others[others != own]
        # where few windows of the group can have a neighbour elsewhere, bounds are made for these only
        reached = np.searchsorted(np.sort(kth), apart[others], side="right")
        if 8 * (len(g) - reached).sum() < len(g) * len(others):
            for c in others[np.argsort(apart[others], kind="stable")].tolist():
                rows = np.flatnonzero(apart[c] < kth)
                if not len(rows):
                    break
                v = mine[rows]
                rows = rows[(np.maximum(np.maximum(low[c] - v, v - high[c]), 0) ** 2).sum(1) < kth[rows]]
                if len(rows):
                    visit(c, rows)
        else:
            bound = np.zeros((len(g), len(others)))
            for j in range(w):
                v = mine[:, j, None]
                bound += np.maximum(np.maximum(low[others, j] - v, v - high[others, j]), 0) ** 2
            for c in np.argsort(bound.mean(0), kind="stable").tolist():
                rows = np.flatnonzero(bound[:, c] < kth)
                if len(rows):
                    visit(int(others[c]), rows)
        near[g] = at
        exact = np.sqrt(((mine[:, None] - windows[at]) ** 2).sum(2))  # equal windows are at distance 0
        reach[g] = np.where(np.isfinite(best), exact, np.inf).mean(1)
    return reach / np.maximum(reach[near].mean(1), 1e-12)


def density_neighbors(x: np.ndarray, w: int = 12, k: int = 5, theta: float = 1.5, truth: np.ndarray | None = None) -> np.ndarray:
    if len(x) < 3 * w + k:
        return x.copy()
    score = density_scores(x, w, k)
    flagged = np.zeros(len(x), bool)
    for i in np.flatnonzero(score > theta).tolist():
        flagged[i : i + w] = True
    return replaced_by_neighbours(x, flagged, w, truth)


def with_truth_bounds(x: np.ndarray, truth: np.ndarray) -> np.ndarray:
    return speed_repair(x, [speed_bounds(truth)])


def multi_speed(x: np.ndarray, truth: np.ndarray) -> np.ndarray:
    """Two intervals around the truth's falling and rising speeds."""
    v = np.diff(truth)
    bounds = [(float(p.min()), float(p.max())) for p in (v[v < 0], v[v >= 0]) if len(p)] or [(0.0, 0.0)]
    return speed_repair(x, bounds)


#: name -> (kernel of (values, truth), whether it is given the truth)
METHODS = {
    "moving_average": (lambda x, t: moving_average(x), False),
    "ewma": (lambda x, t: ewma(x), False),
    "ar_linear": (lambda x, t: ar_linear(x), False),
    "ar_lstm": (lambda x, t: ar_lstm(x), False),
    "speed_screen": (with_truth_bounds, True),
    "speed_multi": (multi_speed, True),
    "speed_likelihood": (lambda x, t: speed_likelihood(x), False),
    "reservoir_forecast": (lambda x, t: reservoir_forecast(x), False),
    "model_forecast": (lambda x, t: model_forecast(x), False),
    "triple_es": (lambda x, t: triple_es(x), False),
    "fft_reconstruct": (lambda x, t: fft_reconstruct(x), False),
    "grammar_rules": (lambda x, t: grammar_rules(x, truth=t), True),
    "density_neighbors": (lambda x, t: density_neighbors(x, truth=t), True),
}
