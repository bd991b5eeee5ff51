"""Array kernels that run inside workers, one series (or chunk) at a time. Symbols are 0..r-1, indices are 0-based here."""

from __future__ import annotations

import hashlib
import heapq
import math
from dataclasses import dataclass

import numpy as np

NEG = -np.inf


# ---------------------------------------------------------------- symbolisation
def uniform_breaks(x: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray]:
    """(breakpoints, centroids) of r regions of equal width; centroids are midpoints."""
    lo, hi = float(x.min()), float(x.max())
    width = (hi - lo) / r
    return lo + width * np.arange(1, r), lo + width * (np.arange(r) + 0.5)


def encode(x: np.ndarray, breaks: np.ndarray) -> np.ndarray:
    """Half-open regions, the last one closed."""
    return np.searchsorted(breaks, x, side="right").astype(np.int64)


def kmeans_1d(x: np.ndarray, r: int, max_iter: int = 100) -> np.ndarray:
    """Lloyd's iterations on distinct sorted values with counts, started at equally spaced centres over the range."""
    values, counts = np.unique(x, return_counts=True)
    r = min(r, len(values))
    centres = np.linspace(values[0], values[-1], r) if r > 1 else np.array([np.average(values, weights=counts)])
    cum_n, cum_s = np.concatenate([[0], np.cumsum(counts)]), np.concatenate([[0.0], np.cumsum(values * counts)])
    for _ in range(max_iter):
        edges = np.concatenate([[0], np.searchsorted(values, (centres[1:] + centres[:-1]) / 2, side="right"), [len(values)]])
        n, s = np.diff(cum_n[edges]), np.diff(cum_s[edges])
        moved = np.where(n > 0, s / np.maximum(n, 1), centres)
        if np.array_equal(moved, centres):
            break
        centres = moved
    return np.unique(centres)


def kmeans_exact_1d(x: np.ndarray, r: int) -> np.ndarray:
    """Best centres by dynamic programming over sorted distinct values (for verification on small inputs)."""
    v, c = np.unique(x, return_counts=True)
    u, r = len(v), min(r, len(v))
    n, s, q = (np.concatenate([[0.0], np.cumsum(a)]) for a in (c, v * c, v * v * c))
    cost = lambda i, j: q[j] - q[i] - (s[j] - s[i]) ** 2 / (n[j] - n[i])
    best, back = [cost(0, j) if j else 0.0 for j in range(u + 1)], []
    for g in range(1, r):
        row, arg = [math.inf] * (u + 1), [0] * (u + 1)
        for j in range(g + 1, u + 1):
            row[j], arg[j] = min((best[i] + cost(i, j), i) for i in range(g, j))
        best, back = row, [*back, arg]
    cuts = [u]
    for arg in reversed(back):
        cuts.append(arg[cuts[-1]])
    cuts = [*reversed(cuts)]
    cuts = [0, *cuts] if cuts[0] else cuts
    return np.array([(s[b] - s[a]) / (n[b] - n[a]) for a, b in zip(cuts, cuts[1:])])


def davies_bouldin(x: np.ndarray, sym: np.ndarray) -> float:
    """Mean over clusters of the worst (scatter + scatter) / centre distance; infinite for one cluster."""
    kinds = np.unique(sym)
    if len(kinds) < 2:
        return math.inf
    centre = np.array([x[sym == s].mean() for s in kinds])
    scatter = np.array([np.abs(x[sym == s] - m).mean() for s, m in zip(kinds, centre)])
    gap = np.abs(centre[:, None] - centre[None])
    np.fill_diagonal(gap, math.inf)
    return float(((scatter[:, None] + scatter[None]) / gap).max(1).mean())


def midpoints(centres: np.ndarray) -> np.ndarray:
    return (centres[1:] + centres[:-1]) / 2


def choose_r(x: np.ndarray, r_max: int | None = None) -> tuple[int, list[tuple[int, float]]]:
    """(r of the least Davies-Bouldin index, all (r, index)); r_max defaults to min(15, distinct / 2)."""
    distinct = len(np.unique(x))
    r_max = r_max or min(15, max(2, distinct // 2))
    seen = []
    for r in range(2, r_max + 1):
        c = kmeans_1d(x, r)
        seen.append((r, davies_bouldin(x, encode(x, midpoints(c)))))
    best = min(seen, key=lambda s: (s[1], s[0]))
    return best[0], seen


# ---------------------------------------------------------------- Markov statistics
@dataclass
class Markov:
    """Smoothed log conditionals of every order up to k: logp[j] has one axis for each of j context symbols and one more."""

    r: int
    k: int
    n: int
    logp: list[np.ndarray]  # flat, index = base-r number of (context, symbol)

    def terms(self, y: np.ndarray) -> np.ndarray:
        """Log conditional of each position."""
        out = np.empty(len(y))
        code = np.zeros(len(y), np.int64)
        for j in range(self.k + 1):
            if j:
                code[j:] += y[:-j] * self.r**j
            else:
                code += y
            at = slice(j, None) if j == self.k else slice(j, j + 1)
            out[at] = self.logp[j][code[at]]
        return out

    def log_likelihood(self, y: np.ndarray) -> float:
        return float(self.terms(y).sum())

    def perplexity(self, y: np.ndarray) -> float:
        return math.exp(-self.log_likelihood(y) / len(y)) if len(y) else math.nan


def gram_counts(y: np.ndarray, r: int, order: int) -> np.ndarray:
    """Counts of all `order`-tuples, by base-r code; the tuple at the very end counts too."""
    if len(y) < order:
        return np.zeros(r**order, np.int64)
    code = np.zeros(len(y) - order + 1, np.int64)
    for j in range(order):
        code = code * r + y[j : len(y) - order + 1 + j]
    return np.bincount(code, minlength=r**order)


def markov(y: np.ndarray, r: int, k: int) -> Markov:
    counts = [np.array([len(y)]), *[gram_counts(y, r, j) for j in range(1, k + 2)]]
    logp = [np.log((counts[j + 1] + 1) / (np.repeat(counts[j], r) + r)) for j in range(k + 1)]
    return Markov(r, k, len(y), logp)


# ---------------------------------------------------------------- homomorphic patterns
def znorm_rows(p: np.ndarray) -> np.ndarray:
    """Rows at mean 0 and deviation 1; constant rows become zero."""
    d = p - p.mean(1, keepdims=True)
    sd = np.sqrt((d * d).mean(1, keepdims=True))
    return np.where(sd > 1e-12, d / np.where(sd > 1e-12, sd, 1), 0.0)


def pattern_distance(a: np.ndarray, b: np.ndarray) -> float:
    za, zb = znorm_rows(np.array([a, b], float))
    return float(np.sqrt(((za - zb) ** 2).mean()))


def digits(codes: np.ndarray, r: int, width: int) -> np.ndarray:
    return np.stack([codes // r ** (width - 1 - j) % r for j in range(width)], 1)


def nearest(z: np.ndarray, bases: np.ndarray, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
    """(index, distance) of the nearest base of each row; ties go to the earlier base."""
    at, far = np.empty(len(z), np.int64), np.empty(len(z))
    for lo in range(0, len(z), block):
        part = z[lo : lo + block]
        d2 = (part * part).mean(1)[:, None] + (bases * bases).mean(1)[None] - 2 * part @ bases.T / bases.shape[1]
        at[lo : lo + block] = d2.argmin(1)
        far[lo : lo + block] = np.sqrt(np.maximum(d2[np.arange(len(part)), at[lo : lo + block]], 0))
    return at, far


class Bases:
    """Bases found in order of first occurrence; `index`: 'scan' compares with all, 'grid' with those in neighbouring cells."""

    SPAN = 1 << 31

    def __init__(self, width: int, eps: float, index: str = "grid"):
        self.eps, self.width, self.index = eps, width, index
        self.rows: list[np.ndarray] = []
        self.table = np.empty((64, width))
        self.cells: dict[tuple, list[int]] = {}
        self.step = max(eps / 2 * math.sqrt(width), 1e-9)
        self.sorted: tuple[np.ndarray, np.ndarray] | None = None

    def cell(self, z: np.ndarray) -> tuple:
        return tuple(np.floor(z[:2] / self.step).astype(int).tolist())

    def find(self, z: np.ndarray) -> tuple[int, float]:
        """Nearest base and its distance; the grid only knows bases that can be within eps / 2. Ties go to the earlier base."""
        if self.index == "scan":
            some = np.arange(len(self.rows))
        else:
            a, b = self.cell(z)
            some = np.array(sorted(i for da in (-1, 0, 1) for db in (-1, 0, 1) for i in self.cells.get((a + da, b + db), ())), np.int64)
        if not len(some):
            return -1, math.inf
        d = ((self.table[some] - z) ** 2).mean(1)
        i = int(d.argmin())
        return int(some[i]), math.sqrt(float(d[i]))

    def number(self, z: np.ndarray) -> np.ndarray:
        """One number for the cell of each row; that of the cell below in the first coordinate is less by SPAN."""
        if self.width < 2:
            return np.zeros(len(z), np.int64)
        cells = np.floor(z[:, :2] / self.step).astype(np.int64)
        return cells[:, 0] * self.SPAN + cells[:, 1]

    def by_cell(self) -> tuple[np.ndarray, np.ndarray]:
        """(cells' numbers in order, bases in that order)."""
        if self.sorted is None or len(self.sorted[0]) != len(self.rows):
            held = self.number(self.table[: len(self.rows)])
            order = np.argsort(held, kind="stable")
            self.sorted = held[order], order
        return self.sorted

    def place(self, z: np.ndarray) -> tuple[int, bool]:
        """The base of the pattern; True if it became one itself."""
        i, d = self.find(z)
        if i >= 0 and d < self.eps / 2:
            return i, False
        if len(self.rows) == len(self.table):
            self.table = np.concatenate([self.table, np.empty_like(self.table)])
        self.table[len(self.rows)] = z
        self.rows.append(z)
        self.cells.setdefault(self.cell(z) if len(z) > 1 else (0, 0), []).append(len(self.rows) - 1)
        return len(self.rows) - 1, True


def homomorphic_sets(y: np.ndarray, centroids: np.ndarray, k: int, eps: float, index: str = "grid") -> tuple[np.ndarray, dict[int, list[int]], Bases]:
    """(base patterns' codes, base number -> member codes, bases) over the (k+1)-patterns of y, in order of occurrence.
    Every occurrence is filed again, so a pattern can join a nearer base that came later and stay in the earlier set."""
    r = len(centroids)
    code = np.zeros(max(len(y) - k, 0), np.int64)
    for j in range(k + 1):
        code = code * r + y[j : len(y) - k + j]
    bases, members, own = Bases(k + 1, eps, index), {}, []
    z = {c: v for c, v in zip(np.unique(code).tolist(), znorm_rows(centroids[digits(np.unique(code), r, k + 1)]))} if len(code) else {}
    filed: dict[int, tuple[int, int]] = {}
    for c in code.tolist():
        known = filed.get(c)
        if known and known[1] == len(bases.rows):
            continue
        b, new = bases.place(z[c])
        if new:
            own.append(c)
        if c not in members.setdefault(b, []):
            members[b].append(c)
        filed[c] = (b, len(bases.rows))
    return np.array(own, np.int64), members, bases


def close_bases(z: np.ndarray, bases: Bases, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
    """(index, distance) of the nearest base within eps / 2 of each row, else (-1, inf); ties go to the earlier base. Only
    bases in the row's cell and the cells beside it are compared."""
    table, (held, order), span = bases.table, bases.by_cell(), bases.SPAN
    index, far = np.full(len(z), -1, np.int64), np.full(len(z), math.inf)
    for start in range(0, len(z), block):
        part = z[start : start + block]
        of, which = [], []
        for row in (-1, 0, 1):  # the three cells of a row of cells have numbers in sequence
            at = bases.number(part) + row * span
            lo, hi = np.searchsorted(held, at - 1, side="left"), np.searchsorted(held, at + 1, side="right")
            size = hi - lo
            of.append(np.repeat(np.arange(len(part)), size))
            which.append(order[np.arange(size.sum()) - np.repeat(np.cumsum(size) - size - lo, size)])
        of, which = np.concatenate(of), np.concatenate(which)
        d = np.sqrt(((part[of] - table[which]) ** 2).mean(1))
        close = np.flatnonzero(d < bases.eps / 2)
        close = close[np.lexsort((which[close], d[close], of[close]))]
        rows, first = np.unique(of[close], return_index=True)
        index[start + rows], far[start + rows] = which[close[first]], d[close[first]]
    return index, far


class JoinedLogp:
    """Log conditionals of order k whose counts are summed over the pattern's set, worked out for a pattern when it is first
    asked for: a series of n points asks for a part of the r^(k+1) patterns only."""

    def __init__(self, y: np.ndarray, centroids: np.ndarray, k: int, members: dict[int, list[int]], bases: Bases):
        self.r, self.k, self.centroids, self.bases = len(centroids), k, centroids, bases
        code = np.zeros(len(y) - k, np.int64)
        for j in range(k + 1):
            code = code * self.r + y[j : len(y) - k + j]
        self.codes, self.counts = np.unique(code, return_counts=True)
        self.context = gram_counts(y, self.r, k)
        filed = np.concatenate([np.array(members[b], np.int64) for b in range(len(bases.rows))])
        starts = np.cumsum([0, *[len(members[b]) for b in range(len(bases.rows) - 1)]])
        self.top, self.below = np.add.reduceat(self.own(filed), starts), np.add.reduceat(self.context[filed // self.r], starts)
        self.even = np.allclose(np.diff(centroids, 2), 0, atol=1e-9 * max(1.0, float(np.abs(centroids).max())))
        self.known = np.full(self.r ** (k + 1), np.nan)

    def own(self, codes: np.ndarray) -> np.ndarray:
        """Counts of the patterns themselves."""
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        return np.where(self.codes[at] == codes, self.counts[at], 0)

    def make(self, codes: np.ndarray) -> None:
        shape, back = codes, slice(None)
        if self.even:  # patterns that are shifts of each other have one shape, looked up once
            ones = sum(self.r**j for j in range(self.k + 1))
            shape, back = np.unique(codes - digits(codes, self.r, self.k + 1).min(1) * ones, return_inverse=True)
        at = close_bases(znorm_rows(self.centroids[digits(shape, self.r, self.k + 1)]), self.bases)[0][back]
        joined = (self.top[at] + 1) / (self.below[at] + self.r)
        self.known[codes] = np.log(np.where(at >= 0, joined, (self.own(codes) + 1) / (self.context[codes // self.r] + self.r)))

    def __getitem__(self, codes: np.ndarray) -> np.ndarray:
        got = self.known[codes]
        lost = np.isnan(got)
        if lost.any():
            self.make(np.unique(codes[lost]))
            got = self.known[codes]
        return got

    def reshape(self, *shape: int) -> np.ndarray:
        """All conditionals, for the exact optimiser."""
        return self[np.arange(len(self.known))].reshape(*shape)


def markov_homomorphic(y: np.ndarray, centroids: np.ndarray, k: int, eps: float, index: str = "grid") -> Markov:
    """Conditionals of order k whose counts are summed over the pattern's set; patterns far from every base keep their own."""
    r = len(centroids)
    if eps <= 0 or len(y) <= k:
        return markov(y, r, k)
    plain = markov(y, r, k - 1) if k else Markov(r, 0, len(y), [])
    _, members, bases = homomorphic_sets(y, centroids, k, eps, index)
    return Markov(r, k, len(y), [*plain.logp, JoinedLogp(y, centroids, k, members, bases)])


# ---------------------------------------------------------------- optimisers
def heads(y: np.ndarray, m: Markov) -> tuple[np.ndarray, np.ndarray]:
    """(changes, log likelihood) of every string of the first k positions."""
    r, k = m.r, m.k
    start = digits(np.arange(r**k), r, k) if k else np.zeros((1, 0), np.int64)
    cost = (start != y[:k]).sum(1) if k else np.zeros(1, np.int64)
    lik = np.zeros(r**k)
    for i in range(k):
        code = np.zeros(len(start), np.int64)
        for j in range(i + 1):
            code = code * r + start[:, j]
        lik += m.logp[i][code]
    return cost, lik


def optimize_global(y: np.ndarray, m: Markov, most: int) -> tuple[np.ndarray, callable]:
    """(greatest likelihood with at most c changes for c = 0..most, retrace(c) -> symbols). Exact, over (position, last k, cost).

    Going forward only the greatest likelihoods are kept, and of these one table each `stride` positions. Going back, a stretch is run
    again from its table, for the costs that it can have spent only; so memory is that of some tables, not of all steps."""
    n, r, k = len(y), m.r, m.k
    if n <= k or r < 2:
        return np.full(most + 1, m.log_likelihood(y) if n else 0.0), lambda c: y.copy()
    rest = r ** max(k - 1, 0)
    first = r if k else 1
    cost, lik = heads(y, m)
    begin = np.full((r**k, most + 1), NEG)
    fit = cost <= most
    begin[np.flatnonzero(fit), cost[fit]] = lik[fit]
    step = m.logp[k].reshape(first, rest, r)

    def ahead(slab: np.ndarray, i: int) -> np.ndarray:
        """The table behind position i from the one before it: state, cost."""
        old = slab.reshape(first, rest, 1, -1)
        new = np.full((rest, r, slab.shape[1]), NEG)
        best = np.empty(new.shape[1:])
        part = np.empty_like(best)
        for b in range(rest):  # one middle at a time, so that the tables at work stay in the cache
            np.add(old[0, b], step[0, b, :, None], out=best)
            for a in range(1, first):
                np.add(old[a, b], step[a, b, :, None], out=part)
                np.maximum(best, part, out=best)
            new[b, :, 1:] = best[:, :-1]
            new[b, y[i]] = best[y[i]]
        out = new.reshape(rest * r, -1)
        return out if k else out.max(0, keepdims=True)

    stride = max(1, math.isqrt(n - k))
    tables, slab = [], begin
    for i in range(k, n):
        if (i - k) % stride == 0:
            tables.append(slab)
        slab = ahead(slab, i)
    exact = slab.max(0)
    curve = np.maximum.accumulate(exact)

    def retrace(c: int) -> np.ndarray:
        c = int(np.flatnonzero(exact[: c + 1] == curve[c])[0])
        out, state = y.copy(), int(slab[:, c].argmax())
        for s in range(len(tables) - 1, -1, -1):
            lo, hi = k + s * stride, min(n, k + (s + 1) * stride)
            base = max(0, c - (hi - lo))
            seen = [tables[s][:, base : c + 1]]
            for i in range(lo, hi - 1):
                seen.append(ahead(seen[-1], i))
            for i in range(hi - 1, lo - 1, -1):
                before = seen[i - lo].reshape(first, rest, -1)
                if k:
                    b = state % r
                    at = c - int(b != y[i]) - base
                    drop = int((before[:, state // r, at] + step[:, state // r, b]).argmax())
                    state = drop * rest + state // r
                else:
                    spent = np.arange(r) != y[i]
                    score = np.where(c - spent - base >= 0, before[0, 0, np.maximum(c - spent - base, 0)] + step[0, 0], NEG)
                    b = int(score.argmax())
                out[i] = b
                c -= int(b != y[i])
        if k:
            out[:k] = digits(np.array([state]), r, k)[0]
        return out

    def retrace_all() -> np.ndarray:
        """The symbols of every budget: all are taken back together, a stretch of tables at a time."""
        if not k:
            return np.array([retrace(c) for c in range(most + 1)])
        fresh = np.concatenate([[True], curve[1:] > curve[:-1]])
        c = np.maximum.accumulate(np.where(fresh, np.arange(most + 1), 0))
        out, state = np.repeat(y[None].astype(np.uint8 if r <= 256 else np.int64), most + 1, 0), slab[:, c].argmax(0)
        for s in range(len(tables) - 1, -1, -1):
            lo, hi = k + s * stride, min(n, k + (s + 1) * stride)
            seen = [tables[s]]
            for i in range(lo, hi - 1):
                seen.append(ahead(seen[-1], i))
            for i in range(hi - 1, lo - 1, -1):
                before, b, middle = seen[i - lo].reshape(first, rest, -1), state % r, state // r
                at = c - (b != y[i])
                drop = (before[:, middle, at] + step[:, middle, b]).argmax(0)
                out[:, i] = b
                c, state = at, drop * rest + middle
        out[:, :k] = digits(state, r, k)
        return out

    retrace.all = retrace_all
    return curve, retrace


def gains_at(y: np.ndarray, m: Markov, at: np.ndarray) -> np.ndarray:
    """Gain of each symbol at each of the positions."""
    r, k = m.r, m.k
    out = np.zeros((len(at), r))
    shift = np.arange(r)[None] - y[at][:, None]
    if len(at) and at.min() >= k and at.max() + k < len(y):  # inside the series all terms are of order k
        logp, ends = m.logp[k], at[:, None] + np.arange(k + 1)[None]
        code = np.zeros(ends.shape, np.int64)
        for back in range(k, -1, -1):
            code = code * r + y[ends - back]
        base = logp[code]
        for d in range(k + 1):
            out += logp[code[:, d, None] + shift * r**d] - base[:, d, None]
        return out
    for d in range(k + 1):
        j = at + d
        for order in range(k + 1):
            some = np.flatnonzero((j < len(y)) & ((j >= k) if order == k else (j == order)))
            if not len(some) or d > order:
                continue
            code = np.zeros(len(some), np.int64)
            for back in range(order, -1, -1):
                code = code * r + y[j[some] - back]
            out[some] += m.logp[order][code[:, None] + shift[some] * r**d] - m.logp[order][code][:, None]
    return out


class Greedy:
    """Single-change greedy: one heap entry for each position's best change; only neighbours are scored again."""

    def __init__(self, y: np.ndarray, m: Markov):
        self.y, self.m, self.n = y.copy(), m, len(y)
        self.free = np.ones(len(y), bool)
        self.version = np.zeros(len(y), np.int64)
        self.heap: list[tuple[float, int, int, int]] = []
        self.terms = m.terms(y) if len(y) else np.zeros(0)
        if len(y) and m.r > 1:
            self.score(np.arange(len(y)))
            heapq.heapify(self.heap)

    def gains(self, at: np.ndarray) -> np.ndarray:
        return gains_at(self.y, self.m, at)

    def score(self, at: np.ndarray, block: int = 16384) -> None:
        at, fresh = at[self.free[at]], len(self.heap) == 0
        for lo in range(0, len(at), block):
            some = at[lo : lo + block]
            g, row = self.gains(some), np.arange(len(some))
            g[row, self.y[some]] = NEG
            best = g.argmax(1)
            self.version[some] += 1
            for i, s, v in zip(some.tolist(), best.tolist(), g[row, best].tolist()):
                item = (-v, i, s, int(self.version[i]))
                self.heap.append(item) if fresh else heapq.heappush(self.heap, item)

    def step(self) -> tuple[int, int, int, float] | None:
        """(position, from, to, gain) of the next change."""
        while self.heap:
            g, i, s, v = heapq.heappop(self.heap)
            if self.free[i] and v == self.version[i]:
                old = int(self.y[i])
                self.y[i], self.free[i] = s, False
                self.score(np.arange(max(0, i - self.m.k), min(self.n, i + self.m.k + 1)))
                return i, old, s, -g
        return None


def optimize_greedy(y: np.ndarray, m: Markov, most: int, occurs: int | None = None) -> tuple[np.ndarray, list[tuple[int, int, int, float]]]:
    """(likelihood after c changes, steps). With `occurs`, no further than the budget that the stop rule takes from the curve."""
    g, steps, n, k = Greedy(y, m), [], len(y), m.k
    curve = [m.log_likelihood(y) if n else 0.0]
    sums = stop_sums(most + 1, n, m.r, k, occurs) if occurs and n and m.r > 1 else None
    while len(steps) < most and (s := g.step()):
        steps.append(s)
        curve.append(curve[-1] + s[3])
        c = len(steps)
        if sums is not None and c >= max(k, 1) and sums[c] - sums[c - k] > curve[c] - curve[c - k]:
            break
    return np.array(curve), steps


def optimize_greedy_wide(y: np.ndarray, m: Markov, most: int, width: int = 2) -> tuple[np.ndarray, list[list[tuple[int, int]]]]:
    """Greedy that changes up to `width` (2 or 3) positions within k of each other at a time, by gain for each change.
    The best option of each start is kept in a heap; only starts near a change are scored again."""
    y = y.copy()
    free, curve, moves, spent = np.ones(len(y), bool), [m.log_likelihood(y)], [], [0]
    others = [[s for s in range(m.r) if s != v] for v in y.tolist()]

    def local_of(z: np.ndarray, lo: int) -> float:
        """Sum of the terms from lo on; z starts k places before it, or at the head of the series."""
        t = m.terms(z) if lo <= m.k else m.terms(z)[m.k :]
        return float(t.sum())

    def options(i: int, left: int):
        for s in others[i]:
            yield [(i, s)]
            if left > 1:
                for j in range(i + 1, min(len(y), i + m.k + 1)):
                    if free[j]:
                        for rest in options(j, left - 1):
                            yield [(i, s), *rest]

    def best_from(i: int, left: int) -> tuple[float, list] | None:
        """(gain a change, changes) of the best option that starts at i."""
        best = None
        for change in options(i, left):
            lo, hi = i, min(len(y) - 1, change[-1][0] + m.k)
            z = y[max(0, lo - m.k) : hi + 1].copy()
            for j, s in change:
                z[j - max(0, lo - m.k)] = s
            rate = (local_of(z, lo) - local_of(y[max(0, lo - m.k) : hi + 1], lo)) / len(change)
            if best is None or rate > best[0] + 1e-12:
                best = (rate, change)
        return best

    found: list[tuple[float, list] | None] = [None] * len(y)
    version, heap, left = np.zeros(len(y), np.int64), [], 0

    def score(at) -> None:
        for i in at:
            version[i] += 1
            found[i] = best_from(i, left) if free[i] else None
            if found[i]:
                heapq.heappush(heap, (-found[i][0], i, int(version[i])))

    while spent[-1] < most:
        if min(width, most - spent[-1]) != left:  # at the start, and once fewer changes are left than go together
            left = min(width, most - spent[-1])
            score(range(len(y)))
        while heap and heap[0][2] != version[heap[0][1]]:
            heapq.heappop(heap)
        if not heap:
            break
        best = found[heap[0][1]]
        for j, s in best[1]:
            y[j], free[j] = s, False
        score(range(max(0, best[1][0][0] - width * m.k), min(len(y), best[1][-1][0] + m.k + 1)))
        moves.append(best[1])
        curve.append(curve[-1] + best[0] * len(best[1]))
        spent.append(spent[-1] + len(best[1]))
    full = np.array(curve)[np.searchsorted(spent, np.arange(spent[-1] + 1), side="right") - 1]
    return full, moves


# ---------------------------------------------------------------- budget
def expected_gain(tau: np.ndarray | float, k: int, r: int, m: int = 5):
    """Expected gain of repairing one point when a share tau of the points is dirty and a pattern should occur m times."""
    tau = np.asarray(tau, float)
    return np.log((m * (1 - tau) ** (k + 1) + 1) / (m * (1 - tau) ** k * tau / (r - 1) + 1))


def stop_sums(count: int, n: int, r: int, k: int, m: int) -> np.ndarray:
    """Running sums of the expected gains of the first changes, from 0 to `count` - 1 of them."""
    return np.concatenate([[0], np.cumsum(expected_gain(np.minimum(np.arange(count) / n, 1), k, r, m)[1:])])


def select_budget(curve: np.ndarray, n: int, r: int, k: int, m: int = 5, threshold: float | None = None) -> int:
    """First c >= k whose gain over the last k changes falls below the expectation (or below k times a threshold)."""
    c = np.arange(len(curve))
    if len(c) <= k or r < 2:
        return len(curve) - 1
    sums = stop_sums(len(c), n, r, k, m) if threshold is None else np.concatenate([[0], np.cumsum(np.full(len(c) - 1, threshold))])
    due = np.flatnonzero(sums[k:] - sums[: len(sums) - k] > curve[k:] - curve[: len(curve) - k])
    return int(due[0]) + k if len(due) else len(curve) - 1


# ---------------------------------------------------------------- reconstruction
def reconstruct(x: np.ndarray, y: np.ndarray, clean: np.ndarray, breaks: np.ndarray, centroids: np.ndarray, k: int, method: str = "lr", fits: dict | None = None) -> tuple[np.ndarray, list[str]]:
    """Values of the cleaned symbols: kept, by regression over equal patterns, or the region's centroid. Regressions over the same
    rows and places are made once; `fits` keeps them between calls on the same x."""
    fits = {} if fits is None else fits
    n, out, how = len(x), x.copy(), ["keep"] * len(x)
    changed = clean != y
    if not changed.any():
        return out, how
    r = len(centroids)
    code = np.zeros(max(n - k, 0), np.int64)
    for j in range(k + 1):
        code = code * r + clean[j : n - k + j]
    dirty = np.concatenate([[0], np.cumsum(changed)])
    touched = dirty[k + 1 :] - dirty[: n - k] if n > k else np.zeros(0, np.int64)
    occurs: dict[int, np.ndarray] = {}
    whole: dict[int, tuple[np.ndarray, bytes]] = {}
    bounds = np.concatenate([[-math.inf], breaks, [math.inf]])
    lo, hi = np.maximum(bounds[:-1], x.min()), np.minimum(bounds[1:], x.max())
    for i in np.flatnonzero(changed).tolist():
        value, label = float(centroids[clean[i]]), "centroid"
        options = []
        for s in range(max(0, i - k), min(i, n - k - 1) + 1) if method == "lr" and n > k else ():
            true = [j for j in range(s, s + k + 1) if not changed[j]]
            if true and 2 * len(true) >= k + 1:
                c = int(code[s])
                if c not in occurs:
                    occurs[c] = np.flatnonzero(code == c)
                options.append((-len(occurs[c]), s, true))
        for _, s, true in sorted(options, key=lambda o: o[:2]):
            c, cols = int(code[s]), [j - s for j in true]
            if c not in whole:
                rows = occurs[c][touched[occurs[c]] == 0]
                whole[c] = rows, hashlib.sha256(rows.tobytes()).digest()
            rows, digest = whole[c]
            if len(rows) < len(cols) + 1:
                continue
            key = (digest, tuple(cols), i - s)
            if key not in fits:
                a = np.column_stack([np.ones(len(rows)), *[x[rows + c] for c in cols]])
                fits[key] = None if np.linalg.matrix_rank(a) < a.shape[1] else np.linalg.lstsq(a, x[rows + (i - s)], rcond=None)[0]
            w = fits[key]
            if w is None:
                continue
            value = float(w[0] + sum(wi * x[j] for wi, j in zip(w[1:], true)))
            value, label = min(max(value, float(lo[clean[i]])), float(hi[clean[i]])), "lr"
            break
        out[i], how[i] = value, label
    return out, how


HOW = np.array(["keep", "centroid", "lr"])


class Rebuilder:
    """reconstruct() of one series for one symbol string after another: a change of symbols moves the counts and rows of the few patterns
    that cover it, and only changed points that such a pattern covers are rebuilt."""

    def __init__(self, x: np.ndarray, y: np.ndarray, breaks: np.ndarray, centroids: np.ndarray, k: int, method: str = "lr"):
        self.x, self.y, self.centroids, self.k, self.r = x, y, centroids, k, len(centroids)
        self.windows = max(len(x) - k, 0) if method == "lr" else 0
        self.z, self.out, self.label = y.copy(), x.copy(), np.zeros(len(x), np.int8)
        self.changed = np.zeros(len(x), bool)
        bounds = np.concatenate([[-math.inf], breaks, [math.inf]])
        self.lo, self.hi = np.maximum(bounds[:-1], x.min()), np.minimum(bounds[1:], x.max())
        self.code = self.codes(np.arange(self.windows))
        self.touched = np.zeros(self.windows, np.int64)
        self.count: dict[int, int] = dict(zip(*(a.tolist() for a in np.unique(self.code, return_counts=True))))
        self.version: dict[int, int] = {}
        self.fits: dict[tuple[int, int, int], tuple[int, np.ndarray | None]] = {}

    def codes(self, at: np.ndarray) -> np.ndarray:
        out = np.zeros(len(at), np.int64)
        for j in range(self.k + 1):
            out = out * self.r + self.z[at + j]
        return out

    def update(self, z: np.ndarray) -> np.ndarray:
        """The values of the symbols z."""
        new = np.flatnonzero(z != self.z)
        if not len(new):
            return self.out
        k, n = self.k, len(self.x)
        self.z = z.astype(np.int64)
        self.changed = self.z != self.y
        back = new[~self.changed[new]]
        self.out[back], self.label[back] = self.x[back], 0
        points = self.changed & np.isin(np.arange(n), new)
        if self.windows:
            at = np.unique(new[:, None] - np.arange(k + 1)[None])
            at = at[(at >= 0) & (at < self.windows)]
            old = self.code[at].copy()
            self.code[at] = self.codes(at)
            self.touched[at] = sum(self.changed[at + j].astype(np.int64) for j in range(k + 1))
            for codes, sign in ((old, -1), (self.code[at], 1)):
                for c in codes.tolist():
                    self.count[c] = self.count.get(c, 0) + sign
            moved = np.unique(np.concatenate([old, self.code[at]]))
            for c in moved.tolist():
                self.version[c] = self.version.get(c, 0) + 1
            hit = moved[np.minimum(np.searchsorted(moved, self.code), len(moved) - 1)] == self.code
            for j in range(k + 1):
                points[j : j + self.windows] |= hit
            points &= self.changed
        self.solve(np.flatnonzero(points))
        return self.out

    def fit(self, code: int, bits: int, off: int) -> np.ndarray | None:
        """Regression of the value at `off` of a pattern on those at the set bits, over its occurrences without a change."""
        version, known = self.version.get(code, 0), self.fits.get((code, bits, off))
        if known and known[0] == version:
            return known[1]
        cols = [j for j in range(self.k + 1) if bits >> j & 1]
        rows = np.flatnonzero((self.code == code) & (self.touched == 0))
        w = None
        if len(rows) >= len(cols) + 1:
            a = np.column_stack([np.ones(len(rows)), *[self.x[rows + c] for c in cols]])
            w, _, rank, _ = np.linalg.lstsq(a, self.x[rows + off], rcond=None)
            w = None if rank < a.shape[1] else w
        self.fits[code, bits, off] = version, w
        return w

    def solve(self, points: np.ndarray) -> None:
        k, value, label = self.k, self.centroids[self.z[points]].astype(float), np.ones(len(points), np.int8)
        if self.windows and len(points):
            starts = points[:, None] - np.arange(k, -1, -1)[None]
            ok = (starts >= 0) & (starts < self.windows)
            starts = np.clip(starts, 0, self.windows - 1)
            true = k + 1 - self.touched[starts]
            ok &= (true >= 1) & (2 * true >= k + 1)
            kinds, inverse = np.unique(self.code[starts], return_inverse=True)
            often = np.array([self.count.get(c, 0) for c in kinds.tolist()])[inverse.reshape(starts.shape)]
            order = np.argsort(np.where(ok, -often, 1), axis=1, kind="stable")
            todo = np.arange(len(points))
            for place in range(k + 1):
                col = order[todo, place]
                good = ok[todo, col]
                todo, col = todo[good], col[good]
                if not len(todo):
                    break
                s = starts[todo, col]
                bits = sum((~self.changed[s + j]).astype(np.int64) << j for j in range(k + 1))
                off, code = points[todo] - s, self.code[s]
                _, one, which = np.unique(np.stack([code, bits, off]), axis=1, return_index=True, return_inverse=True)
                left = []
                for u, i in enumerate(one.tolist()):
                    some = which.reshape(-1) == u
                    w = self.fit(int(code[i]), int(bits[i]), int(off[i]))
                    if w is None:
                        left.append(todo[some])
                        continue
                    total = 0
                    for wi, j in zip(w[1:], [j for j in range(k + 1) if int(bits[i]) >> j & 1]):
                        total = total + wi * self.x[s[some] + j]
                    symbol = self.z[points[todo[some]]]
                    value[todo[some]], label[todo[some]] = np.minimum(np.maximum(w[0] + total, self.lo[symbol]), self.hi[symbol]), 2
                todo = np.concatenate(left) if left else todo[:0]
        self.out[points], self.label[points] = value, label

    def how(self) -> list[str]:
        return HOW[self.label].tolist()
