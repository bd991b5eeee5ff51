"""The exact optimiser up to the stop rule's budget, for long series: the same budget and the same symbols as from the whole table of
kernels.optimize_global, without a column for each budget.

The curve of likelihoods by budget lies below the lines L(price) + price x budget, where L(price) is the greatest likelihood less a price
for each change, and above every string that is found. Where these bounds leave no doubt, the rule's verdict on a budget needs no exact
value. For the other budgets the table is worked out, with the columns only that a best string of one of them can pass through."""

from __future__ import annotations

import math

import numpy as np

from . import kernels as K

NEG = -np.inf


def suits(m: K.Markov, most: int) -> bool:
    """Whether the bounds cost less than the whole table: many budgets and few states."""
    return m.k > 0 and most >= 500 and 1 < m.r <= 256 and m.r ** (m.k + 1) <= 1 << 15


class Steps:
    """Terms of one step of the tables: (oldest symbol, middle, new symbol)."""

    def __init__(self, y: np.ndarray, m: K.Markov):
        self.y, self.m, self.n, self.r, self.k = y, m, len(y), m.r, m.k
        self.rest = m.r ** (m.k - 1)
        self.plain = np.ascontiguousarray(m.logp[m.k].reshape(m.r, self.rest, m.r))
        self.cost, self.lik = K.heads(y, m)
        self.stride = max(1, math.isqrt(self.n - self.k))

    def priced(self, prices: np.ndarray) -> list[np.ndarray]:
        """By the point's own symbol: terms less the price of another one, with an axis of prices."""
        other = ~np.eye(self.r, dtype=bool)
        return [self.plain[..., None] - np.where(other[s], 1.0, 0.0)[:, None] * prices for s in range(self.r)]


def best_at(st: Steps, prices: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(greatest likelihood less price x changes, a string that has it) of each price."""
    r, rest, k, n = st.r, st.rest, st.k, st.n
    own, y, many = st.priced(prices), st.y.tolist(), np.arange(len(prices))
    work = np.empty((r, rest, r, len(prices)))

    def ahead(old: np.ndarray, i: int) -> np.ndarray:
        np.add(old.reshape(r, rest, 1, -1), own[y[i]], out=work)
        return work.max(0).reshape(r * rest, -1)

    tables, slab = [], st.lik[:, None] - st.cost[:, None] * prices
    for i in range(k, n):
        if (i - k) % st.stride == 0:
            tables.append(slab)
        slab = ahead(slab, i)
    out, state = np.empty((len(prices), n), np.uint8 if r <= 256 else np.int64), slab.argmax(0)
    for s in range(len(tables) - 1, -1, -1):
        lo, hi = k + s * st.stride, min(n, k + (s + 1) * st.stride)
        seen = [tables[s]]
        for i in range(lo, hi - 1):
            seen.append(ahead(seen[-1], i))
        for i in range(hi - 1, lo - 1, -1):
            middle, b = np.divmod(state, r)
            out[:, i] = b
            drop = (seen[i - lo].reshape(r, rest, -1)[:, middle, many] + st.plain[:, middle, b]).argmax(0)
            state = drop * rest + middle
    out[:, :k] = K.digits(state, r, k)
    return slab.max(0), out


def between(st: Steps, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(changes, likelihood) of strings that take some stretches of b in place of those of a; the strings meet between stretches."""
    k, y = st.k, st.y
    a, b = a.astype(np.int64), b.astype(np.int64)
    apart, mixed = a != b, np.zeros(len(a), bool)
    for j in range(k + 1):
        mixed[j:] |= apart[: len(a) - j]
    first = int((a != y).sum())
    terms = st.m.terms(a)
    base = float(terms.sum())
    at = np.flatnonzero(mixed)
    if not len(at):
        return np.array([first]), np.array([base])
    heads = np.flatnonzero(np.concatenate([[True], np.diff(at) > 1]))
    gain = np.add.reduceat((st.m.terms(b) - terms)[at], heads)
    cost = np.add.reduceat(((b != y).astype(np.int64) - (a != y))[at], heads)
    order = np.argsort(-gain / np.maximum(cost, 1e-9), kind="stable")
    gain, cost = gain[order], cost[order]
    total, spent = np.concatenate([[0.0], np.cumsum(gain)]), np.concatenate([[0], np.cumsum(cost)])
    some = [(spent, total)]
    single = np.concatenate([[0.0], np.cumsum(gain[cost == 1])])
    ones = np.concatenate([[0], np.cumsum(cost == 1)])
    for t in range(1, min(int(cost.max(initial=0)), 64)):  # budgets inside a stretch: single changes before or behind it stand in
        inside = np.flatnonzero(cost > t)
        more = inside[ones[inside] + t < len(single)]
        some.append((spent[more] + t, total[more] + single[ones[more] + t] - single[ones[more]]))
        left = cost[inside] - t
        less = ones[inside] >= left
        inside, left = inside[less], left[less]
        some.append((spent[inside] + t, total[inside + 1] - (single[ones[inside]] - single[ones[inside] - left])))
    return first + np.concatenate([c for c, _ in some]), base + np.concatenate([v for _, v in some])


class Band:
    """The table of (state, budget) over the columns that strings with a likelihood less price x changes of at least `floor` pass
    through. What it has for such strings is what the whole table has."""

    EVERY = 16

    def __init__(self, st: Steps, price: float, floor: float, most: int):
        self.st, self.price, self.floor, self.most = st, price, floor, most
        r, rest, k, n = st.r, st.rest, st.k, st.n
        own, y = [p[..., 0] for p in st.priced(np.array([price]))], st.y.tolist()
        self.behind, after = {}, np.zeros(r * rest)
        for i in range(n - 1, k - 1, -1):
            if (i - k) % self.EVERY == 0 or i == n - 1:
                self.behind[i] = after
            after = (own[y[i]] + after.reshape(rest, r)).max(2).reshape(-1)
        slab = np.full((r**k, k + 1), NEG)
        slab[np.arange(r**k), st.cost] = st.lik
        lo, self.tables, self.widest = 0, [], 0
        for i in range(k, n):
            if (i - k) % st.stride == 0:
                self.tables.append((slab, lo))
            slab, lo = self.ahead(slab, lo, i)
            self.widest = max(self.widest, slab.shape[1])
        self.slab, self.lo = slab, lo
        self.exact = np.full(most + 1, NEG)
        self.exact[lo : lo + slab.shape[1]] = slab.max(0)
        self.curve = np.maximum.accumulate(self.exact)

    def ahead(self, slab: np.ndarray, lo: int, i: int) -> tuple[np.ndarray, int]:
        """The table behind position i from the one before it, and its first column's budget."""
        r, rest, step, own = self.st.r, self.st.rest, self.st.plain, int(self.st.y[i])
        old, wide = slab.reshape(r, rest, -1), slab.shape[1]
        new = np.empty((rest, r, wide + 1))
        if wide <= 128:
            best = (old[:, :, None] + step[..., None]).max(0)
            new[:, :, 1:], new[:, own, :-1] = best, best[:, own]
        else:  # one middle at a time, so that the tables at work stay in the cache
            best, part = np.empty((2, r, wide))
            for b in range(rest):
                np.add(old[0, b], step[0, b, :, None], out=best)
                for a in range(1, r):
                    np.add(old[a, b], step[a, b, :, None], out=part)
                    np.maximum(best, part, out=best)
                new[b, :, 1:], new[b, own, :-1] = best, best[own]
        spent = np.arange(r) != own
        new[:, spent, 0], new[:, own, -1] = NEG, NEG
        slab = new.reshape(rest * r, -1)
        if i in self.behind:
            reach = (slab + self.behind[i][:, None]).max(0) - self.price * np.arange(lo, lo + wide + 1)
            keep = np.flatnonzero(reach >= self.floor)
            head, end = int(keep[0]), min(int(keep[-1]) + 1, self.most + 1 - lo)
            slab, lo = np.ascontiguousarray(slab[:, head:end]), lo + head
        return slab, lo

    def symbols(self, c: int) -> np.ndarray:
        """A best string of at most c changes, the one that the whole table gives."""
        st, r, rest, k = self.st, self.st.r, self.st.rest, self.st.k
        c = int(np.flatnonzero(self.exact[: c + 1] == self.curve[c])[0])
        out, state = st.y.copy(), int(self.slab[:, c - self.lo].argmax())
        for s in range(len(self.tables) - 1, -1, -1):
            lo, hi = k + s * st.stride, min(st.n, k + (s + 1) * st.stride)
            seen = [self.tables[s]]
            for i in range(lo, hi - 1):
                seen.append(self.ahead(*seen[-1], i))
            for i in range(hi - 1, lo - 1, -1):
                before, base = seen[i - lo]
                middle, b = divmod(state, r)
                c -= int(b != st.y[i])
                out[i], state = b, int((before.reshape(r, rest, -1)[:, middle, c - base] + st.plain[:, middle, b]).argmax()) * rest + middle
        out[:k] = K.digits(np.array([state]), r, k)[0]
        return out


class Bounds:
    """Bounds of the curve of likelihoods by budget, 0 to `most`, from the best strings at some prices."""

    def __init__(self, st: Steps, most: int):
        self.st, self.most, self.budgets = st, most, np.arange(most + 1)
        self.batch = max(4, min(32, (1 << 17) // st.plain.size))  # prices at a time
        self.above, self.tangent, self.below = np.full(most + 1, np.inf), np.zeros(most + 1), np.full(most + 1, NEG)
        self.below[0] = st.m.log_likelihood(st.y)
        self.slack = 1e-9 * (1 + abs(float(self.below[0])))  # over the rounding of sums
        #: by falling price: (price, greatest likelihood less it, changes, string)
        self.found: list[tuple[float, float, int, np.ndarray]] = [(math.inf, -math.inf, 0, st.y)]
        self.straight: set[tuple[float, float]] = set()  # pairs of prices that no third one gets between

    def add(self, prices: list[float]) -> None:
        for at in range(0, len(prices), self.batch):
            some = np.array(prices[at : at + self.batch])
            for price, value, z in zip(some.tolist(), *best_at(self.st, some)):
                line = value + price * self.budgets
                lower = line < self.above
                self.above[lower], self.tangent[lower] = line[lower], price
                self.found.append((price, float(value), int((z != self.st.y).sum()), z))
        self.found.sort(key=lambda f: -f[0])
        new = set(prices)
        for (p, _, c, a), (q, _, _, b) in zip(self.found, self.found[1:]):
            if (p in new or q in new) and c <= self.most:
                spent, value = between(self.st, a, b)
                fit = spent <= self.most
                np.maximum.at(self.below, spent[fit], value[fit])
        self.below = np.maximum.accumulate(self.below)

    def further(self, doubtful: np.ndarray) -> list[float]:
        """Prices that tell most about the doubtful budgets."""
        wanted = []
        for (p, v, c, _), (q, w, d, _) in zip(self.found, self.found[1:]):
            many = int(np.searchsorted(doubtful, d, side="right") - np.searchsorted(doubtful, c))
            if many and d - c > 1 and (p, q) not in self.straight:
                wanted.append((many, p, q, c, d, v + p * c if c else float(self.st.m.log_likelihood(self.st.y)), w + q * d))
        total, out = sum(x[0] for x in wanted), []
        for many, p, q, c, d, f, g in wanted:
            slope, count = (g - f) / (d - c), max(1, min(d - c, self.batch * many // total))
            if p == math.inf or count == 1:
                out.append(slope)
            else:
                out += np.linspace(q, p, count + 2)[1:-1].tolist()
        have = {p for p, *_ in self.found}
        return [p for p in dict.fromkeys(out) if p not in have and p > 0]


def optimize_to_stop(y: np.ndarray, m: K.Markov, most: int, occurs: int, rounds: int = 6) -> tuple[np.ndarray, callable, int]:
    """(likelihood by budget where it was worked out, else nan; the budget's symbols; the stop rule's budget): the first budget whose gain
    over the last k changes falls below the expectation, else `most`."""
    n, r, k = len(y), m.r, m.k
    st = Steps(y, m)
    sums = K.stop_sums(most + 1, n, r, k, occurs)
    want = np.concatenate([np.full(k, -np.inf), sums[k:] - sums[: most + 1 - k]])
    bounds = Bounds(st, most)
    curve = np.full(most + 1, np.nan)

    def doubtful() -> tuple[np.ndarray, int]:
        """(budgets whose verdict the bounds leave open, the first one at which the rule surely fires)."""
        high, low, slack = bounds.above, bounds.below, bounds.slack
        first = np.flatnonzero(high[k:] - low[: most + 1 - k] < want[k:] - slack)
        stop = int(first[0]) + k if len(first) else most
        sound = low[k : stop + 1] - high[: stop + 1 - k] >= want[k : stop + 1] + slack
        return np.flatnonzero(~sound[: stop - k]) + k, stop

    top = (k + 1) * float(st.plain.max() - st.plain.min())
    bounds.add([*np.geomspace(top, 0.1, 23).tolist(), 0.0])
    for _ in range(rounds):
        left, stop = doubtful()
        more = bounds.further(np.append(left, stop)) if len(left) > Band.EVERY else []
        if not more:
            break
        bounds.add(more)
    left, stop = doubtful()
    ends = [*left.tolist(), stop]
    while ends:
        some = [c for c in ends if c < ends[0] + 64 and (c < stop or c == ends[0] or ends[-1] < ends[0] + 64)]
        ends = ends[len(some) :]
        near = np.unique(np.concatenate([np.array(some), np.array(some) - k]))
        near = near[near >= 0]
        price = float(bounds.tangent[some[len(some) // 2]])
        floor = float((bounds.below[near] - price * near).min()) - bounds.slack
        band = Band(st, price, floor, some[-1])
        curve[near] = band.curve[near]
        for c in some:
            if c == most or c >= k and sums[c] - sums[c - k] > band.curve[c] - band.curve[c - k]:
                return curve, lambda b: band.symbols(b), c
    raise AssertionError("the rule's budget is among those that were looked at")
