"""DataFrame operators of the phases that need no worker code: coding, statistics, likelihood, gains, measures. All are keyed
by series_id; small per-series tables are joined, never collected."""

from __future__ import annotations

import math

from statistics import NormalDist

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F



def by_idx():
    """Points of a series in order (made anew: windows belong to a running session)."""
    return Window.partitionBy("series_id").orderBy("idx")



# ---------------------------------------------------------------- symbolisation
def zscore(points: DataFrame) -> DataFrame:
    w = Window.partitionBy("series_id")
    sd = F.stddev_pop("value").over(w)
    return points.withColumn("z", (F.col("value") - F.avg("value").over(w)) / F.nullif(sd, F.lit(0.0)))


def uniform_codebook(points: DataFrame, r: int) -> DataFrame:
    """CODEBOOK of r regions of equal width."""
    agg = points.groupBy("series_id").agg(F.min("value").alias("lo"), F.max("value").alias("hi"))
    width = (F.col("hi") - F.col("lo")) / r
    steps = F.sequence(F.lit(1), F.lit(r - 1)) if r > 1 else F.array().cast("array<int>")
    breaks = F.transform(steps, lambda i: F.col("lo") + i * width)
    centroids = F.transform(F.sequence(F.lit(0), F.lit(r - 1)), lambda i: F.col("lo") + (i + 0.5) * width)
    return agg.select("series_id", F.lit(r).cast("long").alias("r"), "lo", "hi", breaks.alias("breakpoints"), centroids.alias("centroids"))


def gaussian_codebook(points: DataFrame, r: int) -> DataFrame:
    """Breakpoints at equal areas of the normal curve fitted to each series; centroids are the means of the regions' members."""
    cuts = [NormalDist().inv_cdf(i / r) for i in range(1, r)]
    agg = points.groupBy("series_id").agg(F.avg("value").alias("mu"), F.stddev_pop("value").alias("sd"), F.min("value").alias("lo"), F.max("value").alias("hi"))
    return agg.select("series_id", F.lit(r).cast("long").alias("r"), "lo", "hi", F.array(*[F.col("mu") + F.col("sd") * c for c in cuts]).alias("breakpoints"))


def apply_codebook(points: DataFrame, codebook: DataFrame) -> DataFrame:
    """POINT + sym: half-open regions, values outside clip to the end regions."""
    sym = F.size(F.filter("breakpoints", lambda b: F.col("value") >= b))
    return points.join(codebook.select("series_id", "breakpoints"), "series_id").withColumn("sym", sym.cast("long")).drop("breakpoints")


def uniform_r_range(points: DataFrame) -> DataFrame:
    """Loose and strict number of regions by the mean absolute speed."""
    step = points.withColumn("speed", F.abs(F.lead("value").over(by_idx()) - F.col("value")))
    agg = step.groupBy("series_id").agg((F.max("value") - F.min("value")).alias("span"), F.avg("speed").alias("speed"))
    return agg.select("series_id", (F.col("span") / F.nullif(2 * F.col("speed"), F.lit(0.0))).alias("r_loose"), (2 * F.col("span") / F.nullif(F.col("speed"), F.lit(0.0))).alias("r_strict"))


def kmeans_rounds(points: DataFrame, r: int, rounds: int) -> DataFrame:
    """A fixed number of Lloyd rounds as joins of (value, count) rows with the centroids: for series of any length. A centre
    without members stays."""
    values = points.groupBy("series_id", "value").agg(F.count("*").alias("c"))
    ends = values.groupBy("series_id").agg(F.min("value").alias("lo"), F.max("value").alias("hi"))
    centres = ends.select("series_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(r - 1)), lambda i: F.col("lo") + i * (F.col("hi") - F.col("lo")) / (r - 1))).alias("sym", "centre"))
    for _ in range(rounds):
        books = centres.groupBy("series_id").agg(F.array_sort(F.collect_list("centre")).alias("cs"))
        breaks = F.transform(F.sequence(F.lit(1), F.lit(r - 1)), lambda i: (F.get("cs", i) + F.get("cs", i - 1)) / 2)
        coded = values.join(books.select("series_id", breaks.alias("b")), "series_id").withColumn("sym", F.size(F.filter("b", lambda b: F.col("value") >= b)))
        means = coded.groupBy("series_id", "sym").agg((F.sum(F.col("value") * F.col("c")) / F.sum("c")).alias("mean"))
        centres = centres.join(means, ["series_id", "sym"], "left").select("series_id", "sym", F.coalesce("mean", "centre").alias("centre"))
    return centres.select("series_id", F.col("sym").cast("long").alias("sym"), "centre")


def davies_bouldin(symbols: DataFrame) -> DataFrame:
    """Index of each series' symbols."""
    w = Window.partitionBy("series_id", "sym")
    spread = symbols.withColumn("centre", F.avg("value").over(w))
    clusters = spread.groupBy("series_id", "sym").agg(F.first("centre").alias("centre"), F.avg(F.abs(F.col("value") - F.col("centre"))).alias("scatter"))
    a, b = clusters.alias("a"), clusters.alias("b")
    pairs = a.join(b, (F.col("a.series_id") == F.col("b.series_id")) & (F.col("a.sym") != F.col("b.sym")))  # at most r rows each
    worst = pairs.groupBy(F.col("a.series_id").alias("series_id"), F.col("a.sym").alias("sym")).agg(F.max((F.col("a.scatter") + F.col("b.scatter")) / F.nullif(F.abs(F.col("a.centre") - F.col("b.centre")), F.lit(0.0))).alias("worst"))
    return worst.groupBy("series_id").agg(F.avg("worst").alias("dbi"))


# ---------------------------------------------------------------- statistics
def with_codes(symbols: DataFrame, k: int, r: int) -> DataFrame:
    """symbols + code_1..code_(k+1): base-r number of the last j symbols, null where there are fewer."""
    out, code = symbols, F.lit(0).cast("long")
    for j in range(k + 1):
        back = F.col("sym") if j == 0 else F.lag("sym", j).over(by_idx())
        code = code + back * r**j
        out = out.withColumn(f"code_{j + 1}", code.cast("long"))
    return out


def gram_counts(symbols: DataFrame, k: int, r: int) -> DataFrame:
    """GRAM of orders 1..k+1: one pass over the points, counts combined before the shuffle."""
    coded = with_codes(symbols, k, r)
    grams = F.array(*[F.struct(F.lit(j).cast("long").alias("ord"), F.col(f"code_{j}").alias("code")) for j in range(1, k + 2)])
    rows = coded.select("series_id", F.inline(grams)).where("code is not null")
    return rows.groupBy("series_id", "ord", "code").agg(F.count("*").alias("cnt"))


def transition_logp(grams: DataFrame, k: int, r: int) -> DataFrame:
    """TRANS over the observed patterns of every order: smoothed log conditionals. (An unseen pattern's is ln(1 / (context + r)).)"""
    context = grams.select("series_id", (F.col("ord") + 1).alias("ord"), F.col("code").alias("ctx"), F.col("cnt").alias("below"))
    sizes = grams.where("ord = 1").groupBy("series_id").agg(F.sum("cnt").alias("below")).select("series_id", F.lit(1).cast("long").alias("ord"), F.lit(0).cast("long").alias("ctx"), "below")
    below = context.union(sizes)
    split = grams.withColumn("ctx", F.floor(F.col("code") / r).cast("long"))
    joined = split.join(below, ["series_id", "ord", "ctx"])
    return joined.select("series_id", "ord", "ctx", (F.col("code") % r).alias("sym"), "code", "cnt", F.ln((F.col("cnt") + 1) / (F.col("below") + r)).alias("logp"))


def array_codes(arrays: DataFrame, k: int, r: int) -> DataFrame:
    """(series_id, ord, code) of every pattern of orders 1..k+1 of (series_id, syms): patterns of a text are known inside its row, so
    nothing is sorted or shuffled for them. The first pattern of each order comes first."""

    def code_of(j: int):
        return lambda i: sum((F.get("syms", i + b) * r ** (j - 1 - b) for b in range(j)), F.lit(0).cast("long"))

    out = None
    for j in range(1, k + 2):
        starts = F.when(F.size("syms") >= j, F.sequence(F.lit(0), F.size("syms") - j)).otherwise(F.array().cast("array<int>"))
        one = arrays.select("series_id", F.lit(j).cast("long").alias("ord"), F.posexplode(F.transform(starts, code_of(j))).alias("at", "code"))
        out = one if out is None else out.union(one)
    return out


def gram_counts_of_arrays(arrays: DataFrame, k: int, r: int) -> DataFrame:
    """GRAM of symbol arrays. Only the longest patterns are counted over the texts, before the shuffle; shorter ones follow from their
    counts and from the last k symbols, which no longest pattern starts with."""
    starts = F.when(F.size("syms") > k, F.sequence(F.lit(0), F.size("syms") - k - 1)).otherwise(F.array().cast("array<int>"))
    code = lambda i: sum((F.get("syms", i + b) * r ** (k - b) for b in range(k + 1)), F.lit(0).cast("long"))
    full = arrays.select("series_id", F.explode(F.transform(starts, code)).alias("code")).groupBy("series_id", "code").agg(F.count("*").alias("cnt"))
    shorter = [F.struct(F.lit(j).cast("long").alias("ord"), F.floor(F.col("code") / r ** (k + 1 - j)).cast("long").alias("code"), "cnt") for j in range(1, k + 1)]
    longest = F.struct(F.lit(k + 1).cast("long").alias("ord"), "code", "cnt")
    from_full = full.select("series_id", F.inline(F.array(*shorter, longest)))
    tails = arrays.select("series_id", F.slice("syms", F.greatest(F.size("syms") - k + 1, F.lit(1)), F.lit(k)).alias("syms"))
    from_tails = array_codes(tails, k - 1, r).select("series_id", "ord", "code", F.lit(1).cast("long").alias("cnt")) if k else None
    both = from_full.union(from_tails) if k else from_full
    return both.groupBy("series_id", "ord", "code").agg(F.sum("cnt").alias("cnt"))


def log_likelihood_of_arrays(arrays: DataFrame, k: int, r: int) -> DataFrame:
    """log_likelihood() of symbol arrays."""
    heads = array_codes(arrays.select("series_id", F.slice("syms", 1, k).alias("syms")), k - 1, r).where(F.col("at") == 0).drop("at")
    sizes = arrays.where(F.size("syms") > 0).groupBy("series_id").agg(F.sum(F.size("syms")).cast("long").alias("n"))
    return _likelihood(gram_counts_of_arrays(arrays, k, r), heads, sizes, k, r)


def log_likelihood(symbols: DataFrame, k: int, r: int) -> DataFrame:
    """series_id, n, loglik, perplexity. Full patterns enter by their counts; only the first k points are joined themselves."""
    head = with_codes(symbols.where(F.col("idx") <= k), k, r)
    code = F.coalesce(*[F.when(F.col("idx") == j, F.col(f"code_{j}")) for j in range(1, k + 1)])
    heads = head.select("series_id", F.col("idx").alias("ord"), code.alias("code"))
    return _likelihood(gram_counts(symbols, k, r), heads, symbols.groupBy("series_id").agg(F.count("*").alias("n")), k, r)


def _likelihood(grams: DataFrame, heads: DataFrame, sizes: DataFrame, k: int, r: int) -> DataFrame:
    trans = transition_logp(grams, k, r)
    body = trans.where(F.col("ord") == k + 1).groupBy("series_id").agg(F.sum(F.col("cnt") * F.col("logp")).alias("l"))
    heads = heads.join(trans.select("series_id", "ord", "code", "logp"), ["series_id", "ord", "code"])
    total = body.union(heads.groupBy("series_id").agg(F.sum("logp").alias("l"))).groupBy("series_id").agg(F.sum("l").alias("loglik"))
    out = sizes.join(total, "series_id")
    return out.select("series_id", "n", "loglik", F.exp(-F.col("loglik") / F.col("n")).alias("perplexity"))


def candidate_gains(symbols: DataFrame, k: int, r: int) -> DataFrame:
    """Best first-round change of each point: idx, sym_from, sym_to, gain. Every (point, symbol) is scored over the patterns that
    cover it: up to k+1 of them, those of the first k points being shorter; unseen patterns take their context's smoothed share."""
    grams = gram_counts(symbols, k, r)
    sizes = grams.where("ord = 1").groupBy("series_id").agg(F.lit(1).cast("long").alias("ord"), F.lit(0).cast("long").alias("cx"), F.sum("cnt").alias("bb"))
    below = grams.select("series_id", (F.col("ord") + 1).alias("ord"), F.col("code").alias("cx"), F.col("cnt").alias("bb")).union(sizes)
    longest = F.coalesce(*[F.col(f"code_{j}") for j in range(k + 1, 0, -1)])
    coded = with_codes(symbols, k, r).select("series_id", "idx", "sym", F.struct(F.least("idx", F.lit(k + 1)).cast("long").alias("ord"), longest.alias("p")).alias("own"))
    leads = [F.lead("own", d).over(by_idx()) for d in range(k + 1)]
    covers = F.array(*[F.struct(F.lit(d).alias("d"), own["ord"].alias("ord"), own["p"].alias("p")) for d, own in enumerate(leads)])
    base = coded.select("series_id", "idx", "sym", covers.alias("covers"))
    tries = base.select("series_id", "idx", "sym", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(r - 1).cast("long"))).alias("to"), "covers").where("to != sym")
    cells = tries.select("series_id", "idx", "sym", "to", F.inline("covers")).where("p is not null")
    power = F.element_at(F.array(*[F.lit(r**d).cast("long") for d in range(k + 1)]), F.col("d") + 1)
    cells = cells.withColumn("new", F.col("p") + (F.col("to") - F.col("sym")) * power)

    def scored(df: DataFrame, code: str, out: str) -> DataFrame:
        own = grams.select("series_id", "ord", F.col("code").alias(code), F.col("cnt").alias("cc"))
        df = df.withColumn("cx", F.floor(F.col(code) / r).cast("long")).join(own, ["series_id", "ord", code], "left").join(below, ["series_id", "ord", "cx"], "left")
        return df.withColumn(out, F.ln((F.coalesce("cc", F.lit(0)) + 1) / (F.coalesce("bb", F.lit(0)) + r))).drop("cc", "bb", "cx")

    both = scored(scored(cells, "p", "old_p"), "new", "new_p")
    gains = both.groupBy("series_id", "idx", "sym", "to").agg(F.round(F.sum(F.col("new_p") - F.col("old_p")), 9).alias("gain"))
    best = gains.groupBy("series_id", "idx", "sym").agg(F.max(F.struct("gain", (-F.col("to")).alias("t"))).alias("m"))
    return best.select("series_id", "idx", F.col("sym").alias("sym_from"), (-F.col("m.t")).alias("sym_to"), F.col("m.gain").alias("gain"))


# ---------------------------------------------------------------- budget
def expected_gain(tau: Column, k: int, r: int, m: int = 5) -> Column:
    return F.ln((m * F.pow(1 - tau, F.lit(k + 1)) + 1) / (m * F.pow(1 - tau, F.lit(k)) * tau / (r - 1) + 1))


def select_budget(curve: DataFrame, n: int | Column, r: int, k: int, m: int = 5) -> DataFrame:
    """The stop rule as windows over CURVE (series_id, c, lik): the chosen budget of each series of n points."""
    w = Window.partitionBy("series_id").orderBy("c")
    omega = F.when(F.col("c") > 0, expected_gain(F.col("c") / n, k, r, m)).otherwise(0.0)
    sided = curve.withColumn("omega", omega).withColumn("want", F.sum("omega").over(w.rowsBetween(-(k - 1), 0))).withColumn("gain", F.col("lik") - F.lag("lik", k).over(w))
    stop = F.min(F.when((F.col("c") >= k) & (F.col("want") > F.col("gain")), F.col("c")))
    return sided.groupBy("series_id").agg(F.coalesce(stop, F.max("c")).alias("budget"))


# ---------------------------------------------------------------- reconstruction
def lr_samples_k1(repair: DataFrame, r: int) -> DataFrame:
    """Regression of each value on its predecessor over equal clean pairs of symbols: slope, intercept, samples."""
    pair = repair.withColumn("prev", F.lag("value").over(by_idx())).withColumn("prev_sym", F.lag("sym_clean").over(by_idx())).withColumn("prev_changed", F.lag("changed").over(by_idx()))
    clean = pair.where(~F.col("changed") & ~F.col("prev_changed"))
    return clean.groupBy("series_id", "prev_sym", "sym_clean").agg(F.regr_slope("value", "prev").alias("slope"), F.regr_intercept("value", "prev").alias("intercept"), F.count("*").alias("n"))


def reconstruct_k1(repair: DataFrame, codebook: DataFrame, r: int) -> DataFrame:
    """value_clean for k = 1 as joins: the pair's regression clamped to the region, else the region's centroid."""
    fit = lr_samples_k1(repair, r)
    books = codebook.select("series_id", "lo", "hi", "breakpoints", "centroids")
    pair = repair.withColumn("prev", F.lag("value").over(by_idx())).withColumn("prev_sym", F.lag("sym_clean").over(by_idx())).withColumn("prev_changed", F.lag("changed").over(by_idx()))
    joined = pair.join(fit, ["series_id", "prev_sym", "sym_clean"], "left").join(books, "series_id")
    s = F.col("sym_clean").cast("int")
    low, high = F.coalesce(F.get("breakpoints", s - 1), F.col("lo")), F.coalesce(F.get("breakpoints", s), F.col("hi"))
    fitted = F.when(~F.col("prev_changed") & (F.col("n") >= 2) & F.col("slope").isNotNull(), F.least(F.greatest(F.col("intercept") + F.col("slope") * F.col("prev"), low), high))
    value = F.when(~F.col("changed"), F.col("value")).otherwise(F.coalesce(fitted, F.get("centroids", s)))
    how = F.when(~F.col("changed"), "keep").when(fitted.isNotNull(), "lr").otherwise("centroid")
    return joined.select("series_id", "idx", "value", "sym", "sym_clean", "changed", value.alias("value_clean"), how.alias("how"))


# ---------------------------------------------------------------- baselines
def moving_average(points: DataFrame, w: int = 2) -> DataFrame:
    return points.withColumn("value_clean", F.avg("value").over(by_idx().rowsBetween(-w, w)))


def ewma(points: DataFrame, alpha: float = 0.5) -> DataFrame:
    """By folds over stretches of a series (idx without gaps), each led by so many earlier points that what came before them weighs
    less than 2^-60: memory is bounded for a series of any length."""
    lead = 1 if alpha >= 1 else math.ceil(60 * math.log(2) / -math.log1p(-alpha))
    stretch = max(512, lead)
    own = F.floor((F.col("idx") - 1) / stretch).cast("long")
    also = F.when((F.col("idx") - 1) % stretch >= stretch - lead, F.array(own, own + 1)).otherwise(F.array(own))
    dealt = points.select("series_id", "idx", "value", F.explode(also).alias("part"))
    rows = dealt.groupBy("series_id", "part").agg(F.array_sort(F.collect_list(F.struct("idx", "value"))).alias("xs"))
    start = F.struct(F.lit(None).cast("double").alias("s"), F.array().cast("array<struct<idx: bigint, value: double, value_clean: double>>").alias("out"))

    def step(a: Column, x: Column) -> Column:
        s = F.coalesce(alpha * x["value"] + (1 - alpha) * a["s"], x["value"])
        return F.struct(s.alias("s"), F.concat(a["out"], F.array(F.struct(x["idx"].alias("idx"), x["value"].alias("value"), s.alias("value_clean")))).alias("out"))

    done = rows.select("series_id", "part", F.inline(F.aggregate("xs", start, step)["out"]))
    return done.where(own == F.col("part")).drop("part")


def ar1(points: DataFrame, theta: float = 2.5) -> DataFrame:
    """First-pass flags of an AR(1) fit on the centred series."""
    w = Window.partitionBy("series_id")
    c = points.withColumn("x", F.col("value") - F.avg("value").over(w)).withColumn("p", F.lag("x").over(by_idx()))
    phi = F.sum(F.col("x") * F.col("p")).over(w) / F.nullif(F.sum(F.when(F.col("p").isNotNull(), F.col("p") * F.col("p"))).over(w), F.lit(0.0))
    e = c.withColumn("phi", phi).withColumn("resid", F.col("x") - F.col("phi") * F.col("p"))
    return e.withColumn("flagged", F.coalesce(F.abs("resid") > theta * F.stddev_pop("resid").over(w), F.lit(False)))


def speed_bounds(points: DataFrame, value: str = "truth") -> DataFrame:
    v = points.withColumn("v", F.lead(value).over(by_idx()) - F.col(value))
    return v.groupBy("series_id").agg(F.min("v").alias("smin"), F.max("v").alias("smax"))


def speed_violations(points: DataFrame, bounds: DataFrame) -> DataFrame:
    v = points.withColumn("speed", F.col("value") - F.lag("value").over(by_idx()))
    return v.join(bounds, "series_id").where((F.col("speed") < F.col("smin")) | (F.col("speed") > F.col("smax")))


def speed_change_histogram(points: DataFrame, bins: int = 32) -> DataFrame:
    u = points.withColumn("u", F.lead("value").over(by_idx()) - 2 * F.col("value") + F.lag("value").over(by_idx())).where("u is not null")
    ends = u.groupBy("series_id").agg(F.min("u").alias("lo"), F.max("u").alias("hi"))
    b = F.least(F.lit(bins - 1), F.floor((F.col("u") - F.col("lo")) * bins / F.nullif(F.col("hi") - F.col("lo"), F.lit(0.0)))).cast("long")
    return u.join(ends, "series_id").groupBy("series_id", b.alias("bin")).agg(F.count("*").alias("cnt"))


def dft_lowpass(points: DataFrame, n_coef: int) -> DataFrame:
    """Low-frequency part by two joins with a small frequency table (the exact transform, for moderate n)."""
    f = points.sparkSession.range(n_coef + 1).withColumnRenamed("id", "f")
    n = F.count("*").over(Window.partitionBy("series_id"))
    x = points.withColumn("n", n).withColumn("a", 2 * F.pi() * (F.col("idx") - 1) / F.col("n"))
    wide = x.join(F.broadcast(f))  # n_coef + 1 rows
    coef = wide.groupBy("series_id", "f", "n").agg(F.sum(F.col("value") * F.cos(F.col("a") * F.col("f"))).alias("re"), F.sum(F.col("value") * F.sin(F.col("a") * F.col("f"))).alias("im"))
    scale = F.when(F.col("f") == 0, 1.0).otherwise(2.0) / F.col("n")
    part = wide.drop("n").join(coef.withColumn("scale", scale), ["series_id", "f"])
    term = F.col("scale") * (F.col("re") * F.cos(F.col("a") * F.col("f")) + F.col("im") * F.sin(F.col("a") * F.col("f")))
    return part.groupBy("series_id", "idx").agg(F.first("value").alias("value"), F.sum(term).alias("value_clean"))


def density_scores(points: DataFrame, w: int, k: int) -> DataFrame:
    """Mean distance of each window to its k nearest non-overlapping windows, over theirs: self-join by series (slices)."""
    frame = by_idx().rowsBetween(0, w - 1)
    wins = points.withColumn("xs", F.collect_list("value").over(frame)).where(F.size("xs") == w).select("series_id", "idx", "xs")
    other = wins.select(F.col("series_id"), F.col("idx").alias("j"), F.col("xs").alias("ys"))
    d = F.sqrt(F.aggregate(F.zip_with("xs", "ys", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, v: a + v))
    pairs = wins.join(other, "series_id").where(F.abs(F.col("idx") - F.col("j")) >= w).select("series_id", "idx", "j", F.round(d, 9).alias("d"))
    near = pairs.withColumn("rn", F.row_number().over(Window.partitionBy("series_id", "idx").orderBy("d", "j"))).where(F.col("rn") <= k)
    reach = near.groupBy("series_id", "idx").agg(F.avg("d").alias("reach"))
    theirs = near.join(reach.select("series_id", F.col("idx").alias("j"), F.col("reach").alias("r2")), ["series_id", "j"]).groupBy("series_id", "idx").agg(F.avg("r2").alias("r2"))
    return reach.join(theirs, ["series_id", "idx"]).select("series_id", "idx", (F.col("reach") / F.nullif(F.col("r2"), F.lit(0.0))).alias("score"))


def grammar_words(points: DataFrame, w: int = 24, paa: int = 4, alphabet: int = 4) -> DataFrame:
    """Gaussian-area word of each sliding window, by windows and array functions."""
    frame = by_idx().rowsBetween(0, w - 1)
    wins = points.withColumn("mu", F.avg("value").over(frame)).withColumn("sd", F.stddev_pop("value").over(frame)).withColumn("c", F.count("*").over(frame))
    means = [F.avg("value").over(by_idx().rowsBetween(i * w // paa, (i + 1) * w // paa - 1)) for i in range(paa)]
    wins = wins.select("series_id", "idx", "mu", "sd", "c", *[m.alias(f"m{i}") for i, m in enumerate(means)]).where(F.col("c") == w)
    cuts = [NormalDist().inv_cdf(i / alphabet) for i in range(1, alphabet)]

    def letter(i: int) -> Column:
        z = F.when(F.col("sd") > 1e-9, (F.col(f"m{i}") - F.col("mu")) / F.col("sd")).otherwise(0.0)
        return F.chr(F.lit(97) + sum((z >= c).cast("int") for c in cuts))

    return wins.select("series_id", "idx", F.concat(*[letter(i) for i in range(paa)]).alias("word"))


# ---------------------------------------------------------------- measures
def rmse(a: str, b: str) -> Column:
    return F.sqrt(F.avg(F.pow(F.col(a) - F.col(b), F.lit(2))))


def change_cost(rows: DataFrame, a: str, b: str) -> DataFrame:
    return rows.groupBy("series_id").agg(F.count_if(F.col(a) != F.col(b)).alias("changes"), F.sum(F.abs(F.col(a) - F.col(b))).alias("distance"))


def accuracy(results: DataFrame, dataset: str = "series_id") -> DataFrame:
    """results + accuracy: share of the reachable error reduction; 1 is the best method, 0 no better than the dirty data."""
    best = F.min("rmse_cleaned").over(Window.partitionBy(dataset))
    return results.withColumn("accuracy", (F.col("rmse_dirty") - F.col("rmse_cleaned")) / F.nullif(F.col("rmse_dirty") - best, F.lit(0.0)))


def detection_scores(rows: DataFrame) -> DataFrame:
    """Precision, recall and F1 of changed against planted dirty flags."""
    hit = F.count_if(F.col("changed") & F.col("dirty"))
    p, r = hit / F.nullif(F.count_if("changed"), F.lit(0)), hit / F.nullif(F.count_if("dirty"), F.lit(0))
    return rows.groupBy("series_id").agg(p.alias("precision"), r.alias("recall"), (2 * p * r / F.nullif(p + r, F.lit(0.0))).alias("f1"))
