"""Registered queries of the methods and operators, beside their DuckDB oracles."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from statistics import NormalDist

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mendline.operators import cleaners as C
from mendline.operators import frames as A
from mendline.sources import carriers, planted

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


# ---------------------------------------------------------------- carriers
for _name in ("ev_all", "ev_type", "ev_user", "ev_hour", "or_day", "li_day", "li_supp_month", "nation_month", "pt_price", "em_vec", "conv_len"):
    query(f"series_{_name}", f"SELECT series_id, idx, round(value, 4) + 0.0 AS value FROM ({carriers.SQL[_name]})")(
        lambda spark, d, f=carriers.ALL[_name]: f(spark, d).select("series_id", "idx", (F.round("value", 4) + 0.0).alias("value"))
    )
for _name in ("doc_sym", "page_sym", "bench_sym"):
    query(f"series_{_name}", f"SELECT series_id, sym, count(*) AS n FROM ({carriers.SQL[_name]}) GROUP BY 1, 2")(lambda spark, d, f=carriers.ALL[_name]: f(spark, d).groupBy("series_id", "sym").agg(F.count("*").alias("n")))


@query("zscore_series", f"SELECT series_id, idx, round((value - avg(value) OVER w) / nullif(stddev_pop(value) OVER w, 0), 6) + 0.0 AS z FROM ({carriers.SQL['ev_type']}) WINDOW w AS (PARTITION BY series_id)")
def _zscore(spark, d):
    return A.zscore(carriers.ev_type(spark, d)).select("series_id", "idx", (F.round("z", 6) + 0.0).alias("z"))


# ---------------------------------------------------------------- symbolisation
def duck_sym(carrier: str, r: int) -> str:
    return f"SELECT p.series_id, idx, value, CAST(len(list_filter(range(1, {r}), lambda i: value >= lo + i * ((hi - lo) / {r}))) AS BIGINT) AS sym FROM ({carriers.SQL[carrier]}) p JOIN (SELECT series_id, min(value) AS lo, max(value) AS hi FROM ({carriers.SQL[carrier]}) GROUP BY 1) m ON p.series_id = m.series_id"


def spark_sym(spark, d, carrier: str, r: int) -> DataFrame:
    p = carriers.ALL[carrier](spark, d)
    return A.apply_codebook(p, A.uniform_codebook(p, r))


@query("uniform_codebook", f"SELECT series_id, i AS sym, round(lo + (i + 0.5) * ((hi - lo) / 6), 6) AS centroid FROM (SELECT series_id, min(value) AS lo, max(value) AS hi FROM ({carriers.SQL['ev_type']}) GROUP BY 1), range(6) t(i)")
def _uniform_codebook(spark, d):
    return A.uniform_codebook(carriers.ev_type(spark, d), 6).select("series_id", F.posexplode("centroids").alias("sym", "c")).select("series_id", F.col("sym").cast("long").alias("sym"), F.round("c", 6).alias("centroid"))


@query("uniform_symbols", f"SELECT series_id, idx, sym FROM ({duck_sym('ev_type', 6)})")
def _uniform_symbols(spark, d):
    return spark_sym(spark, d, "ev_type", 6).select("series_id", "idx", "sym")


_RANGE = " UNION ALL ".join(f"SELECT '{c}' AS carrier, series_id, round((max(value) - min(value)) / nullif(2 * avg(s), 0), 6) AS r_loose, round(2 * (max(value) - min(value)) / nullif(avg(s), 0), 6) AS r_strict FROM (SELECT *, abs(lead(value) OVER (PARTITION BY series_id ORDER BY idx) - value) AS s FROM ({carriers.SQL[c]})) GROUP BY series_id" for c in ("ev_type", "ev_hour", "li_supp_month"))


@query("uniform_r_range", _RANGE)
def _uniform_r_range(spark, d):
    out = None
    for c in ("ev_type", "ev_hour", "li_supp_month"):
        one = A.uniform_r_range(carriers.ALL[c](spark, d)).select(F.lit(c).alias("carrier"), "series_id", F.round("r_loose", 6).alias("r_loose"), F.round("r_strict", 6).alias("r_strict"))
        out = one if out is None else out.union(one)
    return out


_CUTS = [NormalDist().inv_cdf(i / 5) for i in range(1, 5)]


@query("gaussian_symbols", f"SELECT p.series_id, idx, CAST(len(list_filter([{', '.join(map(repr, _CUTS))}], lambda c: value >= mu + sd * c)) AS BIGINT) AS sym FROM ({carriers.SQL['ev_hour']}) p JOIN (SELECT series_id, avg(value) AS mu, stddev_pop(value) AS sd FROM ({carriers.SQL['ev_hour']}) GROUP BY 1) m ON p.series_id = m.series_id")
def _gaussian_symbols(spark, d):
    p = carriers.ev_hour(spark, d)
    return A.apply_codebook(p, A.gaussian_codebook(p, 5)).select("series_id", "idx", "sym")


def duck_lloyd(source: str, r: int, rounds: int) -> str:
    ctes = [f"v AS (SELECT value, count(*) AS c FROM ({source}) GROUP BY 1)", f"c0 AS (SELECT i AS sym, lo + i * (hi - lo) / {r - 1} AS centre FROM (SELECT min(value) AS lo, max(value) AS hi FROM v), range({r}) t(i))"]
    for k in range(rounds):
        ctes.append(f"b{k} AS (SELECT list((centre + prev) / 2) FILTER (prev IS NOT NULL) AS b FROM (SELECT centre, lag(centre) OVER (ORDER BY centre) AS prev FROM c{k}))")
        ctes.append(f"m{k} AS (SELECT len(list_filter(b, lambda x: value >= x)) AS sym, sum(value * c) / sum(c) AS mean FROM v, b{k} GROUP BY 1)")
        ctes.append(f"c{k + 1} AS (SELECT c{k}.sym, coalesce(mean, centre) AS centre FROM c{k} LEFT JOIN m{k} ON c{k}.sym = m{k}.sym)")
    return f"WITH {', '.join(ctes)} SELECT 'hour' AS series_id, CAST(sym AS BIGINT) AS sym, round(centre, 5) AS centre FROM c{rounds}"


@query("kmeans_centroids", duck_lloyd(carriers.SQL["ev_hour"], 5, 4))
def _kmeans_centroids(spark, d):
    return A.kmeans_rounds(carriers.ev_hour(spark, d), 5, 4).select("series_id", "sym", F.round("centre", 5).alias("centre"))


@query("davies_bouldin", f"WITH s AS ({duck_sym('ev_type', 6)}), m AS (SELECT series_id, sym, avg(value) AS c FROM s GROUP BY 1, 2), k AS (SELECT s.series_id, s.sym, c, avg(abs(value - c)) AS e FROM s JOIN m ON s.series_id = m.series_id AND s.sym = m.sym GROUP BY 1, 2, 3) SELECT series_id, round(avg(w), 6) AS dbi FROM (SELECT a.series_id, a.sym, max((a.e + b.e) / nullif(abs(a.c - b.c), 0)) AS w FROM k a JOIN k b ON a.series_id = b.series_id AND a.sym <> b.sym GROUP BY 1, 2) GROUP BY 1")
def _davies_bouldin(spark, d):
    return A.davies_bouldin(spark_sym(spark, d, "ev_type", 6)).select("series_id", F.round("dbi", 6).alias("dbi"))


@query("kmeans_dbi_choice")
def _kmeans_dbi_choice(spark, d):
    """Index of each r for the planted bimodal set; the least one is the choice."""
    import pandas as pd

    from mendline.operators import kernels as K

    def run(pdf):
        r, seen = K.choose_r(pdf.sort_values("idx")["value"].to_numpy(float), 15)
        return pd.DataFrame([{"series_id": pdf["series_id"].iloc[0], "r": a, "dbi": b, "chosen": a == r} for a, b in seen])

    return planted.injected(spark, d, "p_kpi_a").groupBy("series_id").applyInPandas(run, "series_id string, r bigint, dbi double, chosen boolean")


# ---------------------------------------------------------------- statistics
def duck_codes(sym: str, k: int, r: int) -> str:
    lag = lambda b: "sym" if b == 0 else f"lag(sym, {b}) OVER w"
    codes = [" + ".join(f"{lag(b)} * {r**b}" for b in range(j)) + f" AS code_{j}" for j in range(1, k + 2)]
    return f"SELECT series_id, idx, sym, {', '.join(codes)} FROM ({sym}) WINDOW w AS (PARTITION BY series_id ORDER BY idx)"


def duck_grams(sym: str, k: int, r: int) -> str:
    return " UNION ALL ".join(f"SELECT series_id, CAST({j} AS BIGINT) AS ord, CAST(code_{j} AS BIGINT) AS code, count(*) AS cnt FROM ({duck_codes(sym, k, r)}) WHERE code_{j} IS NOT NULL GROUP BY series_id, code_{j}" for j in range(1, k + 2))


def duck_trans(sym: str, k: int, r: int) -> str:
    return f"(WITH g AS ({duck_grams(sym, k, r)}), c AS (SELECT series_id, ord + 1 AS ord, code AS ctx, cnt AS below FROM g UNION ALL SELECT series_id, 1, 0, sum(cnt) FROM g WHERE ord = 1 GROUP BY series_id) SELECT g.series_id, g.ord, CAST(floor(code / {r}) AS BIGINT) AS ctx, code % {r} AS sym, code, cnt, ln((cnt + 1) / (below + {r})) AS logp FROM g JOIN c ON g.series_id = c.series_id AND g.ord = c.ord AND c.ctx = CAST(floor(code / {r}) AS BIGINT))"


def duck_likelihood(sym: str, k: int, r: int) -> str:
    cases = " ".join(f"WHEN idx = {j} THEN code_{j}" for j in range(1, k + 1))
    return f"SELECT x.series_id, count(*) AS n, sum(logp) AS loglik, exp(-sum(logp) / count(*)) AS perplexity FROM (SELECT series_id, least(idx, {k + 1}) AS ord, CASE {cases} ELSE code_{k + 1} END AS code FROM ({duck_codes(sym, k, r)})) x JOIN {duck_trans(sym, k, r)} t ON x.series_id = t.series_id AND x.ord = t.ord AND x.code = t.code GROUP BY 1"


_EV6 = duck_sym("ev_type", 6)
for _k in (1, 2, 3):
    query(f"gram_counts_k{_k}", duck_grams(_EV6, _k, 6))(lambda spark, d, k=_k: A.gram_counts(spark_sym(spark, d, "ev_type", 6), k, 6))
query("gram_counts_text", duck_grams(carriers.SQL["doc_sym"], 2, 5))(lambda spark, d: A.gram_counts_of_arrays(carriers.text_arrays(spark, d, "doc_sym"), 2, 5))


@query("transition_logp_k2", f"SELECT series_id, ord, ctx, sym, round(logp, 6) AS logp FROM {duck_trans(_EV6, 2, 6)}")
def _transition_logp_k2(spark, d):
    grams = A.gram_counts(spark_sym(spark, d, "ev_type", 6), 2, 6)
    return A.transition_logp(grams, 2, 6).select("series_id", "ord", "ctx", "sym", F.round("logp", 6).alias("logp"))


for _name, _r, _k in (("ev_type", 6, 2), ("ev_user", 6, 2), ("li_supp_month", 6, 1)):
    query(f"perplexity_{_name}", f"SELECT series_id, n, round(loglik, 6) AS loglik, round(perplexity, 6) AS perplexity FROM ({duck_likelihood(duck_sym(_name, _r), _k, _r)})")(
        lambda spark, d, c=_name, r=_r, k=_k: A.log_likelihood(spark_sym(spark, d, c, r), k, r).select("series_id", "n", F.round("loglik", 6).alias("loglik"), F.round("perplexity", 6).alias("perplexity"))
    )
for _name in ("doc_sym", "page_sym", "bench_sym"):
    query(f"perplexity_{_name}", f"SELECT series_id, n, round(loglik, 5) AS loglik, round(perplexity, 5) AS perplexity FROM ({duck_likelihood(carriers.SQL[_name], 2, 5)})")(
        lambda spark, d, c=_name: A.log_likelihood_of_arrays(carriers.text_arrays(spark, d, c), 2, 5).select("series_id", "n", F.round("loglik", 5).alias("loglik"), F.round("perplexity", 5).alias("perplexity"))
    )


@query("perplexity_by_label", f"SELECT quality, toxic, count(*) AS n_docs, round(avg(perplexity), 5) AS mean_perplexity FROM ({duck_likelihood(carriers.SQL['doc_sym'], 2, 5)}) x JOIN labels ON series_id = CAST(doc_id AS VARCHAR) GROUP BY ALL")
def _perplexity_by_label(spark, d):
    p = A.log_likelihood_of_arrays(carriers.text_arrays(spark, d, "doc_sym"), 2, 5)
    labels = carriers.table(spark, d, "labels").withColumn("series_id", F.col("doc_id").cast("string"))
    return p.join(labels, "series_id").groupBy("quality", "toxic").agg(F.count("*").alias("n_docs"), F.round(F.avg("perplexity"), 5).alias("mean_perplexity"))


@query("worst_perplexity_top10", f"SELECT series_id, round(perplexity, 5) AS perplexity FROM ({duck_likelihood(carriers.SQL['doc_sym'], 2, 5)}) ORDER BY round(perplexity, 5) DESC, series_id LIMIT 10")
def _worst_perplexity(spark, d):
    p = A.log_likelihood_of_arrays(carriers.text_arrays(spark, d, "doc_sym"), 2, 5).select("series_id", F.round("perplexity", 5).alias("perplexity"))
    return p.orderBy(F.desc("perplexity"), "series_id").limit(10)


#: Shares of high values among each user's events, as dirty shares, beside orders 1 to 4 and 2 to 10 regions.
_GRID = "(SELECT series_id, tau, k.k AS k, r.r AS r FROM (SELECT CAST(user_id AS VARCHAR) AS series_id, count(*) FILTER (value > 100) / count(*)::DOUBLE AS tau FROM events WHERE value IS NOT NULL AND NOT isnan(value) GROUP BY user_id), range(1, 5) k(k), range(2, 11) r(r))"


def grid(spark, d):
    events = carriers.table(spark, d, "events").where(F.col("value").isNotNull() & ~F.isnan("value"))
    shares = events.groupBy("user_id").agg((F.count_if(F.col("value") > 100) / F.count("*")).alias("tau"))
    k, r = (F.explode(F.sequence(F.lit(lo).cast("long"), F.lit(hi).cast("long"))) for lo, hi in ((1, 4), (2, 10)))
    return shares.select(F.col("user_id").cast("string").alias("series_id"), "tau", k.alias("k")).select("*", r.alias("r"))  # 36 rows a user


@query("expected_gain_grid", f"SELECT series_id, round(tau, 6) AS tau, k, r, round(ln((5 * pow(1 - tau, k + 1) + 1) / (5 * pow(1 - tau, k) * tau / (r - 1) + 1)), 6) + 0.0 AS omega FROM {_GRID}")
def _expected_gain_grid(spark, d):
    tau, k, r = F.col("tau"), F.col("k"), F.col("r")
    omega = F.ln((5 * F.pow(1 - tau, k + 1) + 1) / (5 * F.pow(1 - tau, k) * tau / (r - 1) + 1))
    return grid(spark, d).select("series_id", F.round("tau", 6).alias("tau"), "k", "r", (F.round(omega, 6) + 0.0).alias("omega"))


@query("pattern_survival", f"SELECT series_id, round(tau, 6) AS tau, k, r, round(100 * pow(1 - tau, k + 1), 6) AS clean, round(100 * pow(1 - tau, k) * tau / (r - 1), 6) AS rival, tau < 1 - 1.0::DOUBLE / r AS tolerable FROM {_GRID}")
def _pattern_survival(spark, d):
    tau, k, r = F.col("tau"), F.col("k"), F.col("r")
    return grid(spark, d).select("series_id", F.round("tau", 6).alias("tau"), "k", "r", F.round(100 * F.pow(1 - tau, k + 1), 6).alias("clean"), F.round(100 * F.pow(1 - tau, k) * tau / (r - 1), 6).alias("rival"), (tau < 1 - 1.0 / r).alias("tolerable"))


def duck_gains(sym: str, k: int, r: int) -> str:
    longest = ", ".join(f"code_{j}" for j in range(k + 1, 0, -1))
    lead = ", ".join(f"{{'d': {d}, 'o': lead(o, {d}) OVER w, 'p': lead(p, {d}) OVER w}}" for d in range(k + 1))
    return f"""WITH s AS (SELECT *, least(idx, {k + 1}) AS o, coalesce({longest}) AS p FROM ({duck_codes(sym, k, r)})), g AS ({duck_grams(sym, k, r)}),
 b AS (SELECT series_id, ord + 1 AS ord, code, cnt FROM g UNION ALL SELECT series_id, 1, 0, sum(cnt) FROM g WHERE ord = 1 GROUP BY 1),
 base AS (SELECT series_id, idx, sym, [{lead}] AS covers FROM s WINDOW w AS (PARTITION BY series_id ORDER BY idx)),
 cells AS (SELECT series_id, idx, sym, t.t AS sym_to, c.o AS o, c.p AS p, c.p + (t.t - sym) * CAST(pow({r}, c.d) AS BIGINT) AS q FROM (SELECT series_id, idx, sym, unnest(covers) AS c FROM base), range({r}) t(t) WHERE t.t <> sym AND c.p IS NOT NULL),
 g2 AS (SELECT x.series_id, idx, sym, sym_to, round(sum(ln((coalesce(f2.cnt, 0) + 1) / (coalesce(b2.cnt, 0) + {r})) - ln((coalesce(f1.cnt, 0) + 1) / (coalesce(b1.cnt, 0) + {r}))), 9) AS gain FROM cells x
  LEFT JOIN g f1 ON f1.series_id = x.series_id AND f1.ord = o AND f1.code = p LEFT JOIN b b1 ON b1.series_id = x.series_id AND b1.ord = o AND b1.code = CAST(floor(p / {r}) AS BIGINT)
  LEFT JOIN g f2 ON f2.series_id = x.series_id AND f2.ord = o AND f2.code = q LEFT JOIN b b2 ON b2.series_id = x.series_id AND b2.ord = o AND b2.code = CAST(floor(q / {r}) AS BIGINT) GROUP BY 1, 2, 3, 4)
 SELECT series_id, idx, sym AS sym_from, sym_to, round(gain, 6) + 0.0 AS gain FROM (SELECT *, row_number() OVER (PARTITION BY series_id, idx ORDER BY gain DESC, sym_to) AS rn FROM g2) WHERE rn = 1"""


@query("candidate_gains_first_round", duck_gains(duck_sym("ev_hour", 5), 2, 5))
def _candidate_gains(spark, d):
    return A.candidate_gains(spark_sym(spark, d, "ev_hour", 5), 2, 5).withColumn("gain", F.round("gain", 6) + 0.0)


@query("topk_changes", f"SELECT series_id, idx, sym_from, sym_to, gain, CAST(row_number() OVER (PARTITION BY series_id ORDER BY gain DESC, idx) AS BIGINT) AS place FROM ({duck_gains(duck_sym('ev_hour', 5), 2, 5)}) QUALIFY place <= 20")
def _topk_changes(spark, d):
    gains = A.candidate_gains(spark_sym(spark, d, "ev_hour", 5), 2, 5).withColumn("gain", F.round("gain", 6) + 0.0)
    w = Window.partitionBy("series_id").orderBy(F.desc("gain"), "idx")
    return gains.withColumn("place", F.row_number().over(w).cast("long")).where("place <= 20")


# ---------------------------------------------------------------- planted sets, injection, measures
for _name in planted.SETS:
    query(f"injected_{_name}", f"SELECT series_id, CAST(idx AS BIGINT) AS idx, truth, value, dirty, kind FROM ({planted.injected_duckdb(_name)})")(lambda spark, d, n=_name: planted.injected(spark, d, n).drop("ts"))
_MIX = " UNION ALL ".join(f"SELECT series_id, kind, dirty, truth, value FROM ({planted.injected_duckdb(n)})" for n in planted.SETS)


def all_sets(spark, d) -> DataFrame:
    out = None
    for n in planted.SETS:
        one = planted.injected(spark, d, n)
        out = one if out is None else out.union(one)
    return out


@query("injection_mix", f"SELECT series_id, coalesce(kind, 'clean') AS kind, count(*) AS n FROM ({_MIX}) GROUP BY 1, 2")
def _injection_mix(spark, d):
    return all_sets(spark, d).groupBy("series_id", F.coalesce("kind", F.lit("clean")).alias("kind")).agg(F.count("*").alias("n"))


@query("rmse_dirty", f"SELECT series_id, round(sqrt(avg(pow(truth - value, 2))), 6) AS rmse FROM ({_MIX}) GROUP BY 1")
def _rmse_dirty(spark, d):
    return all_sets(spark, d).groupBy("series_id").agg(F.round(A.rmse("truth", "value"), 6).alias("rmse"))


@query("change_cost", f"SELECT series_id, count(*) FILTER (truth <> value) AS changes, round(sum(abs(truth - value)), 4) AS distance FROM ({_MIX}) GROUP BY 1")
def _change_cost(spark, d):
    return A.change_cost(all_sets(spark, d), "truth", "value").withColumn("distance", F.round("distance", 4))


_MA = "avg(value) OVER (PARTITION BY series_id ORDER BY idx ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)"


@query("moving_average", f"SELECT series_id, idx, round({_MA}, 6) AS value_clean FROM ({carriers.SQL['ev_hour']})")
def _moving_average(spark, d):
    return A.moving_average(carriers.ev_hour(spark, d)).select("series_id", "idx", F.round("value_clean", 6).alias("value_clean"))


@query("ewma", f"WITH RECURSIVE p AS ({carriers.SQL['ev_hour']}), e AS (SELECT series_id, idx, value AS s FROM p WHERE idx = 1 UNION ALL SELECT p.series_id, p.idx, 0.5::DOUBLE * p.value + 0.5::DOUBLE * e.s FROM e JOIN p ON p.idx = e.idx + 1) SELECT series_id, idx, round(s, 6) AS value_clean FROM e")
def _ewma(spark, d):
    return A.ewma(carriers.ev_hour(spark, d)).select("series_id", "idx", F.round("value_clean", 6).alias("value_clean"))


_AR = f"WITH c AS (SELECT series_id, idx, value - avg(value) OVER (PARTITION BY series_id) AS x FROM ({carriers.SQL['ev_type']})), l AS (SELECT *, lag(x) OVER (PARTITION BY series_id ORDER BY idx) AS p FROM c), f AS (SELECT series_id, sum(x * p) / nullif(sum(p * p), 0) AS phi FROM l GROUP BY 1), e AS (SELECT l.series_id, idx, x, phi, x - phi * p AS resid FROM l JOIN f ON l.series_id = f.series_id)"


@query("ar1_flags", f"{_AR} SELECT series_id, round(phi, 6) + 0.0 AS phi, count(*) FILTER (abs(resid) > 2.5 * sd) AS flagged FROM (SELECT *, stddev_pop(resid) OVER (PARTITION BY series_id) AS sd FROM e) GROUP BY ALL")
def _ar1_flags(spark, d):
    return A.ar1(carriers.ev_type(spark, d)).groupBy("series_id", (F.round("phi", 6) + 0.0).alias("phi")).agg(F.count_if("flagged").alias("flagged"))


_PE = planted.injected_duckdb("p_energy")


@query("speed_bounds", f"SELECT series_id, round(min(v), 6) AS smin, round(max(v), 6) AS smax FROM (SELECT series_id, lead(truth) OVER (ORDER BY idx) - truth AS v FROM ({_PE})) GROUP BY 1")
def _speed_bounds(spark, d):
    return A.speed_bounds(planted.injected(spark, d, "p_energy")).select("series_id", F.round("smin", 6).alias("smin"), F.round("smax", 6).alias("smax"))


@query("speed_violations", f"WITH p AS ({_PE}), b AS (SELECT min(v) AS lo, max(v) AS hi FROM (SELECT lead(truth) OVER (ORDER BY idx) - truth AS v FROM p)) SELECT series_id, CAST(idx AS BIGINT) AS idx, round(s, 4) AS speed FROM (SELECT series_id, idx, value - lag(value) OVER (ORDER BY idx) AS s FROM p), b WHERE s < lo OR s > hi")
def _speed_violations(spark, d):
    p = planted.injected(spark, d, "p_energy")
    return A.speed_violations(p, A.speed_bounds(p)).select("series_id", "idx", F.round("speed", 4).alias("speed"))


@query("speed_change_histogram", f"WITH u AS (SELECT series_id, lead(value) OVER w - 2 * value + lag(value) OVER w AS u FROM ({carriers.SQL['ev_hour']}) WINDOW w AS (PARTITION BY series_id ORDER BY idx)), e AS (SELECT series_id, min(u) AS lo, max(u) AS hi FROM u GROUP BY 1) SELECT u.series_id, CAST(least(31, floor((u - lo) * 32 / (hi - lo))) AS BIGINT) AS bin, count(*) AS cnt FROM u JOIN e ON u.series_id = e.series_id WHERE u IS NOT NULL GROUP BY 1, 2")
def _speed_change_histogram(spark, d):
    return A.speed_change_histogram(carriers.ev_hour(spark, d))


_FFT = f"WITH p AS (SELECT *, count(*) OVER () AS n, 2 * pi() * (idx - 1) / count(*) OVER () AS a FROM ({carriers.SQL['ev_hour']})), c AS (SELECT f, sum(value * cos(a * f)) AS re, sum(value * sin(a * f)) AS im, any_value(n) AS n FROM p, range(37) t(f) GROUP BY f) SELECT series_id, idx, round(sum(CASE WHEN f = 0 THEN 1.0 ELSE 2.0 END::DOUBLE / c.n * (re * cos(a * f) + im * sin(a * f))), 5) + 0.0 AS value_clean FROM p, c GROUP BY 1, 2"


@query("fft_lowpass", _FFT)
def _fft_lowpass(spark, d):
    return A.dft_lowpass(carriers.ev_hour(spark, d), 36).select("series_id", "idx", (F.round("value_clean", 5) + 0.0).alias("value_clean"))


_DENSE = f"WITH p AS (SELECT * FROM ({carriers.SQL['ev_hour']})), w AS (SELECT idx, list(value) OVER (ORDER BY idx ROWS BETWEEN CURRENT ROW AND 11 FOLLOWING) AS xs FROM p), v AS (SELECT * FROM w WHERE len(xs) = 12), d AS (SELECT a.idx, b.idx AS j, round(list_distance(a.xs, b.xs), 9) AS d FROM v a JOIN v b ON abs(a.idx - b.idx) >= 12), n AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY idx ORDER BY d, j) AS rn FROM d) WHERE rn <= 5), r AS (SELECT idx, avg(d) AS reach FROM n GROUP BY 1) SELECT 'hour' AS series_id, n.idx, round(any_value(r.reach) / avg(o.reach), 5) AS score FROM n JOIN r ON n.idx = r.idx JOIN r o ON n.j = o.idx GROUP BY 2"


@query("density_scores", _DENSE)
def _density_scores(spark, d):
    return A.density_scores(carriers.ev_hour(spark, d), 12, 5).select("series_id", "idx", F.round("score", 5).alias("score"))


_Q = [NormalDist().inv_cdf(i / 4) for i in range(1, 4)]
_letters = " || ".join(f"chr(97 + {' + '.join(f'CAST(CASE WHEN sd > 1e-9 THEN (m{i} - mu) / sd ELSE 0 END >= {c!r} AS INT)' for c in _Q)})" for i in range(4))
_means = ", ".join(f"avg(value) OVER (ORDER BY idx ROWS BETWEEN {6 * i} FOLLOWING AND {6 * i + 5} FOLLOWING) AS m{i}" for i in range(4))


@query("grammar_words", f"SELECT series_id, idx, {_letters} AS word FROM (SELECT series_id, idx, avg(value) OVER w AS mu, stddev_pop(value) OVER w AS sd, count(*) OVER w AS c, {_means} FROM ({carriers.SQL['ev_hour']}) WINDOW w AS (ORDER BY idx ROWS BETWEEN CURRENT ROW AND 23 FOLLOWING)) WHERE c = 24")
def _grammar_words(spark, d):
    return A.grammar_words(carriers.ev_hour(spark, d))


_ACC = f"WITH x AS (SELECT series_id, idx, truth, value, {_MA} AS ma FROM ({_MIX.replace('kind, dirty, truth, value', 'idx, truth, value')})), m AS (SELECT series_id, 'moving_average' AS method, sqrt(avg(pow(truth - value, 2))) AS d, sqrt(avg(pow(truth - ma, 2))) AS c FROM x GROUP BY 1 UNION ALL SELECT series_id, 'none', sqrt(avg(pow(truth - value, 2))), sqrt(avg(pow(truth - value, 2))) FROM x GROUP BY 1)"
_ACC_ROWS = f"{_ACC}, a AS (SELECT series_id, method, d, c, (d - c) / nullif(d - min(c) OVER (PARTITION BY series_id), 0) AS accuracy FROM m)"


def simple_results(spark, d) -> DataFrame:
    x = A.moving_average(all_sets(spark, d))
    by = x.groupBy("series_id").agg(A.rmse("truth", "value").alias("rmse_dirty"), A.rmse("truth", "value_clean").alias("ma"))
    methods = F.array(F.struct(F.lit("moving_average").alias("method"), F.col("ma").alias("rmse_cleaned")), F.struct(F.lit("none").alias("method"), F.col("rmse_dirty").alias("rmse_cleaned")))
    return A.accuracy(by.select("series_id", "rmse_dirty", F.inline(methods)))


@query("accuracy_by_method", f"{_ACC_ROWS} SELECT series_id, method, round(accuracy, 6) + 0.0 AS accuracy FROM a")
def _accuracy_by_method(spark, d):
    return simple_results(spark, d).select("series_id", "method", (F.round("accuracy", 6) + 0.0).alias("accuracy"))


@query("rollup_accuracy", f"{_ACC_ROWS} SELECT coalesce(method, 'all') AS method, coalesce(series_id, 'all') AS dataset, round(avg(accuracy), 6) + 0.0 AS accuracy, round(avg(c), 6) AS rmse FROM a GROUP BY ROLLUP (method, series_id)")
def _rollup_accuracy(spark, d):
    r = simple_results(spark, d).withColumnRenamed("series_id", "dataset").rollup("method", "dataset").agg((F.round(F.avg("accuracy"), 6) + 0.0).alias("accuracy"), F.round(F.avg("rmse_cleaned"), 6).alias("rmse"))
    return r.select(F.coalesce("method", F.lit("all")).alias("method"), F.coalesce("dataset", F.lit("all")).alias("dataset"), "accuracy", "rmse")


@query("pivot_accuracy", f"{_ACC_ROWS} SELECT series_id, max(round(accuracy, 6) + 0.0) FILTER (method = 'moving_average') AS moving_average, max(round(accuracy, 6) + 0.0) FILTER (method = 'none') AS \"none\" FROM a GROUP BY 1")
def _pivot_accuracy(spark, d):
    return simple_results(spark, d).groupBy("series_id").pivot("method", ["moving_average", "none"]).agg(F.max(F.round("accuracy", 6) + 0.0))


# ---------------------------------------------------------------- reconstruction from given changes
_GIVEN = f"SELECT series_id, idx, value, sym, CASE WHEN idx % 10 = 0 THEN 0 ELSE sym END AS sym_clean FROM ({duck_sym('ev_hour', 5)})"


def given_changes(spark, d) -> DataFrame:
    s = spark_sym(spark, d, "ev_hour", 5).withColumn("sym_clean", F.when(F.col("idx") % 10 == 0, F.lit(0).cast("long")).otherwise(F.col("sym")))
    return s.withColumn("changed", F.col("sym") != F.col("sym_clean")).drop("ts")


@query("centroid_reconstruct", f"SELECT g.series_id, idx, sym <> sym_clean AS changed, round(CASE WHEN sym = sym_clean THEN value ELSE lo + (sym_clean + 0.5) * ((hi - lo) / 5) END, 6) AS value_clean FROM ({_GIVEN}) g JOIN (SELECT series_id, min(value) AS lo, max(value) AS hi FROM ({carriers.SQL['ev_hour']}) GROUP BY 1) b ON g.series_id = b.series_id")
def _centroid_reconstruct(spark, d):
    g, books = given_changes(spark, d), A.uniform_codebook(carriers.ev_hour(spark, d), 5)
    value = F.when(F.col("changed"), F.get("centroids", F.col("sym_clean").cast("int"))).otherwise(F.col("value"))
    return g.join(books.select("series_id", "centroids"), "series_id").select("series_id", "idx", "changed", F.round(value, 6).alias("value_clean"))


_LR = f"""WITH g AS (SELECT *, sym <> sym_clean AS changed, lag(value) OVER w AS prev, lag(sym_clean) OVER w AS prev_sym, lag(sym <> sym_clean) OVER w AS prev_changed FROM ({_GIVEN}) WINDOW w AS (PARTITION BY series_id ORDER BY idx)),
 f AS (SELECT series_id, prev_sym, sym_clean, regr_slope(value, prev) AS a, regr_intercept(value, prev) AS b, count(*) AS n FROM g WHERE NOT changed AND NOT prev_changed GROUP BY 1, 2, 3), e AS (SELECT min(value) AS lo, max(value) AS hi FROM ({carriers.SQL['ev_hour']})),
 x AS (SELECT g.*, lo, hi, CASE WHEN NOT prev_changed AND n >= 2 AND a IS NOT NULL AND NOT isnan(a) THEN least(greatest(b + a * prev, lo + g.sym_clean * ((hi - lo) / 5)), CASE WHEN g.sym_clean = 4 THEN hi ELSE lo + (g.sym_clean + 1) * ((hi - lo) / 5) END) END AS fit FROM g LEFT JOIN f ON f.series_id = g.series_id AND f.prev_sym = g.prev_sym AND f.sym_clean = g.sym_clean, e)
 SELECT series_id, idx, CASE WHEN NOT changed THEN 'keep' WHEN fit IS NOT NULL THEN 'lr' ELSE 'centroid' END AS how, round(CASE WHEN NOT changed THEN value ELSE coalesce(fit, lo + (sym_clean + 0.5) * ((hi - lo) / 5)) END, 6) AS value_clean FROM x"""


@query("lr_reconstruct_k1", _LR)
def _lr_reconstruct_k1(spark, d):
    return A.reconstruct_k1(given_changes(spark, d), A.uniform_codebook(carriers.ev_hour(spark, d), 5), 5).select("series_id", "idx", "how", F.round("value_clean", 6).alias("value_clean"))


# ---------------------------------------------------------------- homomorphic distances
_PAT = f"SELECT DISTINCT code_3 AS p FROM ({duck_codes(duck_sym('ev_hour', 5), 2, 5)}) WHERE code_3 IS NOT NULL"
_Z = "list_transform(v, lambda x: CASE WHEN list_stddev_pop(v) > 1e-12 THEN (x - list_avg(v)) / list_stddev_pop(v) ELSE 0 END)"


@query("pattern_distances", f"WITH p AS (SELECT p, {_Z} AS z FROM (SELECT p, [CAST(floor(p / 25) AS DOUBLE), CAST(floor(p / 5) % 5 AS DOUBLE), CAST(p % 5 AS DOUBLE)] AS v FROM ({_PAT}))) SELECT a.p AS p, b.p AS q, round(list_distance(a.z, b.z) / sqrt(3), 6) + 0.0 AS distance FROM p a JOIN p b ON a.p < b.p")
def _pattern_distances(spark, d):
    """Distances of the shapes of all observed patterns (at most r^3 of them)."""
    p = A.with_codes(spark_sym(spark, d, "ev_hour", 5), 2, 5).where("code_3 is not null").select(F.col("code_3").alias("p")).distinct()
    v = F.array(F.floor(F.col("p") / 25).cast("double"), (F.floor(F.col("p") / 5) % 5).cast("double"), (F.col("p") % 5).cast("double"))
    mean = F.aggregate("v", F.lit(0.0), lambda a, x: a + x) / 3
    sd = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + (x - F.col("mu")) * (x - F.col("mu"))) / 3)
    z = p.withColumn("v", v).withColumn("mu", mean).withColumn("sd", sd).withColumn("z", F.transform("v", lambda x: F.when(F.col("sd") > 1e-12, (x - F.col("mu")) / F.col("sd")).otherwise(0.0)))
    a, b = z.select("p", "z"), z.select(F.col("p").alias("q"), F.col("z").alias("y"))
    dist = F.sqrt(F.aggregate(F.zip_with("z", "y", lambda s, t: (s - t) * (s - t)), F.lit(0.0), lambda s, x: s + x) / 3)
    return a.join(b, F.col("p") < F.col("q")).select("p", "q", (F.round(dist, 6) + 0.0).alias("distance"))


# ---------------------------------------------------------------- surrounding operators
@query("asof_fill", "WITH g AS (SELECT unnest(generate_series(TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-30 23:00:00', INTERVAL 1 HOUR)) AS ts) SELECT CAST(g.ts AS VARCHAR) AS ts, e.event_id FROM g ASOF LEFT JOIN events e ON g.ts >= e.ts")
def _asof_fill(spark, d):
    """Last event at or before each hour of a fixed grid: union of both sides, then the last value carried forward; windows run
    by day, with each day's carry joined in, so none spans the series."""
    ev = carriers.table(spark, d, "events").select(F.col("ts").cast("timestamp").alias("ts"), "event_id")
    hours = spark.sql("SELECT explode(sequence(TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-30 23:00:00', INTERVAL 1 HOUR)) AS ts")
    both = ev.select("ts", "event_id", F.lit(0).alias("side")).union(hours.select("ts", F.lit(None).cast("long"), F.lit(1))).withColumn("day", F.to_date("ts"))
    last = ev.groupBy(F.to_date("ts").alias("day")).agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("last"))
    days = both.select("day").distinct().join(last, "day", "left").withColumn("carry", F.last("last", True).over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)))  # a row a day
    w = Window.partitionBy("day").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    filled = both.withColumn("seen", F.last("event_id", True).over(w)).where("side = 1").join(days.select("day", "carry"), "day")
    return filled.select(F.date_format("ts", "yyyy-MM-dd HH:mm:ss").alias("ts"), F.coalesce("seen", "carry").alias("event_id"))


_FLAGS = f"SELECT idx, abs(value - {_MA}) > 8 AS a, abs(value - lag(value) OVER (PARTITION BY series_id ORDER BY idx)) > 20 AS b FROM ({_PE})"


@query("setops_changes", f"WITH f AS ({_FLAGS}) SELECT 'both' AS part, count(*) FILTER (a AND b) AS n FROM f UNION ALL SELECT 'only_average', count(*) FILTER (a AND NOT coalesce(b, false)) FROM f UNION ALL SELECT 'only_speed', count(*) FILTER (b AND NOT a) FROM f UNION ALL SELECT 'either', count(*) FILTER (a OR b) FROM f")
def _setops_changes(spark, d):
    p = planted.injected(spark, d, "p_energy")
    a = A.moving_average(p).where(F.abs(F.col("value") - F.col("value_clean")) > 8).select("idx")
    b = p.withColumn("v", F.col("value") - F.lag("value").over(A.by_idx())).where(F.abs("v") > 20).select("idx")
    count = lambda df, part: df.agg(F.lit(part).alias("part"), F.count("*").alias("n"))
    return count(a.intersect(b), "both").union(count(a.exceptAll(b), "only_average")).union(count(b.exceptAll(a), "only_speed")).union(count(a.union(b).distinct(), "either"))


@query("session_activity", "WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM s) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, k, count(*) AS n FROM g GROUP BY 1, 2) GROUP BY 1")
def _session_activity(spark, d):
    ev = carriers.table(spark, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    s = ev.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return s.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@query("props_histogram", "SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1, 2")
def _props_histogram(spark, d):
    return carriers.table(spark, d, "events").groupBy("event_type", F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("dirty_intervals", f"WITH p AS (SELECT * FROM ({_PE})), b AS (SELECT CAST(floor((idx - 1) / 3) AS BIGINT) AS slot, min(idx) AS lo, max(idx) AS hi FROM p WHERE dirty GROUP BY 1) SELECT slot, lo, hi, round(sum(p.value - p.truth), 4) + 0.0 AS offset_sum FROM b JOIN p ON p.idx BETWEEN lo AND hi GROUP BY 1, 2, 3")
def _dirty_intervals(spark, d):
    """Range join of points with the intervals of dirty slots, made an equi-join by the slot."""
    p = planted.injected(spark, d, "p_energy").withColumn("slot", F.floor((F.col("idx") - 1) / 3).cast("long"))
    b = p.where("dirty").groupBy("slot").agg(F.min("idx").alias("lo"), F.max("idx").alias("hi"))
    return p.join(b, "slot").where(F.col("idx").between(F.col("lo"), F.col("hi"))).groupBy("slot", "lo", "hi").agg((F.round(F.sum(F.col("value") - F.col("truth")), 4) + 0.0).alias("offset_sum"))


# ---------------------------------------------------------------- cleaners and workloads without an oracle
for _m, _cfg in C.CLEANERS.items():
    query(f"clean_{_m}")(lambda spark, d, c=_cfg: C.clean(planted.injected(spark, d, "p_energy"), c))
query("clean_greedy_ev_user")(lambda spark, d: C.clean(carriers.ev_user(spark, d), C.CleanerConfig.greedy(r=4)))
for _c in ("ev_type", "ev_user"):
    for _m, _cfg in C.CLEANERS.items():
        if f"clean_{_m}_{_c}" not in QUERIES:
            query(f"clean_{_m}_{_c}")(lambda spark, d, c=_c, cfg=_cfg: C.clean(carriers.ALL[c](spark, d), cfg))
query("clean_greedy_wide")(lambda spark, d: C.clean(planted.injected(spark, d, "p_kpi_b", rate=0.05), C.CleanerConfig(optimizer="wide", r=3)))
for _m in C.baselines.METHODS:
    query(f"baseline_{_m}")(lambda spark, d, m=_m: C.run_method(planted.injected(spark, d, "p_energy"), m))
    for _c in ("ev_type", "ev_user"):
        query(f"baseline_{_m}_{_c}")(lambda spark, d, m=_m, c=_c: C.run_method(carriers.ALL[c](spark, d), m))
query("baseline_discard")(lambda spark, d: C.discard(planted.injected(spark, d, "p_energy")))
query("growth_rate_curve")(lambda spark, d: C.budget_curve(planted.injected(spark, d, "p_energy"), C.CleanerConfig(optimizer="global", r=6, max_rate=0.3)))


def duck_global_curve(sym: str, n: int, r: int, most: int) -> str:
    """The exact optimiser for k = 2 as one subquery a position: greatest likelihood by cost and last two symbols."""
    dense = lambda j: ", ".join(f"range({r}) t{i}(s{i})" for i in range(j))
    ctes = [f"x AS ({sym})", f"g AS ({duck_grams('SELECT * FROM x', 2, r)})", "n0 AS (SELECT count(*) AS n FROM x)"]
    below = lambda j: f"coalesce((SELECT cnt FROM g WHERE ord = {j} AND code = {' + '.join(f's{i} * {r ** (j - 1 - i)}' for i in range(j))}), 0)"
    ctes.append(f"q1 AS (SELECT s0, ln(({below(1)} + 1) / (n + {r})) AS l FROM {dense(1)}, n0)")
    for j in (2, 3):
        ctes.append(f"q{j} AS (SELECT {', '.join(f's{i}' for i in range(j))}, ln(({below(j)} + 1) / ({below(j - 1)} + {r})) AS l FROM {dense(j)})")
    ctes.append("d2 AS MATERIALIZED (SELECT a.s0 AS a, b.s1 AS b, CAST(a.s0 <> (SELECT sym FROM x WHERE idx = 1) AS INT) + CAST(b.s1 <> (SELECT sym FROM x WHERE idx = 2) AS INT) AS c, a.l + b.l AS l FROM q1 a JOIN q2 b ON a.s0 = b.s0)")
    for i in range(3, n + 1):
        ctes.append(f"d{i} AS MATERIALIZED (SELECT b AS a, s2 AS b, c + CAST(s2 <> (SELECT sym FROM x WHERE idx = {i}) AS INT) AS c, max(d.l + q.l) AS l FROM d{i - 1} d JOIN q3 q ON s0 = a AND s1 = b GROUP BY 1, 2, 3)")
    return f"WITH {', '.join(ctes)} SELECT c, max(l) OVER (ORDER BY c) AS lik FROM (SELECT c, max(l) AS l FROM d{n} GROUP BY 1) WHERE c <= {most}"


_PP = planted.injected_duckdb("p_passenger")
_PP3 = f"SELECT p.series_id, CAST(idx AS BIGINT) AS idx, CAST(len(list_filter(range(1, 3), lambda i: value >= lo + i * ((hi - lo) / 3))) AS BIGINT) AS sym FROM ({_PP}) p, (SELECT min(value) AS lo, max(value) AS hi FROM ({_PP}))"


@query("global_curve", f"SELECT 'p_passenger' AS series_id, CAST(c AS BIGINT) AS c, round(lik, 6) AS lik FROM ({duck_global_curve(_PP3, 144, 3, 72)})")
def _global_curve(spark, d):
    """Greatest likelihood by budget of the shortest planted set, r = 3, k = 2."""
    cfg = C.CleanerConfig(symbolizer="uniform", r=3, k=2, optimizer="global")
    return C.budget_curve(planted.injected(spark, d, "p_passenger"), cfg).select("series_id", "c", F.round("lik", 6).alias("lik"))


_SMOOTH = f"""WITH RECURSIVE p AS ({_PP}), m AS (SELECT avg(value) AS level FROM p WHERE idx <= 12),
 s AS (SELECT 12 AS idx, level, 0.0::DOUBLE AS trend, (SELECT list(value - m.level ORDER BY idx) FROM p WHERE idx <= 12) AS season, NULL::DOUBLE AS f FROM m
  UNION ALL SELECT s.idx + 1, 0.3::DOUBLE * (value - season[s.idx % 12 + 1]) + 0.7::DOUBLE * (level + trend), 0.05::DOUBLE * (0.3::DOUBLE * (value - season[s.idx % 12 + 1]) + 0.7::DOUBLE * (level + trend) - level) + 0.95::DOUBLE * trend,
   list_transform(season, lambda v, j: CASE WHEN j = s.idx % 12 + 1 THEN 0.2::DOUBLE * (value - (0.3::DOUBLE * (value - season[s.idx % 12 + 1]) + 0.7::DOUBLE * (level + trend))) + 0.8::DOUBLE * v ELSE v END), level + trend + season[s.idx % 12 + 1]
  FROM s JOIN p ON p.idx = s.idx + 1)
 SELECT 'p_passenger' AS series_id, CAST(p.idx AS BIGINT) AS idx, round(coalesce(f, value), 6) AS forecast FROM p LEFT JOIN s ON s.idx = p.idx"""


@query("triple_es_forecast", _SMOOTH)
def _triple_es_forecast(spark, d):
    """One-step forecasts of triple smoothing on the shortest planted set."""
    import pandas as pd

    def run(pdf):
        pdf = pdf.sort_values("idx")
        return pd.DataFrame({"series_id": pdf["series_id"], "idx": pdf["idx"], "forecast": C.baselines.triple_es_forecast(pdf["value"].to_numpy(float))})

    out = planted.injected(spark, d, "p_passenger").groupBy("series_id").applyInPandas(run, "series_id string, idx bigint, forecast double")
    return out.withColumn("forecast", F.round("forecast", 6))


@query("clean_giant_ev_all")
def _clean_giant(spark, d):
    from mendline.operators import chunked

    return chunked.clean_giant(carriers.ev_all(spark, d), r=6, k=2, chunk=1024)


@query("stream_hourly_avg", "SELECT CAST(date_trunc('hour', ts) AS VARCHAR) AS ts, round(avg(value), 6) AS value, count(*) AS n FROM events WHERE ts < (SELECT date_trunc('hour', max(ts) - INTERVAL 1 HOUR) FROM events) GROUP BY 1")
def _stream_hourly(spark, d):
    """events as a file stream: hours that the watermark has closed."""
    from mendline.functions.scratch import shared_path
    from mendline.streaming import online

    schema = carriers.table(spark, d, "events").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    done = online.run_available(online.hourly_average(source), shared_path(spark, "stream"), "hours")
    return done.select(F.date_format("ts", "yyyy-MM-dd HH:mm:ss").alias("ts"), F.round("value", 6).alias("value"), "n")


def _event_stream(spark, d):
    schema = carriers.table(spark, d, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)


@query("stream_sliding_avg", "SELECT strftime(t0, '%Y-%m-%d %H:%M:%S') AS ts, round(avg(value), 6) AS value, count(*) AS n FROM (SELECT value, time_bucket(INTERVAL 30 MINUTE, ts) - i * INTERVAL 30 MINUTE AS t0 FROM events, range(4) t(i)) WHERE t0 + INTERVAL 2 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY t0")
def _stream_sliding(spark, d):
    """events as a file stream: overlapping windows that the watermark has closed."""
    from mendline.functions.scratch import shared_path
    from mendline.streaming import online

    done = online.run_available(online.sliding_average(_event_stream(spark, d)), shared_path(spark, "stream"), "sliding")
    return done.select(F.date_format("ts", "yyyy-MM-dd HH:mm:ss").alias("ts"), F.round("value", 6).alias("value"), "n")


@query("stream_without_repeats", "SELECT event_id, count(*) AS n FROM (SELECT DISTINCT event_id FROM events) GROUP BY 1")
def _stream_dedup(spark, d):
    """events sent twice as a file stream; each event comes out once."""
    from mendline.functions.scratch import materialize, shared_path
    from mendline.streaming import online

    events = carriers.table(spark, d, "events").select("event_id", "ts")
    twice = materialize(events.unionByName(events), "stream-events")
    source = spark.readStream.schema(twice.schema).parquet(twice.scratch_path)
    done = online.run_available(online.without_repeats(source, ["event_id"]), shared_path(spark, "stream"), "once")
    return done.groupBy("event_id").agg(F.count("*").alias("n"))


@query("stream_static_join", f"SELECT series_id, sym, count(*) AS n FROM ({duck_sym('ev_type', 6)}) GROUP BY 1, 2")
def _stream_static(spark, d):
    """ev_type as a file stream, coded by a join with the static codebook."""
    from mendline.functions.scratch import materialize, shared_path
    from mendline.streaming import online

    points = carriers.ev_type(spark, d).select("series_id", "idx", "value")
    table, book = materialize(points, "stream-points"), A.uniform_codebook(points, 6)
    source = spark.readStream.schema(table.schema).parquet(table.scratch_path)
    done = online.run_available(online.coded_stream(source, book).select("series_id", "idx", "sym"), shared_path(spark, "stream"), "coded")
    return done.groupBy("series_id", "sym").agg(F.count("*").alias("n"))


@query("sampled_series", f"SELECT series_id, idx, round(value, 4) + 0.0 AS value FROM ({carriers.SQL['ev_user']}) WHERE CAST('0x' || substr(md5('7:' || series_id), 1, 8) AS BIGINT) < CAST(floor(0.1::DOUBLE * 4294967296) AS BIGINT)")
def _sampled_series(spark, d):
    """A tenth of the users' series, whole."""
    from mendline.sources import files

    return files.sample_series(carriers.ev_user(spark, d), 0.1, 7).select("series_id", "idx", (F.round("value", 4) + 0.0).alias("value"))


@query("lateral_extremes", f"SELECT series_id, what, v FROM (SELECT series_id, min(value) AS lo, max(value) AS hi FROM ({carriers.SQL['ev_type']}) GROUP BY 1), LATERAL (SELECT unnest(['lo', 'hi']) AS what, unnest([round(lo, 4), round(hi, 4)]) AS v)")
def _lateral_extremes(spark, d):
    """Both ends of each series by a lateral join with a table function."""
    ends = carriers.ev_type(spark, d).groupBy("series_id").agg(F.round(F.min("value"), 4).alias("lo"), F.round(F.max("value"), 4).alias("hi"))
    both = spark.tvf.stack(F.lit(2), F.lit("lo"), F.col("lo").outer(), F.lit("hi"), F.col("hi").outer()).toDF("what", "v")
    return ends.lateralJoin(both).select("series_id", "what", "v")


@query("stream_repair")
def _stream_repair(spark, d):
    """ev_type as a file stream with a closing row for each series, repaired against the statistics of the whole table."""
    from mendline.functions.scratch import materialize
    from mendline.streaming import online

    points = carriers.ev_type(spark, d).select("series_id", "idx", "value")
    frozen = online.frozen_model(points, 6, 2)
    if frozen is None:
        return spark.createDataFrame([], online.OUTPUT)
    closing = points.groupBy("series_id").agg((F.max("idx") + 1).alias("idx"), F.lit(None).cast("double").alias("value"))
    table = materialize(points.union(closing), "stream-points")
    source = spark.readStream.schema(table.schema).parquet(table.scratch_path)
    return online.run_available(online.repair_stream(source, frozen), table.scratch_path + "-out", "repair")


_OMEGA = "CASE WHEN c > 0 THEN ln((5 * pow(1 - c / n::DOUBLE, 3) + 1) / (5 * pow(1 - c / n::DOUBLE, 2) * (c / n::DOUBLE) / ({r} - 1) + 1)) ELSE 0 END"


def duck_stop(r: int) -> str:
    """Budget of the curve that first-round gains give in falling order, each point changed once."""
    curve = f"SELECT series_id, 0 AS c, 0.0::DOUBLE AS lik, count(*) AS n FROM g GROUP BY 1 UNION ALL SELECT series_id, row_number() OVER w, sum(gain) OVER (w ROWS UNBOUNDED PRECEDING), count(*) OVER (PARTITION BY series_id) FROM g WINDOW w AS (PARTITION BY series_id ORDER BY gain DESC, idx)"
    sided = f"SELECT series_id, c, sum({_OMEGA.format(r=r)}) OVER (PARTITION BY series_id ORDER BY c ROWS BETWEEN 1 PRECEDING AND CURRENT ROW) AS want, lik - lag(lik, 2) OVER (PARTITION BY series_id ORDER BY c) AS gain FROM ({curve})"
    return f"SELECT concat(series_id, '_r{r}') AS series_id, coalesce(min(c) FILTER (c >= 2 AND want > gain), max(c)) AS budget FROM (WITH g AS ({duck_gains(duck_sym('ev_hour', r), 2, r)}) {sided}) GROUP BY series_id"


@query("budget_stop", " UNION ALL ".join(duck_stop(r) for r in (4, 5, 6, 8)))
def _budget_stop(spark, d):
    """The stop rule on the hourly averages' curve of first-round gains, for some numbers of regions."""
    outs = []
    for r in (4, 5, 6, 8):
        g = A.candidate_gains(spark_sym(spark, d, "ev_hour", r), 2, r).select("series_id", "idx", (F.round("gain", 6) + 0.0).alias("gain"))
        one, falling = Window.partitionBy("series_id"), Window.partitionBy("series_id").orderBy(F.desc("gain"), "idx")
        steps = g.select("series_id", F.row_number().over(falling).cast("long").alias("c"), F.sum("gain").over(falling.rowsBetween(Window.unboundedPreceding, 0)).alias("lik"), F.count("*").over(one).alias("n"))
        start = g.groupBy("series_id").agg(F.lit(0).cast("long").alias("c"), F.lit(0.0).alias("lik"), F.count("*").alias("n"))
        outs.append(A.select_budget(start.unionByName(steps), F.col("n"), r, 2).select(F.concat("series_id", F.lit(f"_r{r}")).alias("series_id"), "budget"))
    return reduce(DataFrame.union, outs)


@query("detected_by_average", f"WITH x AS (SELECT series_id, dirty, abs(value - {_MA}) > 8 AS changed FROM ({_PE})) SELECT series_id, round(count(*) FILTER (changed AND dirty) / count(*) FILTER (changed)::DOUBLE, 6) AS precision, round(count(*) FILTER (changed AND dirty) / count(*) FILTER (dirty)::DOUBLE, 6) AS recall FROM x GROUP BY 1")
def _detected_by_average(spark, d):
    """Detection measures of the plainest detector, as a check of the measures."""
    x = A.moving_average(planted.injected(spark, d, "p_energy")).withColumn("changed", F.abs(F.col("value") - F.col("value_clean")) > 8)
    return A.detection_scores(x).select("series_id", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))
