"""The experiment workloads over planted sets: every (series, method) or (series, setting) pair is a group of its own."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mendline.operators import baselines as B
from mendline.operators import cleaners as C
from mendline.operators import frames as A
from mendline.operators import kernels as K
from mendline.sources import carriers, planted

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
LENGTHS = (1000, 2000, 5000, 10000)
RATES = (0.05, 0.1, 0.15, 0.2, 0.25, 0.3)
PAPER_METHODS = ["ewma", "ar_linear", "ar_lstm", "speed_screen", "speed_likelihood", "reservoir_forecast", "model_forecast", "triple_es", "fft_reconstruct", "grammar_rules", "density_neighbors"]
#: The cleaners as the comparisons run them: r by the least Davies-Bouldin index of each series, among 2 to 8 (more regions make patterns
#: sparse, and cost the exact optimiser r^(k+1)).
COMPARED = {"global": C.CleanerConfig.global_(r_max=8), "greedy": C.CleanerConfig.greedy(r_max=8), "greedy_homo": C.CleanerConfig.greedy_homo()}


def query(name: str):
    def add(f):
        QUERIES[name] = f
        return f

    return add


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def variants(spark, d, name: str, lengths=(), rates=(), n: int = 5000, rate: float = 0.2) -> DataFrame:
    sets = [planted.injected(spark, d, name, x, rate, f"{name}_n{x}") for x in lengths] + [planted.injected(spark, d, name, n, x, f"{name}_rho{int(100 * x):02d}") for x in rates]
    return union(sets)


def compared(points: DataFrame) -> DataFrame:
    """Results with accuracy; the truth-given methods are marked by uses_truth."""
    return A.accuracy(C.compare(points, PAPER_METHODS, COMPARED))


query("w1_energy_by_length")(lambda spark, d: compared(variants(spark, d, "p_energy", lengths=LENGTHS)))
query("w2_energy_by_rate")(lambda spark, d: compared(variants(spark, d, "p_energy", rates=RATES)))
query("w3_drift_by_length")(lambda spark, d: compared(variants(spark, d, "p_energy_drift", lengths=LENGTHS)))
query("w4_drift_by_rate")(lambda spark, d: compared(variants(spark, d, "p_energy_drift", rates=RATES)))
FIXED = [s for s in planted.SETS if not s.startswith("p_energy")]


def fixed_sets(spark, d) -> DataFrame:
    return union([planted.injected(spark, d, s) for s in FIXED])


query("w5_fixed_sets")(lambda spark, d: compared(fixed_sets(spark, d)))


STUDY = [("p_energy", 1500, 0.2), ("p_energy_drift", 1500, 0.2), ("p_kpi_a", 1500, 0.02), ("p_kpi_b", 1000, 0.02)]


def study(spark, d) -> DataFrame:
    return union([planted.injected(spark, d, s, n, rate) for s, n, rate in STUDY])


def settings(points: DataFrame, configs: list[tuple[str, str, C.CleanerConfig]]) -> DataFrame:
    """RMSE of each (cleaner, setting) on each series, at the budget that the setting names."""
    table = {f"{cleaner}|{value}": cfg for cleaner, value, cfg in configs}

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("idx")
        x, t, key = pdf["value"].to_numpy(float), pdf["truth"].to_numpy(float), pdf["setting"].iloc[0]
        done = C.clean_series(x, table[key], t)
        cleaner, value = key.split("|")
        return pd.DataFrame([{"series_id": pdf["series_id"].iloc[0], "cleaner": cleaner, "setting": value, "r": done["r"], "budget": done["budget"], "rmse_dirty": C.rmse(x, t), "rmse_cleaned": C.rmse(done["value"], t)}])

    rows = points.select("series_id", "idx", "value", "truth", F.explode(F.array(*[F.lit(k) for k in table])).alias("setting"))
    return C.apart(rows, "series_id", "setting", times=4).groupBy("series_id", "setting").applyInPandas(run, "series_id string, cleaner string, setting string, r bigint, budget bigint, rmse_dirty double, rmse_cleaned double")


def best(cfg: C.CleanerConfig, **kw) -> C.CleanerConfig:
    return replace(cfg, budget="best_rmse", **kw)


@query("w6_kmeans_r")
def _w6(spark, d):
    """RMSE by number of k-means regions, beside the Davies-Bouldin index of that number."""
    rs = range(2, 16)
    rows = settings(study(spark, d), [(c, f"{r:02d}", best(COMPARED[c], r=r, max_rate=0.3)) for c in ("global", "greedy") for r in rs])

    def index(pdf: pd.DataFrame) -> pd.DataFrame:
        _, seen = K.choose_r(pdf.sort_values("idx")["value"].to_numpy(float), max(rs))
        return pd.DataFrame([{"series_id": pdf["series_id"].iloc[0], "setting": f"{r:02d}", "dbi": v} for r, v in seen])

    return rows.join(study(spark, d).groupBy("series_id").applyInPandas(index, "series_id string, setting string, dbi double"), ["series_id", "setting"])


@query("w7_uniform_r")
def _w7(spark, d):
    """RMSE by number of uniform regions, and whether it lies in the range that the speed suggests."""
    rows = settings(study(spark, d), [("greedy_homo", f"{r:02d}", best(COMPARED["greedy_homo"], r=r, max_rate=0.3)) for r in (4, 8, 12, 16, 20, 25, 30)])
    ranges = A.uniform_r_range(study(spark, d))
    return rows.join(ranges, "series_id").withColumn("suggested", F.col("r").between(F.col("r_loose"), F.col("r_strict")))


@query("w8_order_k")
def _w8(spark, d):
    return settings(study(spark, d), [(c, str(k), best(COMPARED[c], k=k, r=12 if c == "greedy_homo" else 4, max_rate=0.3)) for c in COMPARED for k in (1, 2, 3, 4, 5)])


@query("w9_eps")
def _w9(spark, d):
    points = union([study(spark, d), *[planted.injected(spark, d, s) for s in ("p_retail", "p_passenger")]])
    return settings(points, [("greedy_homo", f"{e:.2f}", best(COMPARED["greedy_homo"], eps=e, max_rate=0.3)) for e in (0.0, 0.01, 0.02, 0.04, 0.08, 0.16)])


@query("w10_auto_budget")
def _w10(spark, d):
    """(dirty - auto) / (dirty - best budget) in RMSE, for each cleaner and set."""
    points = union([fixed_sets(spark, d), *[variants(spark, d, s, LENGTHS, RATES) for s in ("p_energy", "p_energy_drift")]])
    rows = settings(points, [(c, b, replace(COMPARED[c], budget=b, max_rate=0.3)) for c in COMPARED for b in ("auto", "best_rmse")])
    wide = rows.groupBy("series_id", "cleaner").agg(F.max("rmse_dirty").alias("dirty"), F.max(F.when(F.col("setting") == "auto", F.col("rmse_cleaned"))).alias("auto"), F.min("rmse_cleaned").alias("best"))
    return wide.withColumn("accuracy", (F.col("dirty") - F.col("auto")) / F.nullif(F.col("dirty") - F.col("best"), F.lit(0.0)))


def worked(spark, d) -> DataFrame:
    """The worked example's job on a given table: the shortest planted set, over days of lineitem."""
    return planted.injected(spark, d, "p_passenger")


query("w12_golden_repair")(lambda spark, d: C.clean(worked(spark, d), C.CleanerConfig.global_(r=4)))
query("w12_golden_curve")(lambda spark, d: C.budget_curve(worked(spark, d), C.CleanerConfig.global_(r=4)))


@query("w13_motivating_errors")
def _w13(spark, d):
    """A spike, a pair and two small errors in an hourly series: what each method makes of each."""
    offsets = {317: -45.0, 328: 18.0, 329: 16.0, 333: -7.0, 338: 6.0}
    clean = planted.injected(spark, d, "p_energy", 1000, 0.0, "motivating")
    add = F.coalesce(F.element_at(F.create_map(*[x for k, v in offsets.items() for x in (F.lit(k).cast("long"), F.lit(v))]), F.col("idx")), F.lit(0.0))
    points = clean.withColumn("value", F.round(F.col("truth") + add, 4)).withColumn("dirty", add != 0)
    outs = []
    for m in COMPARED:
        outs.append(C.clean(points, COMPARED[m]).select(F.lit(m).alias("method"), "idx", "value_clean"))
    for m in ("speed_screen", "speed_likelihood", "density_neighbors", "ar_linear"):
        outs.append(C.run_method(points, m).select(F.lit(m).alias("method"), "idx", "value_clean"))
    return union(outs).join(points.where("idx between 300 and 340"), "idx").select("method", "idx", "truth", "value", "dirty", "value_clean", (F.abs(F.col("value_clean") - F.col("truth")) < F.abs(F.col("value") - F.col("truth"))).alias("better"))


@query("w14_homomorphic_sets")
def _w14(spark, d):
    """Distinct patterns and sets under growth, by eps and by search."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf.sort_values("idx")["truth"].to_numpy(float)
        cfg = COMPARED["greedy_homo"]
        y, _, centroids = C.symbolize(x, cfg)
        rows = []
        for eps in (0.01, 0.02, 0.08):
            for index in ("scan", "grid"):
                own, members, _ = K.homomorphic_sets(y, centroids, cfg.k, eps, index)
                rows.append({"series_id": pdf["series_id"].iloc[0], "eps": eps, "search": index, "patterns": len({c for m in members.values() for c in m}), "sets": len(own), "largest": max(map(len, members.values()))})
        return pd.DataFrame(rows)

    points = union([planted.injected(spark, d, s) for s in ("p_passenger", "p_retail", "p_product")])
    return points.groupBy("series_id").applyInPandas(run, "series_id string, eps double, search string, patterns bigint, sets bigint, largest bigint")


@query("w15_time_by_length")
def _w15(spark, d):
    return C.compare(variants(spark, d, "p_energy", lengths=LENGTHS), PAPER_METHODS, COMPARED).select("series_id", "method", "n", "seconds")


@query("w16_mass_cleaning")
def _w16(spark, d):
    """All users', suppliers' and vectors' series at once: points, changes and mean perplexity before, by carrier."""
    cfg = C.CleanerConfig.greedy(r=4)
    outs = [C.clean(carriers.ALL[c](spark, d), cfg).withColumn("carrier", F.lit(c)) for c in ("ev_user", "li_supp_month", "em_vec")]
    return union(outs).groupBy("carrier").agg(F.count("*").alias("n_points"), F.countDistinct("series_id").alias("n_series"), F.count_if("changed").alias("n_changed"), F.round(A.rmse("value", "value_clean"), 4).alias("moved"))


@query("detection_scores")
def _detection(spark, d):
    p = planted.injected(spark, d, "p_energy")
    outs = [C.clean(p, COMPARED[m]).join(p.select("idx", "dirty"), "idx").withColumn("series_id", F.lit(m)) for m in COMPARED]
    return A.detection_scores(union(outs))
