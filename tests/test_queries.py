"""Registered queries against their DuckDB oracles, streaming, chunked cleaning, SQL surface."""

import math

import duckdb
import pytest

import __spark_entry__
from mendline import registry
from mendline.operators import chunked
from mendline.sources import carriers, planted

CHOSEN = ["series_ev_all", "series_nation_month", "uniform_symbols", "gaussian_symbols", "davies_bouldin", "gram_counts_k2", "transition_logp_k2", "perplexity_ev_type", "candidate_gains_first_round", "expected_gain_grid", "lr_reconstruct_k1", "ewma", "ar1_flags", "injection_mix", "rmse_dirty", "asof_fill", "session_activity", "setops_changes", "stream_hourly_avg", "pattern_distances", "accuracy_by_method", "rollup_accuracy", "pivot_accuracy", "global_curve", "triple_es_forecast", "series_doc_sym", "gram_counts_text", "perplexity_doc_sym", "density_scores", "injection_mix", "stream_sliding_avg", "stream_without_repeats", "stream_static_join", "sampled_series", "lateral_extremes"]


def near(v):
    return None if v is None else (round(v, 5) + 0.0 if isinstance(v, float) and not math.isnan(v) else v)


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_oracle(spark, sf, name):
    df = registry.queries()[name](spark, sf)
    con = duckdb.connect()
    for t in ("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations").split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.sql(registry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    order = [want.columns.index(c) for c in cols]
    got = sorted(repr([near(r[c]) for c in cols]) for r in df.collect())
    assert got == sorted(repr([near(r[i]) for i in order]) for r in want.fetchall())


def test_entry_has_rows(spark):
    assert __spark_entry__.entry(spark).limit(1).count() == 1


def test_chunked_greedy_is_the_unchunked_one(spark, sf):
    points = planted.injected(spark, sf, "p_energy", 600)
    one = chunked.clean_giant(points, r=6, k=2, chunk=10_000, budget=30)
    cut = chunked.clean_giant(points, r=6, k=2, chunk=150, budget=30)
    key = lambda df: sorted((r.idx, r.sym_clean) for r in df.collect())
    assert key(one) == key(cut)


def test_plans_stay_in_the_jvm(spark, sf):
    from mendline.operators import frames

    points = carriers.ev_type(spark, sf)
    symbols = frames.apply_codebook(points, frames.uniform_codebook(points, 6))
    plan = frames.log_likelihood(symbols, 2, 6)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan


def test_sql_surface(spark, sf):
    from mendline.functions import sql

    sql.register(spark)
    row = spark.sql("SELECT expected_gain(1/16D, 2, 4) + expected_gain(2/16D, 2, 4) AS w, dirt_is_tolerable(0.4D, 2) AS t").first()
    assert row.w == pytest.approx(2.8676, abs=1e-4) and row.t
    planted.injected(spark, sf, "p_kpi_b", 200).createOrReplaceTempView("kpi")
    assert spark.sql("SELECT * FROM clean_series(TABLE(SELECT series_id, idx, value FROM kpi) PARTITION BY series_id ORDER BY idx)").count() == 200
