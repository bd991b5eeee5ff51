"""Queries that once made their data up read a given table."""

import numpy as np
import pytest
import test_queries
from pyspark.sql import functions as F

from mendline import registry
from mendline.operators import cleaners as C
from mendline.operators import frames as A
from mendline.operators import kernels as K
from mendline.sources import planted


@pytest.mark.parametrize("name,table", [("budget_stop", "events"), ("expected_gain_grid", "events"), ("pattern_survival", "events"), ("series_bench_sym", "benchmark"), ("w12_golden_curve", "lineitem"), ("w12_golden_repair", "lineitem")])
def test_query_reads_its_table(spark, sf, name, table):
    assert f"{table}.parquet" in " ".join(registry.queries()[name](spark, sf).inputFiles())


@pytest.mark.parametrize("name", ["budget_stop", "expected_gain_grid", "pattern_survival"])
def test_moved_query_equals_oracle(spark, sf, name):
    test_queries.test_query_equals_oracle(spark, sf, name)


def test_stop_rule_of_series_of_different_lengths(spark):
    curves = {n: -100 + a * np.log(1 + np.arange(61)) for n, a in ((100, 10), (200, 20), (400, 40))}
    rows = [(str(n), c, float(v), n) for n, curve in curves.items() for c, v in enumerate(curve)]
    got = A.select_budget(spark.createDataFrame(rows, "series_id string, c long, lik double, n long"), F.col("n"), 6, 2)
    assert {r.series_id: r.budget for r in got.collect()} == {str(n): K.select_budget(curve, n, 6, 2) for n, curve in curves.items()}


def test_worked_queries_are_the_exact_cleaner(spark, sf):
    points = planted.injected(spark, sf, "p_passenger").orderBy("idx").collect()
    done = C.clean_series(np.array([r.value for r in points]), C.CleanerConfig.global_(r=4))
    rows = registry.queries()["w12_golden_repair"](spark, sf).orderBy("idx").collect()
    assert [r.value_clean for r in rows] == done["value"].tolist() and len(rows) == 144
    curve = registry.queries()["w12_golden_curve"](spark, sf).orderBy("c").collect()
    assert len(curve) == 73 and [r.c for r in curve if r.auto] == [done["budget"]]
