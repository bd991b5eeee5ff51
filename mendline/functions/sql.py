"""SQL surface: measures as SQL functions, cleaning as a table function."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from mendline.operators import cleaners as C


@udtf(returnType="idx bigint, value double, value_clean double, changed boolean")
class CleanSeries:
    """TABLE(points) PARTITION BY series_id ORDER BY idx -> repaired points, by the greedy cleaner."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["idx"], row["value"]))

    def terminate(self):
        x = np.array([v for _, v in self.rows], float)
        done = C.clean_series(x, C.CleanerConfig.greedy(r=4))
        for (i, v), c in zip(self.rows, done["value"].tolist()):
            yield i, v, c, bool(c != v)


def register(spark: SparkSession) -> None:
    """expected_gain, dirt_is_tolerable, rmse (of two arrays) and clean_series for SQL users."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION expected_gain(tau DOUBLE, k INT, r INT) RETURNS DOUBLE RETURN ln((5 * pow(1 - tau, k + 1) + 1) / (5 * pow(1 - tau, k) * tau / (r - 1) + 1))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dirt_is_tolerable(tau DOUBLE, r INT) RETURNS BOOLEAN RETURN tau < 1 - 1.0D / r")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rmse(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN sqrt(aggregate(zip_with(x, y, (a, b) -> pow(a - b, 2)), 0D, (s, e) -> s + e) / size(x))")
    spark.udtf.register("clean_series", CleanSeries)
