"""Text files, the partitioned sink, samples, the planted source, long averages, SQL measures."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from mendline.functions import sql
from mendline.operators import frames
from mendline.sources import carriers, files

LINES = ["series_id,ts,value", "a,2024-01-02 00:00:00,2.5", "a,2024-01-01 00:00:00,1.5", "b,2024-01-01 00:00:00,x", "b,,4", "c,2024-01-01 00:00:00,7"]


def test_text_files_give_points(spark, tmp_path):
    (tmp_path / "a.csv").write_text("\n".join(LINES))
    (tmp_path / "a.json").write_text('{"series_id": "a", "ts": "2024-01-02 00:00:00", "value": 2.5}\n{"series_id": "a", "ts": "2024-01-01 00:00:00", "value": 1.5}\nbroken\n{"series_id": "c", "ts": "2024-01-01 00:00:00", "value": 7}')
    want = [("a", 1, 1.5), ("a", 2, 2.5), ("c", 1, 7.0)]
    for got in (files.read_csv(spark, str(tmp_path / "a.csv")), files.read_json(spark, str(tmp_path / "a.json"))):
        assert sorted((r.series_id, r.idx, r.value) for r in got.collect()) == want


def test_sink_is_read_by_folder(spark, sf, tmp_path):
    points = carriers.ev_type(spark, sf)
    files.write_series(points, str(tmp_path / "out"), 8)
    name = points.first().series_id
    one = files.read_one(spark, str(tmp_path / "out"), name, 8)
    assert one.count() == points.where(F.col("series_id") == name).count() > 0
    assert "PartitionFilters: [isnotnull(bucket" in one._jdf.queryExecution().executedPlan().toString()


def test_planted_source_does_not_depend_on_partitions(spark):
    files.register(spark)
    read = lambda n: spark.read.format("planted_series").options(series=5, points=9000, rate=0.2, seed=3, partitions=n).load()
    one, many = (sorted(map(tuple, read(n).collect())) for n in (1, 4))
    assert one == many and len(one) == 45000
    assert 0.18 < np.mean([r[4] for r in one]) < 0.22 and all((r[2] == r[3]) != r[4] for r in one)


@pytest.mark.parametrize("alpha", [0.02, 0.5, 0.9, 1.0])
def test_long_average_equals_the_recursion(spark, alpha):
    x = np.random.default_rng(1).normal(0, 100, 3000)
    want = [x[0]]
    for v in x[1:]:
        want.append(alpha * v + (1 - alpha) * want[-1])
    points = spark.createDataFrame([("s", i + 1, float(v)) for i, v in enumerate(x)] + [("t", 1, 4.0)], "series_id string, idx bigint, value double")
    got = sorted((r.series_id, r.idx, r.value, r.value_clean) for r in frames.ewma(points, alpha).collect())
    assert got[-1] == ("t", 1, 4.0, 4.0) and [g[1] for g in got[:-1]] == list(range(1, 3001))
    np.testing.assert_allclose([g[3] for g in got[:-1]], want, rtol=1e-9, atol=1e-9)


def test_sql_rmse(spark):
    sql.register(spark)
    assert spark.sql("SELECT rmse(array(1D, 2D), array(1D, 4D)) AS r").first().r == pytest.approx(2**0.5)
