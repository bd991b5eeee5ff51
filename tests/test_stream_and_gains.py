"""Online repair against a pass over whole series; first-round gains of all points against enumeration."""

import numpy as np
import pytest

from mendline import registry
from mendline.operators import frames as A
from mendline.operators import kernels as K
from mendline.sources import carriers
from mendline.streaming import online


def one_pass(x, frozen, threshold):
    """Points decided in order by whole likelihoods, earlier decisions standing."""
    x, flags = list(x), []
    for i in range(len(x)):
        y = K.encode(np.array(x), frozen.breaks)
        base, gains = frozen.model.log_likelihood(y), []
        for s in range(frozen.model.r):
            z = y.copy()
            z[i] = s
            gains.append(-np.inf if s == y[i] else frozen.model.log_likelihood(z) - base)
        best = int(np.argmax(np.round(gains, 9)))
        flags.append(gains[best] > threshold)
        if flags[-1]:
            x[i] = float(frozen.centroids[best])
    return x, flags


@pytest.mark.parametrize("k", [1, 2])
def test_stream_repair_is_the_batch_pass(spark, tmp_path, k):
    rng = np.random.default_rng(5)
    series = {"a": np.tile([0.0, 1, 2, 1], 30), "b": np.tile([2.0, 2, 0], 20), "short": np.array([1.0]), "two": np.array([0.0, 9.0])}
    for x in series.values():
        x[rng.random(len(x)) < 0.1] = 9.0
    rows = [(s, i + 1, float(v)) for s, x in series.items() for i, v in enumerate(x)]
    frozen = online.frozen_model(spark.createDataFrame(rows, "series_id string, idx long, value double"), 4, k)
    rows += [(s, len(x) + 1, None) for s, x in series.items()]
    for lo, hi in ((0, 2), (2, 41), (41, 42), (42, 999)):  # four micro-batches, in order of the files' times
        some = [r for r in rows if lo < r[1] <= hi]
        spark.createDataFrame(some, "series_id string, idx long, value double").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    source = spark.readStream.schema("series_id string, idx long, value double").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    got = {(r.series_id, r.idx): r for r in online.run_available(online.repair_stream(source, frozen, 1.0), str(tmp_path), "out").collect()}
    assert len(got) == sum(map(len, series.values()))
    changes = 0
    for s, x in series.items():
        clean, flags = one_pass(x, frozen, 1.0)
        assert [got[s, i + 1].value for i in range(len(x))] == x.tolist()
        assert [got[s, i + 1].changed for i in range(len(x))] == flags
        assert [got[s, i + 1].value_clean for i in range(len(x))] == clean
        changes += sum(flags)
    assert changes > 3


def test_open_series_holds_its_last_points(spark, tmp_path):
    rows = [("a", i + 1, float(i % 3)) for i in range(20)]
    points = spark.createDataFrame(rows, "series_id string, idx long, value double")
    points.write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema(points.schema).parquet(f"{tmp_path}/in")
    out = online.run_available(online.repair_stream(source, online.frozen_model(points, 3, 2)), str(tmp_path), "out")
    assert sorted(r.idx for r in out.collect()) == list(range(1, 19))
    assert online.frozen_model(points.limit(0), 3, 2) is None


def test_stream_repair_query_gives_every_point(spark, sf):
    out = registry.queries()["stream_repair"](spark, sf)
    want = carriers.ev_type(spark, sf).select("series_id", "idx", "value")
    assert out.count() == want.count() and out.select("series_id", "idx", "value").exceptAll(want).isEmpty()


@pytest.mark.parametrize("k", [1, 2])
def test_first_round_gains_of_all_points(spark, k):
    rng = np.random.default_rng(3)
    series = {"a": rng.integers(0, 3, 40), "b": np.tile([0, 1, 2], 8), "one": np.array([2]), "two": np.array([1, 0])}
    rows = [(s, i + 1, int(v)) for s, y in series.items() for i, v in enumerate(y)]
    got = {(r.series_id, r.idx): r for r in A.candidate_gains(spark.createDataFrame(rows, "series_id string, idx long, sym long"), k, 3).collect()}
    assert len(got) == len(rows)
    for s, y in series.items():
        m = K.markov(y.astype(np.int64), 3, k)
        for i in range(len(y)):
            gains = {}
            for to in set(range(3)) - {int(y[i])}:
                z = y.astype(np.int64).copy()
                z[i] = to
                gains[to] = m.log_likelihood(z) - m.log_likelihood(y.astype(np.int64))
            row = got[s, i + 1]
            assert row.sym_from == y[i] and row.gain == pytest.approx(max(gains.values()), abs=1e-6) and gains[row.sym_to] == pytest.approx(row.gain, abs=1e-6)
