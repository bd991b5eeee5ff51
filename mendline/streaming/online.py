"""Structured Streaming: watermarked averages, and online repair of series against a frozen model."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from mendline.operators import frames as A
from mendline.operators import kernels as K


def with_event_time(events: DataFrame, ts: str = "ts") -> DataFrame:
    """Watermarks refuse timestamps without a zone; the session's zone is taken."""
    return events.withColumn(ts, F.col(ts).cast("timestamp"))


def hourly_average(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Tumbling hours with a watermark; later rows are dropped."""
    hours = with_event_time(events).withWatermark("ts", late).groupBy(F.window("ts", "1 hour"))
    return hours.agg(F.avg("value").alias("value"), F.count("*").alias("n")).select(F.col("window.start").alias("ts"), "value", "n")


def sliding_average(events: DataFrame, width: str = "2 hours", slide: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Overlapping windows with a watermark; later rows are dropped."""
    windows = with_event_time(events).withWatermark("ts", late).groupBy(F.window("ts", width, slide))
    return windows.agg(F.avg("value").alias("value"), F.count("*").alias("n")).select(F.col("window.start").alias("ts"), "value", "n")


def without_repeats(events: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """The first row of each key; a key is remembered until the watermark passes its first row's time by `late`."""
    return with_event_time(events).withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def coded_stream(points: DataFrame, codebook: DataFrame) -> DataFrame:
    """A stream of points joined with a static codebook (one row a series), coded as the batch does; unknown series are left out."""
    return A.apply_codebook(points, codebook)


STATE = "idx array<bigint>, value array<double>, settled int"
OUTPUT = "series_id string, idx bigint, value double, value_clean double, changed boolean"


@dataclass(frozen=True)
class Frozen:
    """Statistics of a batch run, pooled over series of one kind: regions of equal width and log conditionals."""

    model: K.Markov
    breaks: np.ndarray
    centroids: np.ndarray


def frozen_model(points: DataFrame, r: int, k: int) -> Frozen | None:
    """Frozen statistics of points; None without any. At most r^(k+1) counts come to the driver."""
    lo, hi = points.agg(F.min("value"), F.max("value")).first()
    if lo is None:
        return None
    width = (hi - lo) / r
    breaks = lo + width * np.arange(1, r)
    sym = F.size(F.filter(F.lit(breaks.tolist()), lambda b: F.col("value") >= b)).cast("long")
    counted = A.gram_counts(points.withColumn("sym", sym), k, r).groupBy("ord", "code").agg(F.sum("cnt").alias("cnt")).collect()
    counts = [np.zeros(r**j, np.int64) for j in range(k + 2)]
    for row in counted:
        counts[row["ord"]][row["code"]] = row["cnt"]
    counts[0][0] = n = counts[1].sum()
    logp = [np.log((counts[j + 1] + 1) / (np.repeat(counts[j], r) + r)) for j in range(k + 1)]
    return Frozen(K.Markov(r, k, int(n), logp), breaks, lo + width * (np.arange(r) + 0.5))


def repair_stream(points: DataFrame, frozen: Frozen, threshold: float = 3.0) -> DataFrame:
    """Each point is held until k successors have come, and is changed if its best change gains more than `threshold` nats. A row with
    a null value closes its series: the points still held come out and the state goes; rows after it begin a series anew. Until
    then the last k points are held, as nothing tells that they are the last.

    The rows of a series must come in order of idx from one micro-batch to the next; within one they are sorted. State: at most 2k
    points of each open series."""
    model, k = frozen.model, frozen.model.k

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        idx, value, settled = state.get if state.exists else ([], [], 0)
        idx, value, out = list(idx), list(value), []

        def settle() -> None:
            """Decide on the first open point; the k before it stay as its successors' context."""
            nonlocal settled
            y = K.encode(np.array(value), frozen.breaks)
            gains = K.gains_at(y, model, np.array([settled]))[0]
            gains[y[settled]] = -np.inf
            best = int(gains.argmax())
            changed = bool(gains[best] > threshold)
            clean = float(frozen.centroids[best]) if changed else value[settled]
            out.append((key[0], idx[settled], value[settled], clean, changed))
            value[settled] = clean
            settled += 1
            if settled > k:
                del idx[0], value[0]
                settled = k

        fresh = pd.concat(list(batches)).sort_values("idx")
        for i, v in zip(fresh["idx"].tolist(), fresh["value"].tolist()):
            if v is None or v != v:
                while settled < len(value):
                    settle()
                idx, value, settled = [], [], 0
                continue
            idx.append(i)
            value.append(v)
            if len(value) - settled > k:
                settle()
        if idx:
            state.update((idx, value, settled))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=["series_id", "idx", "value", "value_clean", "changed"])

    return points.select("series_id", "idx", "value").groupBy("series_id").applyInPandasWithState(run, OUTPUT, STATE, "append", GroupStateTimeout.NoTimeout)


def run_available(stream: DataFrame, path: str, name: str) -> DataFrame:
    """Drain a stream into Parquet with a checkpoint beside it, and read the result."""
    q = stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{path}/{name}-log").trigger(availableNow=True).start(f"{path}/{name}")
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{path}/{name}")
