"""Series in text files, their sink, samples of series, and a source that makes planted series anywhere."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from mendline.functions.shipping import ship_package
from mendline.sources import carriers

RAW = "series_id string, ts timestamp, value double"


def _points(raw: DataFrame) -> DataFrame:
    tied = raw.withColumn("tie", F.col("value"))
    return carriers.indexed(tied, F.col("series_id"), F.col("ts"), F.col("value"), ["tie"])


def read_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """Points from files of series_id, ts, value; fields that can't be read are null, and rows without time or value are dropped."""
    return _points(ship_package(spark).read.schema(RAW).option("header", header).option("mode", "PERMISSIVE").csv(path))


def read_json(spark: SparkSession, path: str) -> DataFrame:
    """Points from files of one JSON object a line with series_id, ts and value."""
    return _points(ship_package(spark).read.schema(RAW).option("mode", "PERMISSIVE").json(path))


def bucket_of(buckets: int) -> Column:
    return F.pmod(F.xxhash64("series_id"), F.lit(buckets)).cast("int")


def write_series(points: DataFrame, path: str, buckets: int = 64) -> None:
    """Parquet in folders by a hash of the series, so that a reader of one series opens one folder. Tasks write as they are, without a
    shuffle; a long series is not gathered."""
    points.withColumn("bucket", bucket_of(buckets)).write.partitionBy("bucket").option("compression", "zstd").parquet(path)


def read_one(spark: SparkSession, path: str, series: str, buckets: int = 64) -> DataFrame:
    """One series of write_series(), from its folder only."""
    named = spark.range(1).select(F.lit(series).alias("series_id")).select(bucket_of(buckets)).first()[0]
    return spark.read.parquet(path).where((F.col("bucket") == named) & (F.col("series_id") == series)).drop("bucket")


def sample_series(points: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """Whole series, chosen by a hash of their name: the same ones in every run and in every table."""
    drawn = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("series_id"))), 1, 8), 16, 10).cast("long")
    return points.where(drawn < int(share * 2**32))


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    BATCH = 8192

    def __init__(self, options: dict):
        self.series, self.points = int(options.get("series", 10)), int(options.get("points", 1000))
        self.rate, self.seed = float(options.get("rate", 0.1)), int(options.get("seed", 0))
        self.parts = max(1, int(options.get("partitions", 8)))

    def partitions(self) -> list[_Part]:
        cuts = np.linspace(0, self.series, min(self.parts, max(self.series, 1)) + 1).astype(int).tolist()
        return [_Part(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, partition: _Part) -> Iterator[pa.RecordBatch]:
        for s in range(partition.first, partition.last):
            rng = np.random.default_rng([self.seed, s])
            phase, level = rng.uniform(0, 2 * np.pi), rng.uniform(20, 80)
            for lo in range(0, self.points, self.BATCH):
                i = np.arange(lo, min(lo + self.BATCH, self.points))
                truth = level + 15 * np.sin(phase + i * (2 * np.pi / 48)) + rng.normal(0, 1, len(i))
                dirty = rng.random(len(i)) < self.rate
                value = np.where(dirty, truth + rng.choice([-1, 1], len(i)) * rng.uniform(10, 30, len(i)), truth)
                yield pa.RecordBatch.from_arrays([pa.array([f"planted_{s}"] * len(i)), pa.array(i + 1), pa.array(value), pa.array(truth), pa.array(dirty)], ["series_id", "idx", "value", "truth", "dirty"])


class PlantedSeries(DataSource):
    """spark.read.format("planted_series") with options series, points, rate, seed, partitions: daily waves with noise, of which a share
    is dirty. A series depends on the seed and its number only, so any partitioning gives the same rows."""

    @classmethod
    def name(cls) -> str:
        return "planted_series"

    def schema(self) -> str:
        return "series_id string, idx bigint, value double, truth double, dirty boolean"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    ship_package(spark).dataSource.register(PlantedSeries)
