"""Shared helpers of the training-data operators: scratch tables, bounded Arrow slices, word splitting."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from mendline.functions.scratch import discard, materialize
from mendline.functions.shipping import ship_package

__all__ = ["byte_texts", "byte_words", "bounded_slices", "discard", "literal_rows", "lower_ascii", "mapped", "materialize", "quoted", "read_table", "release"]

#: A word is a run of anything but these ASCII white-space bytes; the same class is used by Java and DuckDB regexes.
SPACE_CLASS = r"[\x20\x09-\x0D]"
ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = ASCII_UPPER.lower()


def read_table(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return ship_package(spark).read.parquet(f"{sf_dir}/{table}.parquet")


def literal_rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """A small bounded table made inside the JVM (no Python RDD): one JSON literal, parsed and exploded."""
    import json

    text = json.dumps(rows)
    return spark.range(1).select(F.inline(F.from_json(F.lit(text), f"array<struct<{schema}>>")))


def quoted(name: str) -> str:
    """A column name for col() and schema texts, whatever characters it holds."""
    return "`" + name.replace("`", "``") + "`"


def mapped(frame: DataFrame, run, schema: T.StructType) -> DataFrame:
    """mapInArrow for columns of any names: they are numbered (c0, c1, ..) on the way in and out."""
    numbered = frame.toDF(*(f"c{i}" for i in range(len(frame.columns))))
    return numbered.mapInArrow(run, T.StructType([T.StructField(f"c{i}", f.dataType) for i, f in enumerate(schema.fields)])).toDF(*schema.names)


def release(*caches) -> None:
    """At the end of a task: empty its caches and give Arrow's free memory back, so that idle workers stay small."""
    for c in caches:
        c.clear()
    pa.default_memory_pool().release_unused()


def lower_ascii(col):
    return F.translate(col, ASCII_UPPER, ASCII_LOWER)


def byte_words(text: bytes | None) -> list[bytes]:
    """Lower-case A-Z and split on ASCII white space; bytes methods touch ASCII only, which is just the rule."""
    return text.lower().split() if text else []


def bounded_slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each slice holds about `limit` bytes of `column` (one row at least)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0), dtype=np.int64)
        block = np.cumsum(sizes) // limit
        cuts = np.flatnonzero(np.diff(block)) + 1
        for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows]):
            yield batch.slice(lo, hi - lo)


def byte_texts(batch: pa.RecordBatch, column: str) -> list[bytes | None]:
    """The column as UTF-8 bytes without a decode step."""
    col = batch.column(column)
    return (col.cast(pa.large_binary()) if pa.types.is_large_string(col.type) else col.cast(pa.binary())).to_pylist()
