"""Operator 6: sharding on a consistent-hash ring with virtual nodes and bounded loads (DataFrame functions only).

Every row hashes to one of `cells` equal stretches of the ring; each shard owns `vnodes` points. Rows take the first
point clockwise whose shard has room, in ring order; rows that meet a full shard continue clockwise. Only the counts
of the cells (a fixed most number, whatever the data) reach the driver, which walks the ring once and sends back
stretches of ranks per cell; ranks within a cell come from a window over rows of (hash, id, size), never over texts. A cell that holds
over `HOT` times the mean, as of one row repeated without end, is cut into `LOTS` lots that are ranked apart. The small rows are written
once, so that counts and ranks see the same lots.

With slack 0 the capacities add up to the row count, so shard counts differ by one at most (law `rows`).

Defined results: null text has size 1 and checksum 0; null or repeated ids, equal rows and ties are placed as rows of
their own; an empty table gives an empty result; extra columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
import math
from bisect import bisect_left

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import literal_rows, materialize, quoted, read_table

CELLS = 1 << 14
#: Cells with over HOT times the mean are ranked in LOTS lots: at most CELLS + CELLS / HOT * LOTS counts.
HOT, LOTS = 64, 64
VNODES = 128


def ring(shards: int, vnodes: int = VNODES, cells: int = CELLS) -> list[tuple[int, int]]:
    """The (cell, shard) points of the ring in clockwise order; a shard's points don't depend on the other shards."""
    point = lambda s, v: int.from_bytes(hashlib.md5(f"shard {s} point {v}".encode()).digest()[:8], "big") % cells
    return sorted((point(s, v), s) for s in range(shards) for v in range(vnodes))


def capacities(rows: int, shards: int, slack: float = 0.0) -> list[int]:
    """Rows that each shard may hold: exact shares at slack 0, else (1 + slack) of the mean, rounded up."""
    if slack <= 0:
        return [rows // shards + (s < rows % shards) for s in range(shards)]
    return [math.ceil((1 + slack) * rows / shards)] * shards


def walk(counts: dict[tuple[int, int], int], shards: int, slack: float = 0.0, vnodes: int = VNODES, cells: int = CELLS) -> list[tuple[tuple[int, int], int, int, int, int]]:
    """Stretches ((cell, lot), first rank, end rank, shard, slot of the first rank) for the given counts by cell and lot."""
    points = ring(shards, vnodes, cells)
    places = [c for c, _ in points]
    room, used = capacities(sum(counts.values()), shards, slack), [0] * shards
    follow = list(range(len(points)))  # follow[i]: the first point from i on whose shard may have room

    def open_from(i: int) -> int:
        trail = []
        while True:
            i %= len(points)
            trail.append(i)
            if follow[i] != i:
                i = follow[i]
            elif room[points[i][1]] > 0:
                break
            else:
                follow[i] = (i + 1) % len(points)
                i += 1
        for t in trail:
            follow[t] = i
        return i

    out = []
    for cell in sorted(counts):
        at, left = 0, counts[cell]
        i = bisect_left(places, cell[0])
        while left:
            i = open_from(i)
            shard = points[i][1]
            take = min(left, room[shard])
            out.append((cell, at, at + take, shard, used[shard]))
            room[shard] -= take
            used[shard] += take
            at, left = at + take, left - take
    return out


def place(rows: DataFrame, key: list[str], shards: int = 16, slack: float = 0.0, vnodes: int = VNODES, cells: int = CELLS) -> DataFrame:
    """rows + shard int, slot long. `key`: the columns that are hashed; small columns only should be in `rows`."""
    spark = rows.sparkSession
    bits = cells.bit_length() - 1
    hashed = rows.withColumn("__hash", F.xxhash64(*key)).withColumn("__cell", F.shiftrightunsigned("__hash", 64 - bits).cast("int"))
    # equal rows are told apart by where they were written, which stays as it is written here
    hashed = materialize(hashed.withColumn("__lot", (F.monotonically_increasing_id() % LOTS).cast("int")), "cells")
    per_cell = {r[0]: r[1] for r in hashed.groupBy("__cell").count().collect()}  # at most `cells` rows
    mean = sum(per_cell.values()) / cells
    hot = [c for c, n in per_cell.items() if n > HOT * mean + LOTS]  # at most cells / HOT
    lot = F.when(F.col("__cell").isin(hot), F.col("__lot")).otherwise(F.lit(0)) if hot else F.lit(0)
    hashed = hashed.withColumn("__lot", lot)
    counts = {(c, 0): n for c, n in per_cell.items() if c not in set(hot)}
    if hot:
        counts |= {(r[0], r[1]): r[2] for r in hashed.where(F.col("__cell").isin(hot)).groupBy("__cell", "__lot").count().collect()}  # at most cells / HOT * LOTS rows
    stretches = literal_rows(spark, [dict(zip(("__c", "__l", "__lo", "__hi", "__shard", "__base"), (*s[0], *s[1:]))) for s in walk(counts, shards, slack, vnodes, cells)], "__c int, __l int, __lo long, __hi long, __shard int, __base long")
    order = Window.partitionBy("__cell", "__lot").orderBy("__hash", *key)
    ranked = hashed.withColumn("__rank", F.row_number().over(order) - F.lit(1).cast("long"))
    fits = (F.col("__cell") == F.col("__c")) & (F.col("__lot") == F.col("__l")) & (F.col("__rank") >= F.col("__lo")) & (F.col("__rank") < F.col("__hi"))
    # at most one stretch for each count, and one more for each shard
    placed = ranked.join(F.broadcast(stretches), fits)
    return placed.select(*[F.col(quoted(c)) for c in rows.columns], F.col("__shard").alias("shard"), (F.col("__base") + F.col("__rank") - F.col("__lo")).alias("slot"))


def movement(before: DataFrame, after: DataFrame, key: str = "doc_id") -> DataFrame:
    """Rows, moved rows and the share moved between two placements of the same keys."""
    joined = before.select(key, F.col("shard").alias("a")).join(after.select(key, F.col("shard").alias("b")), key)
    moved = F.count_if(F.col("a") != F.col("b"))
    return joined.agg(F.count("*").alias("n_rows"), moved.alias("n_moved"), (moved / F.greatest(F.count("*"), F.lit(1))).alias("share_moved"))


def document_sizes(docs: DataFrame) -> DataFrame:
    return docs.select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.coalesce(F.crc32(F.col("text").cast("binary")), F.lit(0)).cast("long").alias("text_crc32"),
    )


def op6_bounded_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = place(document_sizes(read_table(spark, sf_dir, "documents")), ["doc_id", "text_crc32", "size"])
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


QUERIES = {"op6_bounded_ring": op6_bounded_ring}
ORACLE_SQL: dict[str, str] = {}
