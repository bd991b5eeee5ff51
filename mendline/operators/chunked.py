"""Greedy cleaning of one series that no worker can hold: statistics of the whole series, chunks with halos, one global order.

The steps of all chunks are put in the order of each chunk's running minimum of gain: taking the best next step among chunks
again and again gives just that order. The budget rule then reads the joined curve. Neighbours with an accepted change near
their border are joined and run again until no accepted change lies near a border, so the result is that of the unchunked series.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mendline.functions.scratch import materialize

from . import frames as A
from . import kernels as K

STEPS = "chunk bigint, step bigint, idx bigint, sym_from bigint, sym_to bigint, gain double"
#: Largest dense table of conditionals that is sent to every worker.
MOST_CELLS = 4_000_000


def dense_markov(symbols: DataFrame, k: int, r: int, n: int) -> K.Markov:
    """The conditionals of a series as arrays: at most r^(k+1) counts come to the driver."""
    if r ** (k + 1) > MOST_CELLS:
        raise ValueError(f"r^(k+1) = {r ** (k + 1)} exceeds {MOST_CELLS}")
    counts = [np.array([n]), *[np.zeros(r**j, np.int64) for j in range(1, k + 2)]]
    for row in A.gram_counts(symbols, k, r).select("ord", "code", "cnt").collect():
        counts[row[0]][row[1]] = row[2]
    return K.Markov(r, k, n, [np.log((counts[j + 1] + 1) / (np.repeat(counts[j], r) + r)) for j in range(k + 1)])


def groups_of(spark, chunks: int, lost: set[int]) -> DataFrame:
    """chunk, home, before, after for each chunk: the first chunk of its group and those of the groups beyond a border that it
    touches (null: none). `lost` holds the chunks that are joined with the one before."""
    rows, home = [], 0
    for c in range(chunks):
        before = home if c and c not in lost else None
        home = home if c in lost else c
        rows.append((c, home, before, c + 1 if c + 1 < chunks and c + 1 not in lost else None))
    return spark.createDataFrame(rows, "chunk bigint, home bigint, before bigint, after bigint")


def greedy_steps(symbols: DataFrame, m: K.Markov, chunk: int, groups: DataFrame) -> DataFrame:
    """STEP rows of every group of chunks; halos give the border terms."""
    shared, k = symbols.sparkSession.sparkContext.broadcast(m), m.k
    at = F.floor((F.col("idx") - 1) / chunk).cast("long")
    inner = (F.col("idx") - 1) % chunk
    homes = F.array_compact(F.array("home", F.when(inner < k, F.col("before")), F.when(inner >= chunk - k, F.col("after"))))
    put = symbols.select("idx", "sym", at.alias("chunk")).join(F.broadcast(groups), "chunk")  # a row a chunk
    rows = put.select("idx", "sym", "home", F.explode(homes).alias("chunk"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("idx")
        own = (pdf["home"] == pdf["chunk"]).to_numpy()
        if not own.any():
            return pd.DataFrame(columns=["chunk", "step", "idx", "sym_from", "sym_to", "gain"]).astype({"chunk": int, "step": int, "idx": int, "sym_from": int, "sym_to": int, "gain": float})
        y, idx = pdf["sym"].to_numpy(np.int64), pdf["idx"].to_numpy()
        g = K.Greedy.__new__(K.Greedy)
        g.y, g.m, g.n, g.free, g.version, g.heap = y.copy(), shared.value, len(y), own.copy(), np.zeros(len(y), np.int64), []
        g.terms = np.zeros(0)
        if idx[0] > 1:  # inside the series there are no head terms
            g.m = K.Markov(g.m.r, g.m.k, g.m.n, [*[np.zeros_like(t) for t in g.m.logp[:-1]], g.m.logp[-1]])
        if g.m.r > 1:
            g.score(np.arange(len(y)))
            K.heapq.heapify(g.heap)
        out = []
        while s := g.step():
            out.append((pdf["chunk"].iloc[0], len(out) + 1, int(idx[s[0]]), s[1], s[2], s[3]))
        return pd.DataFrame(out, columns=["chunk", "step", "idx", "sym_from", "sym_to", "gain"])

    return rows.groupBy("chunk").applyInPandas(run, STEPS)


def merged_steps(steps: DataFrame, buckets: int = 256) -> DataFrame:
    """steps + place (from 1) in the global order and total (sum of gains up to it). Places come from counts per gain bucket and
    ranks within one, so no window spans all steps."""
    w = Window.partitionBy("chunk").orderBy("step")
    low = steps.withColumn("low", F.min("gain").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    ends = low.agg(F.min("low").alias("a"), F.max("low").alias("b"))
    spread = F.coalesce((F.col("b") - F.col("low")) / F.nullif(F.col("b") - F.col("a"), F.lit(0.0)), F.lit(0.0))
    put = low.join(F.broadcast(ends)).withColumn("bucket", F.least(F.lit(buckets - 1), F.floor(spread * buckets)).cast("int")).drop("a", "b")
    sums = put.groupBy("bucket").agg(F.count("*").alias("c"), F.sum("gain").alias("g"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)  # `buckets` rows
    base = sums.select("bucket", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("c0"), F.coalesce(F.sum("g").over(before), F.lit(0.0)).alias("g0"))
    inside = Window.partitionBy("bucket").orderBy(F.desc("low"), "chunk", "step")
    ranked = put.withColumn("rn", F.row_number().over(inside)).withColumn("run", F.sum("gain").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
    out = ranked.join(F.broadcast(base), "bucket")
    return out.select(*steps.columns, (F.col("c0") + F.col("rn")).cast("long").alias("place"), (F.col("g0") + F.col("run")).alias("total"))


def auto_budget(merged: DataFrame, n: int, r: int, k: int, m: int = 5) -> int:
    """The stop rule on the joined curve; rows are compared with those k places before by a join."""
    curve = merged.select(F.col("place").alias("c"), "total")
    start = merged.sparkSession.range(1).select(F.lit(0).cast("long").alias("c"), F.lit(0.0).alias("total"))
    curve = curve.union(start)
    back = curve.select((F.col("c") + k).alias("c"), F.col("total").alias("before"))
    want = sum(A.expected_gain((F.col("c") - j) / F.lit(float(n)), k, r, m) for j in range(k))
    due = curve.join(back, "c").where((F.col("c") >= k) & (want > F.col("total") - F.col("before")))
    first = due.agg(F.min("c")).first()[0]
    return int(first) if first is not None else int(curve.agg(F.max("c")).first()[0])


def clean_giant(points: DataFrame, r: int = 8, k: int = 2, chunk: int = 4096, budget: int | None = None) -> DataFrame:
    """REPAIR (without regression: centroids) of one long series in uniform regions."""
    codebook = A.uniform_codebook(points, r)
    symbols = materialize(A.apply_codebook(points, codebook), "symbols")
    n = symbols.count()
    m = dense_markov(symbols, k, r, n)
    chunks, lost = -(-n // chunk), set()
    at, inner = F.floor((F.col("idx") - 1) / chunk).cast("long"), (F.col("idx") - 1) % chunk
    while True:
        groups = groups_of(points.sparkSession, chunks, lost)
        merged = materialize(merged_steps(greedy_steps(symbols, m, chunk, groups)).where(F.col("place") <= max(1, -(-n // 2))), "steps")
        c = budget if budget is not None else auto_budget(merged, n, r, k)
        accepted = merged.where(F.col("place") <= c).select("idx", "sym_to")
        borders = F.array_compact(F.array(F.when(inner < k, at), F.when(inner >= chunk - k, at + 1)))
        near = {row[0] for row in accepted.select(F.explode(borders)).distinct().collect() if 0 < row[0] < chunks}  # a row a border
        if near <= lost:
            break
        lost |= near
    books = codebook.select("series_id", "centroids")
    out = symbols.join(accepted, "idx", "left").join(F.broadcast(books), "series_id")
    clean = F.coalesce("sym_to", "sym")
    changed = clean != F.col("sym")
    return out.select("series_id", "idx", "value", "sym", clean.alias("sym_clean"), changed.alias("changed"), F.when(changed, F.get("centroids", clean.cast("int"))).otherwise(F.col("value")).alias("value_clean"), F.when(changed, "centroid").otherwise("keep").alias("how"))
