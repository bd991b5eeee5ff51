"""Planted truth: recurrent shapes over row skeletons of the given tables, with dirt injected by hash. One SQL text serves
Spark and DuckDB; only the hash-to-number step differs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .carriers import table

#: The first n rows are picked before they are numbered, so that no window spans a table.
SKELETON = {
    "events": "SELECT row_number() OVER (ORDER BY ts, event_id) AS idx, ts, value - floor(value) AS noise FROM (SELECT ts, event_id, value FROM {events} ORDER BY ts, event_id LIMIT {n})",
    "lineitem": "SELECT row_number() OVER (ORDER BY ts) AS idx, ts, (s % 97) / 97 AS noise FROM (SELECT l_shipdate AS ts, sum(l_quantity) AS s FROM {lineitem} GROUP BY l_shipdate ORDER BY ts LIMIT {n})",
    "orders": "SELECT row_number() OVER (ORDER BY ts) AS idx, ts, (c % 7) / 7.0 AS noise FROM (SELECT o_orderdate AS ts, count(*) AS c FROM {orders} GROUP BY o_orderdate ORDER BY ts LIMIT {n})",
}


@dataclass(frozen=True)
class Planted:
    """A planted set: skeleton table, length, dirty rate, truth by idx and noise, deviation that scales the dirt."""

    name: str
    source: str
    n: int
    rate: float
    shape: str
    sd: float
    places: int = 4


def wave(period: float, size: float) -> str:
    return f"{size} * sin(2 * pi() * idx / {period})"


LOAD = f"50 + {wave(24, 20)} + {wave(12, 8)} + noise"
SETS = {
    p.name: p
    for p in (
        Planted("p_energy", "events", 5000, 0.2, LOAD, 15.0),
        Planted("p_energy_drift", "events", 5000, 0.2, f"{LOAD} + {wave(700, 6)} + 0.004 * idx", 15.0),
        Planted("p_product", "lineitem", 397, 0.2, f"(100 + 0.8 * idx) * (1 + {wave(12, 0.25)}) + noise", 60.0),
        Planted("p_retail", "lineitem", 377, 0.2, f"(80 + 0.5 * idx) * (1 + {wave(12, 0.3)} + {wave(6, 0.1)}) + noise", 50.0),
        Planted("p_passenger", "lineitem", 144, 0.2, f"(110 + 2.2 * idx) * (1 + {wave(12, 0.2)} + {wave(6, 0.05)}) + noise", 70.0),
        Planted("p_traffic", "orders", 200, 0.02, f"30 + {wave(7, 20)} + noise", 14.0, 0),
        Planted("p_kpi_a", "events", 1500, 0.0073, "CASE WHEN idx % 20 < 10 THEN 10 WHEN idx % 20 < 15 THEN 30 ELSE 20 END + noise * 2", 8.0),
        Planted("p_kpi_b", "events", 1000, 0.002, "CASE WHEN idx % 20 < 10 THEN 10 ELSE 30 END + noise * 2", 10.0),
        Planted("p_kpi_c", "events", 10000, 0.0032, "CASE WHEN idx % 50 < 35 THEN 12 ELSE 40 END + noise * 3", 12.0),
        Planted("p_telem_a", "lineitem", 2218, 0.0023, "CASE WHEN floor(idx / 50) % 2 = 0 THEN 1 ELSE -1 END + noise * 0.05", 1.0),
        Planted("p_telem_b", "events", 7361, 0.00014, "CASE WHEN floor(idx / 80) % 2 = 0 THEN 1 ELSE -1 END + noise * 0.05", 1.0),
        Planted("p_stock", "events", 12824, 0.1, "100 + sum(noise - 0.5) OVER (ORDER BY idx ROWS UNBOUNDED PRECEDING)", 8.0),
    )
}


def injected_sql(p: Planted, dialect: str, n: int | None = None, rate: float | None = None, series: str | None = None) -> str:
    """series_id, idx, ts, truth, value, dirty, kind. One draw for each slot of three places: a single big or small error,
    or a run of three with one offset; of the dirty points 20 % are big, 60 % small, 20 % in runs."""
    n, rate, series = n or p.n, p.rate if rate is None else rate, series or p.name
    draw = {"spark": "CAST(conv(substr(md5({s}), 1, 8), 16, 10) AS BIGINT) / 4294967296.0D", "duckdb": "CAST('0x' || substr(md5({s}), 1, 8) AS BIGINT) / CAST(4294967296.0 AS DOUBLE)"}[dialect]
    real = {"spark": "DOUBLE", "duckdb": "DOUBLE"}[dialect]
    u = lambda tag: draw.format(s=f"concat('{tag}|{series}|', CAST(slot AS STRING))" if dialect == "spark" else f"concat('{tag}|{series}|', CAST(slot AS VARCHAR))")
    return f"""
SELECT '{series}' AS series_id, idx, ts, truth, round(truth + CASE WHEN kind IS NULL THEN 0 ELSE sign * amp * {p.sd} END, {p.places}) AS value, kind IS NOT NULL AS dirty, kind FROM (
 SELECT idx, ts, truth, CASE WHEN u3 < 0.5 THEN -1 ELSE 1 END AS sign, CASE kind WHEN 'big' THEN 2 + 2 * u4 WHEN 'small' THEN 0.3 + 0.5 * u4 ELSE 1 + u4 END AS amp, kind FROM (
  SELECT *, CASE WHEN u1 < {0.2 * rate} THEN 'run' WHEN floor(u2 * 3) <> (idx - 1) % 3 THEN NULL WHEN u1 < {0.8 * rate} THEN 'big' WHEN u1 < {2.6 * rate} THEN 'small' END AS kind FROM (
   SELECT *, {u('a')} AS u1, {u('b')} AS u2, {u('c')} AS u3, {u('d')} AS u4 FROM (
    SELECT idx, ts, CAST(floor((idx - 1) / 3) AS BIGINT) AS slot, CAST(round({p.shape}, {p.places}) AS {real}) AS truth FROM ({SKELETON[p.source].replace('{n}', str(n))}) k) a) b) c) d
"""


def injected(spark: SparkSession, sf_dir: str, name: str, n: int | None = None, rate: float | None = None, series: str | None = None) -> DataFrame:
    p = SETS[name]
    return spark.sql(injected_sql(p, "spark", n, rate, series), **{p.source: table(spark, sf_dir, p.source)}).selectExpr("series_id", "CAST(idx AS BIGINT) AS idx", "CAST(ts AS TIMESTAMP) AS ts", "truth", "value", "dirty", "kind")


def injected_duckdb(name: str, n: int | None = None, rate: float | None = None, series: str | None = None) -> str:
    p = SETS[name]
    return injected_sql(p, "duckdb", n, rate, series).replace("{" + p.source + "}", p.source)
