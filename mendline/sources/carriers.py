"""Series views over the given tables, in POINT form: series_id, idx (from 1), ts, value."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mendline.functions.shipping import ship_package

POINT = "series_id string, idx bigint, ts timestamp, value double"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship_package(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def indexed(df: DataFrame, series: Column, ts: Column, value: Column, tie: list[str]) -> DataFrame:
    """Points of many series: one window by series. Rows without a value or time are dropped."""
    points = df.select(series.cast("string").alias("series_id"), ts.cast("timestamp").alias("ts"), value.cast("double").alias("value"), *tie)
    points = points.where(F.col("ts").isNotNull() & F.col("value").isNotNull() & ~F.isnan("value"))
    order = Window.partitionBy("series_id").orderBy("ts", *tie)
    return points.select("series_id", F.row_number().over(order).cast("long").alias("idx"), "ts", "value")


def indexed_giant(df: DataFrame, name: str, ts: Column, value: Column, tie: list[str], bucket: str = "day") -> DataFrame:
    """Points of one very long series: dense idx from counts by time bucket plus the rank within the bucket, so no window
    spans the series. The running sum goes over one row a bucket."""
    points = df.select(ts.cast("timestamp").alias("ts"), value.cast("double").alias("value"), *tie)
    points = points.where(F.col("ts").isNotNull() & F.col("value").isNotNull() & ~F.isnan("value")).withColumn("bucket", F.date_trunc(bucket, "ts"))
    counts = points.groupBy("bucket").agg(F.count("*").alias("c"))
    before = F.sum("c").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    offsets = counts.select("bucket", F.coalesce(before, F.lit(0)).alias("offset"))
    rank = F.row_number().over(Window.partitionBy("bucket").orderBy("ts", *tie))
    joined = points.withColumn("rank", rank).join(offsets, "bucket")
    return joined.select(F.lit(name).alias("series_id"), (F.col("offset") + F.col("rank")).cast("long").alias("idx"), "ts", "value")


def ev_all(spark, sf_dir):
    return indexed_giant(table(spark, sf_dir, "events"), "all", F.col("ts"), F.col("value"), ["event_id"])


def ev_type(spark, sf_dir):
    return indexed(table(spark, sf_dir, "events"), F.col("event_type"), F.col("ts"), F.col("value"), ["event_id"])


def ev_user(spark, sf_dir):
    return indexed(table(spark, sf_dir, "events"), F.col("user_id"), F.col("ts"), F.col("value"), ["event_id"])


def ev_hour(spark, sf_dir):
    hours = table(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").alias("ts")).agg(F.round(F.avg("value"), 6).alias("value"))
    return indexed(hours, F.lit("hour"), F.col("ts"), F.col("value"), [])


def or_day(spark, sf_dir):
    days = table(spark, sf_dir, "orders").groupBy(F.col("o_orderdate").alias("ts")).agg(F.count("*").alias("value"))
    return indexed(days, F.lit("orders"), F.col("ts"), F.col("value"), [])


def li_day(spark, sf_dir):
    days = table(spark, sf_dir, "lineitem").groupBy(F.col("l_shipdate").alias("ts")).agg(F.sum("l_quantity").alias("value"))
    return indexed(days, F.lit("lineitem"), F.col("ts"), F.col("value"), [])


def li_supp_month(spark, sf_dir):
    revenue = F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 4)
    months = table(spark, sf_dir, "lineitem").groupBy("l_suppkey", F.date_trunc("month", "l_shipdate").alias("ts")).agg(revenue.alias("value"))
    return indexed(months, F.col("l_suppkey"), F.col("ts"), F.col("value"), [])


def nation_month(spark, sf_dir):
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_totalprice", F.date_trunc("month", "o_orderdate").alias("ts"))
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")  # 25 rows
    joined = orders.join(customer, orders.o_custkey == customer.c_custkey).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    months = joined.groupBy("n_name", "ts").agg(F.round(F.sum("o_totalprice"), 2).alias("value"))
    return indexed(months, F.col("n_name"), F.col("ts"), F.col("value"), [])


def pt_price(spark, sf_dir):
    part = table(spark, sf_dir, "part").select(F.timestamp_seconds("p_partkey").alias("ts"), "p_retailprice")
    return indexed(part, F.lit("price"), F.col("ts"), F.col("p_retailprice"), [])


def em_vec(spark, sf_dir):
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "value"))
    return vectors.select(F.col("vec_id").cast("string").alias("series_id"), (F.col("pos") + 1).cast("long").alias("idx"), F.timestamp_seconds("pos").alias("ts"), F.col("value").cast("double").alias("value"))


def symbol_arrays(df: DataFrame, key: str, text: str) -> DataFrame:
    """(series_id, syms): character classes of whole texts as symbols, vowel 0, consonant 1, blank 2, digit 3, other 4."""

    def symbol(c: Column) -> Column:
        return F.when(c.isin(*"aeiou"), 0).when((c >= "a") & (c <= "z"), 1).when(c.isin(*" \t\n\x0b\f\r"), 2).when((c >= "0") & (c <= "9"), 3).otherwise(4).cast("long")

    chars = F.filter(F.split(F.lower(text), ""), lambda c: c != "")
    return df.select(F.col(key).cast("string").alias("series_id"), F.transform(chars, symbol).alias("syms"))


def text_symbols(df: DataFrame, key: str, text: str) -> DataFrame:
    """symbol_arrays() with a row for each character."""
    return symbol_arrays(df, key, text).select("series_id", F.posexplode("syms").alias("pos", "sym")).select("series_id", (F.col("pos") + 1).cast("long").alias("idx"), "sym")


#: Text carriers: table, key and text.
TEXTS = {"doc_sym": ("documents", "doc_id", "text"), "page_sym": ("pages", "page_id", "html"), "bench_sym": ("benchmark", "item_id", "text")}


def text_arrays(spark, sf_dir, name: str) -> DataFrame:
    of, key, text = TEXTS[name]
    return symbol_arrays(table(spark, sf_dir, of), key, text)


def doc_sym(spark, sf_dir):
    return text_symbols(table(spark, sf_dir, "documents"), "doc_id", "text")


def page_sym(spark, sf_dir):
    return text_symbols(table(spark, sf_dir, "pages"), "page_id", "html")


def bench_sym(spark, sf_dir):
    return text_symbols(table(spark, sf_dir, "benchmark"), "item_id", "text")


def conv_len(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations").select("conv_id", F.timestamp_seconds("turn").alias("ts"), F.length("text").alias("value"))
    return indexed(turns, F.col("conv_id"), F.col("ts"), F.col("value"), [])


#: The same views in DuckDB, for oracles.
_ROWS = "SELECT CAST({s} AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY {s} ORDER BY ts{tie}) AS idx, ts, CAST(value AS DOUBLE) AS value FROM ({q})"
SQL = {
    "ev_all": "SELECT 'all' AS series_id, row_number() OVER (ORDER BY ts, event_id) AS idx, ts, value FROM events",
    "ev_type": "SELECT event_type AS series_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS idx, ts, value FROM events",
    "ev_user": "SELECT CAST(user_id AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS idx, ts, value FROM events",
    "ev_hour": "SELECT 'hour' AS series_id, row_number() OVER (ORDER BY ts) AS idx, ts, value FROM (SELECT date_trunc('hour', ts) AS ts, round(avg(value), 6) AS value FROM events GROUP BY 1)",
    "or_day": "SELECT 'orders' AS series_id, row_number() OVER (ORDER BY ts) AS idx, ts, value FROM (SELECT o_orderdate AS ts, CAST(count(*) AS DOUBLE) AS value FROM orders GROUP BY 1)",
    "li_day": "SELECT 'lineitem' AS series_id, row_number() OVER (ORDER BY ts) AS idx, ts, value FROM (SELECT l_shipdate AS ts, sum(l_quantity) AS value FROM lineitem GROUP BY 1)",
    "li_supp_month": "SELECT CAST(l_suppkey AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY ts) AS idx, ts, value FROM (SELECT l_suppkey, CAST(date_trunc('month', l_shipdate) AS TIMESTAMP) AS ts, round(sum(l_extendedprice * (1 - l_discount)), 4) AS value FROM lineitem GROUP BY 1, 2)",
    "nation_month": "SELECT n_name AS series_id, row_number() OVER (PARTITION BY n_name ORDER BY ts) AS idx, ts, value FROM (SELECT n_name, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS ts, round(sum(o_totalprice), 2) AS value FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2)",
    "em_vec": "SELECT CAST(vec_id AS VARCHAR) AS series_id, CAST(i AS BIGINT) AS idx, CAST(NULL AS TIMESTAMP) AS ts, CAST(embedding[i] AS DOUBLE) AS value FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)",
    "pt_price": "SELECT 'price' AS series_id, row_number() OVER (ORDER BY p_partkey) AS idx, CAST(NULL AS TIMESTAMP) AS ts, p_retailprice AS value FROM part",
    "conv_len": "SELECT CAST(conv_id AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS idx, CAST(NULL AS TIMESTAMP) AS ts, CAST(length(text) AS DOUBLE) AS value FROM conversations",
}
for _name, (_table, _key, _text) in TEXTS.items():
    SQL[_name] = f"SELECT CAST(k AS VARCHAR) AS series_id, CAST(i AS BIGINT) AS idx, CAST(CASE WHEN c IN ('a', 'e', 'i', 'o', 'u') THEN 0 WHEN c BETWEEN 'a' AND 'z' THEN 1 WHEN c IN (' ', chr(9), chr(10), chr(11), chr(12), chr(13)) THEN 2 WHEN c BETWEEN '0' AND '9' THEN 3 ELSE 4 END AS BIGINT) AS sym FROM (SELECT k, unnest(cs) AS c, unnest(range(1, len(cs) + 1)) AS i FROM (SELECT {_key} AS k, regexp_extract_all(lower({_text}), '(?s).') AS cs FROM {_table}))"
ALL = {f.__name__: f for f in (ev_all, ev_type, ev_user, ev_hour, or_day, li_day, li_supp_month, nation_month, pt_price, em_vec, conv_len, doc_sym, page_sym, bench_sym)}
