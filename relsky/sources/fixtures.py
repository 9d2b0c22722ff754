"""The model on the given tables: datasets as plans, and the same datasets as SQL for the oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from relsky.plans.queries import Uncertain
from relsky.sources import io


def user_days(spark, sf_dir) -> Uncertain:
    e = io.load(spark, sf_dir, "events")
    return io.from_samples(io.samples_of(e, F.col("user_id") * 100_000 + F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")) + 1, F.col("event_id"), [F.col("value"), F.hour("ts") + F.minute("ts") / 60.0]), 2)


def user_weeks(spark, sf_dir, users=None) -> Uncertain:
    e = io.load(spark, sf_dir, "events")
    if users is not None:
        e = e.filter(F.col("user_id") % 2 == users)
    week = F.floor(F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")) / 7)
    return io.from_samples(io.samples_of(e, F.col("user_id") * 10_000 + week, F.col("event_id"), [F.col("value"), F.hour("ts") + F.minute("ts") / 60.0]), 2)


def order_zones(spark, sf_dir) -> Uncertain:
    """Spatially coherent weighted objects: orders by price and day cell, positions (price, day), weight price."""
    o = io.load(spark, sf_dir, "orders")
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    zone = F.floor(F.col("o_totalprice") / 25000) * 1000 + F.floor(day / 60)
    return io.from_samples(io.samples_of(o, zone, F.col("o_orderkey"), [F.col("o_totalprice"), day], F.col("o_totalprice")), 2)


def regions(spark, sf_dir) -> Uncertain:
    """Five objects whatever the scale: a region's nations at (nation key, length of the name)."""
    n = io.load(spark, sf_dir, "nation")
    return io.from_samples(io.samples_of(n, F.col("n_regionkey"), F.col("n_nationkey"), [F.col("n_nationkey"), F.length("n_name")]), 2)


def parts(spark, sf_dir) -> Uncertain:
    p = io.load(spark, sf_dir, "part")
    r0 = F.lit(0.5) + (F.col("p_partkey") * 48271 % 2147483647) % 100 / 50.0
    r1 = F.lit(0.25) + (F.col("p_partkey") * 16807 % 2147483647) % 100 / 100.0
    return io.from_boxes(io.from_center(p, F.col("p_partkey"), [F.col("p_retailprice"), F.col("p_size")], [r0, r1]), 2)


def customers(spark, sf_dir) -> Uncertain:
    c = io.load(spark, sf_dir, "customer")
    o = io.load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.avg("o_totalprice").alias("mean_price"))
    c = c.join(o, c.c_custkey == o.o_custkey)
    r = F.lit(0.5) + (F.col("c_custkey") * 48271 % 2147483647) % 100 / 40.0
    return io.from_boxes(io.from_center(c, F.col("c_custkey"), [900 + (F.col("c_acctbal") + 1000) / 110.0, 1 + F.round("mean_price", 2) / 10000.0], [r, r], [F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation")]), 2)


def vectors(spark, sf_dir, d: int) -> Uncertain:
    e = io.load(spark, sf_dir, "embeddings")
    return io.from_boxes(io.from_center(e, F.col("vec_id"), [F.col("embedding")[i].cast("double") for i in range(d)], [F.lit(0.01)] * d), d)


_HOUR = "extract(hour FROM ts) + extract(minute FROM ts) / 60.0::DOUBLE"
SQL = {
    "regions": "SELECT n_regionkey AS object_id, n_nationkey AS sample_id, n_nationkey::DOUBLE AS x_0, length(n_name)::DOUBLE AS x_1, 1.0::DOUBLE AS w FROM nation",
    "user_days": f"SELECT user_id * 100000 + (ts::DATE - DATE '2024-01-01') + 1 AS object_id, event_id AS sample_id, value::DOUBLE AS x_0, {_HOUR} AS x_1, 1.0::DOUBLE AS w FROM events",
    "user_weeks": f"SELECT user_id * 10000 + (ts::DATE - DATE '2024-01-01') // 7 AS object_id, event_id AS sample_id, value::DOUBLE AS x_0, {_HOUR} AS x_1, 1.0::DOUBLE AS w FROM events",
    "even_weeks": f"SELECT user_id * 10000 + (ts::DATE - DATE '2024-01-01') // 7 AS object_id, event_id AS sample_id, value::DOUBLE AS x_0, {_HOUR} AS x_1, 1.0::DOUBLE AS w FROM events WHERE user_id % 2 = 0",
    "odd_weeks": f"SELECT user_id * 10000 + (ts::DATE - DATE '2024-01-01') // 7 AS object_id, event_id AS sample_id, value::DOUBLE AS x_0, {_HOUR} AS x_1, 1.0::DOUBLE AS w FROM events WHERE user_id % 2 = 1",
    "order_zones": "SELECT (floor(o_totalprice / 25000) * 1000 + floor(day / 60))::BIGINT AS object_id, o_orderkey AS sample_id, o_totalprice::DOUBLE AS x_0, day::DOUBLE AS x_1, o_totalprice::DOUBLE AS w FROM (SELECT *, o_orderdate::DATE - DATE '1995-01-01' AS day FROM orders)",
    "parts": "SELECT p_partkey AS object_id, p_retailprice - r0 AS lo_0, p_size - r1 AS lo_1, p_retailprice + r0 AS hi_0, p_size + r1 AS hi_1 FROM (SELECT *, 0.5::DOUBLE + ((p_partkey::BIGINT * 48271) % 2147483647) % 100 / 50.0::DOUBLE AS r0, 0.25::DOUBLE + ((p_partkey::BIGINT * 16807) % 2147483647) % 100 / 100.0::DOUBLE AS r1 FROM part)",
    "customers": "SELECT c_custkey AS object_id, x0 - r AS lo_0, x1 - r AS lo_1, x0 + r AS hi_0, x1 + r AS hi_1, segment, nation FROM (SELECT c_custkey, 900 + (c_acctbal + 1000) / 110.0::DOUBLE AS x0, 1 + round(m, 2) / 10000.0::DOUBLE AS x1, 0.5::DOUBLE + ((c_custkey::BIGINT * 48271) % 2147483647) % 100 / 40.0::DOUBLE AS r, c_mktsegment AS segment, c_nationkey AS nation FROM customer JOIN (SELECT o_custkey, avg(o_totalprice) AS m FROM orders GROUP BY 1) ON o_custkey = c_custkey)",
}


def vectors_sql(d: int) -> str:
    return "SELECT vec_id AS object_id, " + ", ".join([f"embedding[{i + 1}]::DOUBLE - 0.01 AS lo_{i}" for i in range(d)] + [f"embedding[{i + 1}]::DOUBLE + 0.01 AS hi_{i}" for i in range(d)]) + " FROM embeddings"


def boxes_sql(samples: str, d: int = 2) -> str:
    return "SELECT object_id, " + ", ".join([f"min(x_{i}) AS lo_{i}" for i in range(d)] + [f"max(x_{i}) AS hi_{i}" for i in range(d)]) + f", count(*) AS n_samples FROM ({samples}) GROUP BY object_id"
