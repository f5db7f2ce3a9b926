"""Loading the given tables, and the wide fact view with every dimension joined onto the line items."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with orders, customers, parts, suppliers and both sides' nations and regions. The two fixed-size
    dimensions are broadcast; the planner decides on the others by their size."""
    t = lambda name: load(spark, sf_dir, name)
    place = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    customer = t("customer").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_nationkey", "c_mktsegment", "n_name", "r_name")
    other = place.select(F.col("n_nationkey").alias("s_key"), F.col("n_name").alias("s_n_name"), F.col("r_name").alias("s_r_name"))
    supplier = t("supplier").join(F.broadcast(other), F.col("s_nationkey") == F.col("s_key")).select("s_suppkey", "s_nationkey", "s_n_name", "s_r_name")
    orders = t("orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus", "o_totalprice")
    part = t("part").select("p_partkey", "p_brand", "p_type", "p_size", "p_name")
    return (
        t("lineitem")
        .join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .drop("o_orderkey", "c_custkey", "p_partkey", "s_suppkey")
    )


#: The same view for SQL checks.
WIDE_SQL = """
SELECT l.*, o_custkey, o_orderdate, o_orderpriority, o_orderstatus, o_totalprice, c_nationkey, c_mktsegment,
  cn.n_name AS n_name, cr.r_name AS r_name, p_brand, p_type, p_size, p_name, s_nationkey, sn.n_name AS s_n_name, sr.r_name AS s_r_name
FROM lineitem l JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
"""
