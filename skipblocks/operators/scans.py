"""Scan, source and sink queries."""

from __future__ import annotations

from datetime import datetime

from pyspark.sql import functions as F

from skipblocks import predicates as P
from skipblocks.plans.registry import query
from skipblocks.sources.blocks import BlockSource, options_of
from skipblocks.storage import fresh
from skipblocks.tables import load


@query("op_scan_project", "SELECT l_orderkey, l_quantity FROM lineitem")
def scan_project(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")


@query("op_scan_pushdown", "SELECT l_orderkey, l_extendedprice FROM lineitem WHERE l_quantity < 5 AND l_shipdate >= TIMESTAMP '2000-01-01'")
def scan_pushdown(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").where("l_quantity < 5 AND l_shipdate >= TIMESTAMP_NTZ '2000-01-01'").select("l_orderkey", "l_extendedprice")


@query("op_scan_files", "SELECT l_returnflag, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderdate < TIMESTAMP '1996-01-01' GROUP BY l_returnflag")
def scan_files(spark, sf_dir):
    from skipblocks.plans.answers import blocked_wide

    table = blocked_wide(spark, sf_dir)
    plan = table.plan(P.conjunction(P.cmp("o_orderdate", "<", datetime(1996, 1, 1))))
    return table.read(plan).where("o_orderdate < TIMESTAMP_NTZ '1996-01-01'").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("op_partitioned_roundtrip", "SELECT o_orderkey, o_orderstatus, o_totalprice FROM orders WHERE o_orderstatus = 'F'")
def partitioned(spark, sf_dir):
    path = fresh(spark, "orders")
    load(spark, sf_dir, "orders").repartition("o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).where("o_orderstatus = 'F'").select("o_orderkey", "o_orderstatus", "o_totalprice")


@query("op_cached_scan", "SELECT o_orderpriority, count(*) AS n FROM orders GROUP BY o_orderpriority")
def cached(spark, sf_dir):
    return load(spark, sf_dir, "orders").cache().groupBy("o_orderpriority").agg(F.count("*").alias("n"))


def _through(spark, sf_dir, kind, **options):
    path = fresh(spark, kind)
    rows = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", "props")
    rows.write.format(kind).options(**options).save(path)
    return spark.read.format(kind).options(**options).schema(rows.schema).load(path)


_EVENTS = "SELECT event_id, user_id, event_type, value, props FROM events"


@query("op_json_log_roundtrip", _EVENTS)
def json_log(spark, sf_dir):
    return _through(spark, sf_dir, "json")


@query("op_csv_roundtrip", _EVENTS)
def csv(spark, sf_dir):
    return _through(spark, sf_dir, "csv", header="true", escape='"')


@query("op_orc_roundtrip", _EVENTS)
def orc(spark, sf_dir):
    return _through(spark, sf_dir, "orc")


@query("op_file_metadata", "SELECT 'lineitem.parquet' AS file, count(*) AS n FROM lineitem")
def file_metadata(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem").select(F.regexp_extract("_metadata.file_path", r"(lineitem\.parquet)", 1).alias("file"))
    return rows.groupBy("file").agg(F.count("*").alias("n"))


@query("op_custom_source", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity < 10 GROUP BY l_returnflag")
def custom_source(spark, sf_dir):
    from skipblocks.plans.answers import blocked_wide

    spark.dataSource.register(BlockSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    table = blocked_wide(spark, sf_dir)
    plan = table.plan(P.conjunction(P.cmp("l_quantity", "<", 10.0)))
    rows = spark.read.format("skipblocks").options(**options_of(plan.blocks)).schema(table.schema).load()
    return rows.where("l_quantity < 10").groupBy("l_returnflag").agg(F.count("*").alias("n"))
