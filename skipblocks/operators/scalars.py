"""Scalar, array, map, JSON and hash function queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from skipblocks.operators.relational import _sql
from skipblocks.plans.registry import query
from skipblocks.tables import load

_sql("op_str", "SELECT p_partkey, upper(p_name) AS up, substring(p_name, 2, 3) AS mid, length(p_name) AS n, concat_ws('-', p_brand, p_type) AS both, replace(p_name, 'e', 'E') AS rep, lpad(p_type, 10, '.') AS pad, instr(p_name, 'r') AS at FROM part", "part", duck="SELECT p_partkey, upper(p_name) AS up, substring(p_name, 2, 3) AS mid, length(p_name)::INT AS n, concat_ws('-', p_brand, p_type) AS both, replace(p_name, 'e', 'E') AS rep, lpad(p_type, 10, '.') AS pad, instr(p_name, 'r')::INT AS at FROM part")
_sql("op_date", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, year(o_orderdate) AS y, quarter(o_orderdate) AS q, datediff(o_orderdate, TIMESTAMP_NTZ '1995-01-01 00:00:00') AS days FROM orders", "orders", duck="SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, datediff('day', TIMESTAMP '1995-01-01', o_orderdate)::INT AS days FROM orders")
_sql("op_math", "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, abs(p_size - 25) AS a, round(sqrt(p_size), 6) AS s, pmod(p_size - 30, 7) AS m, greatest(p_size, 10) AS g, least(p_size, 10) AS l FROM part", "part", duck="SELECT p_partkey, floor(p_retailprice)::BIGINT AS f, ceil(p_retailprice)::BIGINT AS c, abs(p_size - 25) AS a, round(sqrt(p_size), 6) AS s, (((p_size - 30) % 7) + 7) % 7 AS m, greatest(p_size, 10) AS g, least(p_size, 10) AS l FROM part")
_sql("op_array", "SELECT vec_id, size(embedding) AS n, exists(embedding, x -> x > 0.3) AS large, forall(embedding, x -> x < 1) AS small, size(filter(embedding, x -> x > 0)) AS pos, array_contains(sequence(1, 5), label) AS low FROM embeddings", "embeddings", duck="SELECT vec_id, len(embedding)::INT AS n, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS large, len(list_filter(embedding, lambda x: x < 1)) = len(embedding) AS small, len(list_filter(embedding, lambda x: x > 0))::INT AS pos, list_contains(range(1, 6), label) AS low FROM embeddings")
_sql("op_json", "SELECT event_id, get_json_object(props, '$.k') AS k, from_json(props, 'k INT').k AS k_int FROM events", "events", duck="SELECT event_id, json_extract_string(props, '$.k') AS k, json_extract_string(props, '$.k')::INT AS k_int FROM events")


@query("op_map", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def maps(spark, sf_dir):
    n = load(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@query("op_hash", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
def hashes(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"))
