"""Filter, join, aggregate, window, sort and set queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from skipblocks.operators import joins
from skipblocks.plans.registry import query
from skipblocks.tables import WIDE_SQL, load, wide

MONEY = "CAST(SUM(CAST({} AS DECIMAL(18,2))) AS DOUBLE)"


def _sql(name: str, text: str, *tables: str, duck: str | None = None) -> None:
    """A query whose text both engines read; the planner picks every operator."""

    @query(name, duck or text)
    def run(spark, sf_dir):
        return spark.sql(text, **{}) if not tables else _with_views(spark, sf_dir, text, tables)


def _with_views(spark, sf_dir, text, tables):
    frames = {f"t_{t}": wide(spark, sf_dir) if t == "wide" else load(spark, sf_dir, t) for t in tables}
    import re

    for t in tables:
        text = re.sub(rf"\b(FROM|JOIN) {t}\b", rf"\1 {{t_{t}}}", text)
    return spark.sql(text, **frames)


_W = f"WITH wide AS ({WIDE_SQL}) "

# Filters
_sql("op_filter_eq", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber = 3", "lineitem")
_sql("op_filter_in", "SELECT o_orderkey FROM orders WHERE o_orderpriority IN ('1-URGENT', '5-LOW')", "orders")
_sql("op_filter_range", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_discount <= 0.02", "lineitem")
_sql("op_filter_between", "SELECT l_orderkey, l_discount FROM lineitem WHERE l_discount BETWEEN 0.05 AND 0.07", "lineitem")
_sql("op_filter_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE 'red%' OR p_name LIKE '%ring'", "part")
_sql("op_filter_rlike", "SELECT page_id FROM pages WHERE url RLIKE '^https://[a-z]+\\\\.'", "pages", duck="SELECT page_id FROM pages WHERE regexp_matches(url, '^https://[a-z]+\\.')")
_sql("op_filter_null_safe", "SELECT count(*) AS n, count(v) AS n_known FROM (SELECT NULLIF(event_type, 'error') AS v FROM events) x WHERE coalesce(v <> 'click', false) OR v IS NULL", "events")
_sql("op_case_when", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS size, count(*) AS n FROM part GROUP BY 1", "part")
_sql("op_filter_or_of_and", "SELECT count(*) AS n FROM wide WHERE (p_brand = 'Brand#1' AND l_quantity < 10) OR (p_brand = 'Brand#2' AND l_quantity > 40)", "wide", duck=_W + "SELECT count(*) AS n FROM wide WHERE (p_brand = 'Brand#1' AND l_quantity < 10) OR (p_brand = 'Brand#2' AND l_quantity > 40)")
_sql("op_filter_colcmp", "SELECT count(*) AS n FROM wide WHERE c_nationkey = s_nationkey AND l_shipdate > o_orderdate", "wide", duck=_W + "SELECT count(*) AS n FROM wide WHERE c_nationkey = s_nationkey AND l_shipdate > o_orderdate")


# Joins
@query("op_join_broadcast", "SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type")
def join_broadcast(spark, sf_dir):
    """The planner broadcasts the part side while its size allows it."""
    return load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n"))


@query("op_join_sort_merge", "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus")
def join_sort_merge(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("op_join_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_shuffle_hash(spark, sf_dir):
    return load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


_sql("op_join_nested_loop", "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_name < b.r_name", "region")


@query("op_join_range", "SELECT b.lo::DOUBLE AS lo, count(*) AS n FROM events JOIN (SELECT range * 25.0 AS lo, range * 25.0 + 10 AS hi FROM range(0, 20)) b ON value BETWEEN b.lo AND b.hi GROUP BY b.lo")
def join_range(spark, sf_dir):
    bands = spark.range(20).select((F.col("id") * 25.0).alias("lo"), (F.col("id") * 25.0 + 10).alias("hi"))
    return joins.range_join(load(spark, sf_dir, "events").select("value"), bands, "value", "lo", "hi", 25.0).groupBy("lo").agg(F.count("*").alias("n"))


@query("op_join_interval", "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'error' GROUP BY a.event_id")
def join_interval(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    return joins.within_join(e.where("event_type = 'error'"), e, "user_id", "ts", 7200).groupBy("event_id").agg(F.count("*").alias("n"))


@query("op_join_asof", "SELECT a.event_id, b.event_id AS last_event_id FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def join_asof(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    return joins.as_of_join(e.where("event_type = 'purchase'"), e.where("event_type = 'click'"), ["user_id"], "ts", ["event_id"]).select("event_id", "last_event_id")


_sql("op_join_semi", "SELECT o_orderkey FROM orders LEFT SEMI JOIN lineitem ON o_orderkey = l_orderkey AND l_quantity > 48", "orders", "lineitem", duck="SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE o_orderkey = l_orderkey AND l_quantity > 48)")
_sql("op_join_anti", "SELECT o_orderkey FROM orders LEFT ANTI JOIN lineitem ON o_orderkey = l_orderkey", "orders", "lineitem", duck="SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE o_orderkey = l_orderkey)")
_sql("op_join_left", "SELECT lang, count(*) AS n, count(quality) AS n_labelled FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY lang", "documents", "labels")
_sql("op_join_full", "SELECT count(*) AS n, count(d.doc_id) AS n_docs, count(l.doc_id) AS n_labels FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id AND quality = 1", "documents", "labels")
_sql("op_join_lateral", "SELECT n_name, x.k FROM nation, LATERAL (SELECT explode(sequence(0, n_regionkey)) AS k) x", "nation", duck="SELECT n_name, k::INT AS k FROM nation, LATERAL (SELECT unnest(range(0, n_regionkey + 1)) AS k) x")


@query("op_join_salted", "SELECT event_type, count(*) AS n FROM events JOIN (SELECT DISTINCT user_id FROM events) u USING (user_id) GROUP BY event_type")
def join_salted(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return joins.salted_join(e, e.select("user_id").distinct(), "user_id", 4).groupBy("event_type").agg(F.count("*").alias("n"))


# Aggregates
_sql("op_agg_basic", f"SELECT l_returnflag, l_linestatus, count(*) AS n, {MONEY.format('l_extendedprice')} AS total, min(l_shipdate) AS lo, max(l_shipdate) AS hi FROM lineitem GROUP BY l_returnflag, l_linestatus", "lineitem")
_sql("op_agg_sorted", "SELECT p_type, min(p_name) AS lo, max(p_name) AS hi FROM part GROUP BY p_type", "part")
_sql("op_agg_bitwise", "SELECT o_orderstatus, bit_or(o_custkey) AS bits_or, bit_and(o_custkey) AS bits_and, bit_xor(o_custkey) AS bits_xor FROM orders GROUP BY o_orderstatus", "orders")
_sql("op_agg_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders GROUP BY o_orderstatus", "orders")


@query("op_agg_approx_distinct")
def approx_distinct(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


_sql("op_agg_collect", "SELECT event_type, concat_ws(',', transform(sort_array(collect_set(user_id % 7)), x -> cast(x as string))) AS users FROM events GROUP BY event_type", "events", duck="SELECT event_type, array_to_string(list_sort(list(DISTINCT user_id % 7)), ',') AS users FROM events GROUP BY event_type")
_sql("op_agg_conditional", "SELECT l_returnflag, count_if(l_quantity < 10) AS small, sum(CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END) AS cheap FROM lineitem GROUP BY l_returnflag", "lineitem", duck="SELECT l_returnflag, count_if(l_quantity < 10)::BIGINT AS small, sum(CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END)::BIGINT AS cheap FROM lineitem GROUP BY l_returnflag")
_sql("op_agg_max_by", "SELECT o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS top_order FROM orders GROUP BY o_custkey", "orders", duck="SELECT o_custkey, first(o_orderkey ORDER BY o_totalprice DESC, o_orderkey DESC) AS top_order FROM orders GROUP BY o_custkey")
_sql("op_agg_percentile", "SELECT l_returnflag, percentile(l_quantity, 0.5) AS median, percentile(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY l_returnflag", "lineitem", duck="SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY l_returnflag")
_SETS = "SELECT r_name, c_mktsegment, {g} AS level, count(*) AS n FROM wide GROUP BY {by}"
for _name, _by in (("op_grouping_sets", "GROUPING SETS ((r_name, c_mktsegment), (r_name), ())"), ("op_rollup", "ROLLUP (r_name, c_mktsegment)"), ("op_cube", "CUBE (r_name, c_mktsegment)")):
    _sql(_name, _SETS.format(g="CAST(grouping_id(r_name, c_mktsegment) AS BIGINT)", by=_by), "wide", duck=_W + _SETS.format(g="CAST(grouping_id(r_name, c_mktsegment) AS BIGINT)", by=_by))


@query("op_pivot", "SELECT event_type, count(*) FILTER (user_id % 2 = 0) AS even, count(*) FILTER (user_id % 2 = 1) AS odd FROM events GROUP BY event_type")
def pivot(spark, sf_dir):
    side = F.when(F.col("user_id") % 2 == 0, "even").otherwise("odd")
    return load(spark, sf_dir, "events").withColumn("side", side).groupBy("event_type").pivot("side", ["even", "odd"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_unpivot", "SELECT l_returnflag, name, n FROM (SELECT l_returnflag, count(*) AS rows, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag) UNPIVOT (n FOR name IN (rows, suppliers))")
def unpivot(spark, sf_dir):
    a = load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("rows"), F.countDistinct("l_suppkey").alias("suppliers"))
    return a.unpivot("l_returnflag", ["rows", "suppliers"], "name", "n")


# Windows
_sql("op_win_rank", "SELECT c_custkey, CAST(row_number() OVER w AS BIGINT) AS rn, CAST(rank() OVER w AS BIGINT) AS rk, CAST(dense_rank() OVER w AS BIGINT) AS dr, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment, c_custkey)", "customer")
_sql("op_win_ntile", "SELECT event_id, CAST(ntile(5) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS BIGINT) AS part FROM events", "events")
_sql("op_win_running", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS seen FROM events", "events")
_sql("op_win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '6' HOUR PRECEDING AND CURRENT ROW) AS recent FROM events", "events")
_sql("op_win_lag_lead", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)", "orders")
_sql("op_win_first_last", "SELECT o_orderkey, first_value(o_orderkey) OVER w AS first_key, nth_value(o_orderkey, 2) OVER w AS second_key FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", "orders")


@query("op_win_sessions", "WITH g AS (SELECT *, coalesce((ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 2 HOUR)::INT, 1) AS new FROM events), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING)::BIGINT AS session FROM g) SELECT user_id, session, count(*) AS n FROM s GROUP BY ALL")
def win_sessions(spark, sf_dir):
    return joins.sessions(load(spark, sf_dir, "events"), "user_id", "ts", 7200).groupBy("user_id", "session").agg(F.count("*").alias("n"))


# Sorts, limits, samples
_sql("op_sort_multi", "SELECT o_orderkey, o_orderpriority FROM orders ORDER BY o_orderpriority DESC, o_orderkey LIMIT 500", "orders")
_sql("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25", "orders")
_sql("op_limit_offset", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 20", "customer")


@query("op_sort_within", "SELECT l_orderkey, l_shipdate FROM lineitem WHERE l_returnflag = 'A'")
def sort_within(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").where("l_returnflag = 'A'").select("l_orderkey", "l_shipdate").repartition("l_orderkey").sortWithinPartitions("l_shipdate")


@query("op_topk_per_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_group(spark, sf_dir):
    return joins.top_k(load(spark, sf_dir, "orders"), ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], 3).select("o_custkey", "o_orderkey")


@query("op_sample")
def sample(spark, sf_dir):
    return joins.hash_sample(load(spark, sf_dir, "lineitem"), ["l_orderkey", "l_partkey", "l_linenumber"], 5).select("l_orderkey", "l_partkey", "l_linenumber")


# Sets
_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '1-URGENT'"
for _name, _op in (("op_union_all", "UNION ALL"), ("op_intersect", "INTERSECT"), ("op_intersect_all", "INTERSECT ALL"), ("op_except", "EXCEPT"), ("op_except_all", "EXCEPT ALL")):
    _sql(_name, f"{_A} {_op} {_B}", "orders")
_sql("op_distinct", "SELECT DISTINCT c_mktsegment, c_nationkey FROM customer", "customer")


@query("op_union_by_name", "SELECT r_regionkey AS k, r_name AS name FROM region UNION ALL SELECT n_nationkey, n_name FROM nation")
def union_by_name(spark, sf_dir):
    a = load(spark, sf_dir, "region").select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("name"))
    return a.unionByName(load(spark, sf_dir, "nation").select(F.col("n_name").alias("name"), F.col("n_nationkey").alias("k")))


@query("op_drop_duplicates", "SELECT p_brand, p_type FROM part GROUP BY ALL")
def drop_duplicates(spark, sf_dir):
    return load(spark, sf_dir, "part").dropDuplicates(["p_brand", "p_type"]).select("p_brand", "p_type")


@query("op_bits", "SELECT o_orderkey, (o_custkey & 12) AS a, (o_custkey | 3) AS o, xor(o_custkey, 5) AS x, bit_count(o_custkey)::INT AS n, ((o_custkey >> 2) & 1)::INT AS g FROM orders")
def bit_ops(spark, sf_dir):
    k = F.col("o_custkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", k.bitwiseAND(F.lit(12)).alias("a"), k.bitwiseOR(F.lit(3)).alias("o"), k.bitwiseXOR(F.lit(5)).alias("x"), F.bit_count(k).alias("n"), F.getbit(k, F.lit(2)).cast("int").alias("g"))


