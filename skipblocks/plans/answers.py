"""Answers through the skipping scan: the wide templates, the event log's, and text, page and vector tables'."""

from __future__ import annotations

import random
from datetime import datetime

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import BooleanType

from skipblocks import analyzer, layouts, workload
from skipblocks import predicates as P
from skipblocks.features import Feature, FeatureSet
from skipblocks.layouts import BlockedTable
from skipblocks.plans.blocking import SIX
from skipblocks.plans.registry import query
from skipblocks.reduction import day_key, year_key
from skipblocks.tables import WIDE_SQL, load, wide

_TABLES: dict[tuple, BlockedTable] = {}
RANGES = ("o_orderdate", "l_shipdate", "l_discount", "l_quantity", "l_returnflag", "c_mktsegment", "r_name", "p_type")


def _once(spark, sf_dir, name, make) -> BlockedTable:
    """A blocked table for a session and folder; later queries of the session find it made."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _TABLES:
        _TABLES[key] = make()
    return _TABLES[key]


def blocked_wide(spark, sf_dir) -> BlockedTable:
    def make():
        fs = analyzer.analyze(workload.generate(100, 1), 15, 8, ("o_orderdate", "l_shipdate"))
        return layouts.feature_blocks(wide(spark, sf_dir), fs, 2000, "o_orderdate", year_key("o_orderdate"), RANGES)

    return _once(spark, sf_dir, "wide", make)


def flagship(spark, sf_dir) -> DataFrame:
    """Few features, blocks by year, and one template through the scan."""
    table = layouts.feature_blocks(wide(spark, sf_dir), SIX, 200, "o_orderdate", year_key("o_orderdate"), RANGES)
    return _answer("w10", table.scan(FILTERS["w10"]))


FILTERS = {t: make(random.Random(11), 0.0) for t, make in workload.TEMPLATES.items()}
REVENUE = "CAST(SUM(CAST(ROUND(l_extendedprice * (1 - l_discount), 4) AS DECIMAL(24,4))) AS DOUBLE)"
#: What each template keeps of the rows of its filter; the same text runs on both engines.
ANSWERS = {
    "w3": f"SELECT l_orderkey, {REVENUE} AS revenue FROM t GROUP BY l_orderkey ORDER BY revenue DESC, l_orderkey LIMIT 10",
    "w5": f"SELECT n_name, {REVENUE} AS revenue FROM t GROUP BY n_name",
    "w6": "SELECT CAST(SUM(CAST(ROUND(l_extendedprice * l_discount, 4) AS DECIMAL(24,4))) AS DOUBLE) AS revenue FROM t",
    "w8": f"SELECT CAST(YEAR(o_orderdate) AS INT) AS o_year, s_n_name, {REVENUE} AS revenue FROM t GROUP BY YEAR(o_orderdate), s_n_name",
    "w10": f"SELECT o_custkey, n_name, {REVENUE} AS revenue FROM t GROUP BY o_custkey, n_name ORDER BY revenue DESC, o_custkey LIMIT 20",
    "w12": "SELECT l_returnflag, COUNT(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 END) AS high, COUNT(CASE WHEN o_orderpriority NOT IN ('1-URGENT', '2-HIGH') THEN 1 END) AS low FROM t GROUP BY l_returnflag",
    "w14": "SELECT CAST(SUM(CASE WHEN p_type = 'PROMO' THEN CAST(ROUND(l_extendedprice * (1 - l_discount), 4) AS DECIMAL(24,4)) ELSE 0 END) AS DOUBLE) AS promo, " + REVENUE + " AS revenue FROM t",
    "w19": f"SELECT COUNT(*) AS n, {REVENUE} AS revenue FROM t",
}


def _answer(name: str, rows: DataFrame) -> DataFrame:
    return rows.sparkSession.sql(ANSWERS[name].replace("FROM t", "FROM {t}"), t=rows)


def _register(name: str) -> None:
    @query(name, f"WITH wide AS ({WIDE_SQL}), t AS (SELECT * FROM wide WHERE {FILTERS[name].sql('duck')}) {ANSWERS[name]}")
    def run(spark, sf_dir):
        return _answer(name, blocked_wide(spark, sf_dir).scan(FILTERS[name]))


for _name in ANSWERS:
    _register(_name)

_DAYS = P.between("ts", datetime(2024, 1, 24), datetime(2024, 1, 29), True)
_UDF_DUCK = "(value > 50 AND json_extract_string(props, '$.k')::INT % 2 = 0)"
EVENT_FILTERS = {
    "log_g1": P.conjunction(_DAYS, P.eq("event_type", "error")),
    "log_g2": P.conjunction(_DAYS, P.isin("event_type", ("purchase", "signup")), P.cmp("value", ">", 50.0)),
    "log_g3": P.conjunction(_DAYS, P.eq("user_id", 7)),
    "log_g4": P.conjunction(_DAYS, P.between("value", 10.0, 20.0)),
    "log_g5": P.conjunction(_DAYS, P.eq("get_json_object(props, '$.k')", "7")),
    "log_g6": P.conjunction(_DAYS, P.eq("event_type", "click"), P.between("hour(ts)", 9, 17)),
    "log_g7": P.conjunction(_DAYS, P.like("props", '%"k": 1%')),
    "log_g8": P.conjunction(_DAYS, P.eq("event_type", "purchase"), P.udf("large_even", "value", "props", duck=_UDF_DUCK)),
    "log_g9": P.conjunction(_DAYS),
}
EVENT_ANSWERS = {
    "log_g1": "SELECT CAST(HOUR(ts) AS INT) AS h, COUNT(*) AS n FROM t GROUP BY HOUR(ts)",
    "log_g2": "SELECT event_type, COUNT(*) AS n, CAST(SUM(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total FROM t GROUP BY event_type",
    "log_g3": "SELECT event_id, ts, value FROM t ORDER BY ts DESC, event_id LIMIT 20",
    "log_g4": "SELECT COUNT(*) AS n, MIN(value) AS lo, MAX(value) AS hi, CAST(ROUND(PERCENTILE_CONT(0.5) WITHIN GROUP (ORDER BY value), 4) AS DOUBLE) AS median, CAST(ROUND(PERCENTILE_CONT(0.9) WITHIN GROUP (ORDER BY value), 4) AS DOUBLE) AS p90 FROM t",
    "log_g5": "SELECT COUNT(DISTINCT user_id) AS users FROM t",
    "log_g6": "SELECT user_id, COUNT(*) AS n FROM t GROUP BY user_id ORDER BY n DESC, user_id LIMIT 10",
    "log_g7": "SELECT COUNT(*) AS n FROM t",
    "log_g8": "SELECT COUNT(*) AS n, CAST(SUM(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total FROM t",
    "log_g9": "SELECT event_type, COUNT(*) AS n FROM t GROUP BY event_type",
}


@pandas_udf(BooleanType())
def large_even(value, props):
    import json

    return (value > 50) & props.map(lambda p: json.loads(p)["k"] % 2 == 0)


def blocked_events(spark, sf_dir) -> BlockedTable:
    spark.udf.register("large_even", large_even)

    def make():
        own = [P.conjunction(*[p for p in c.predicates if "ts" not in p.columns]) for c in EVENT_FILTERS.values()]
        fs = FeatureSet(tuple(Feature(c, 10) for c in own if c.predicates))
        rows = load(spark, sf_dir, "events")
        return layouts.feature_blocks(rows, fs, 100, "ts", day_key("ts"), ("ts", "value", "event_type"))

    return _once(spark, sf_dir, "events", make)


def _register_event(name: str) -> None:
    where = EVENT_FILTERS[name].sql("duck").replace("get_json_object", "json_extract_string")

    @query(name, f"WITH t AS (SELECT * FROM events WHERE {where}) {EVENT_ANSWERS[name]}")
    def run(spark, sf_dir):
        rows = blocked_events(spark, sf_dir).scan(EVENT_FILTERS[name])
        return spark.sql(EVENT_ANSWERS[name].replace("FROM t", "FROM {t}"), t=rows)


for _name in EVENT_ANSWERS:
    _register_event(_name)

TEXT_FILTERS = {
    "documents": (P.conjunction(P.eq("lang", "en")), P.conjunction(P.isin("source", ("src1", "src2", "src3")), P.cmp("n_chars", ">", 1000)), P.conjunction(P.like("text", "%License%"))),
    "pages": (P.conjunction(P.like("url", "https://%"), P.like("url", "%/en/%")),),
    "conversations": (P.conjunction(P.eq("role", "assistant"), P.cmp("length(text)", ">", 200)),),
    "embeddings": (P.conjunction(P.eq("label", 3), P.udf("leans_up", "embedding", duck="(embedding[1]::DOUBLE + embedding[2]::DOUBLE > 0.1)")),),
}


@pandas_udf(BooleanType())
def leans_up(embedding):
    return embedding.map(lambda v: float(v[0]) + float(v[1]) > 0.1)


def blocked_texts(spark, sf_dir, name) -> BlockedTable:
    """String and function filters: no value range can serve them, so the feature tier alone does."""
    spark.udf.register("leans_up", leans_up)
    fs = FeatureSet(tuple(Feature(c, 10) for c in TEXT_FILTERS[name]))
    return _once(spark, sf_dir, name, lambda: layouts.feature_blocks(load(spark, sf_dir, name), fs, 50))


def _where(name: str, k: int = 0) -> str:
    return TEXT_FILTERS[name][k].sql("duck")


@query("txt_d1", f"SELECT source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents JOIN labels USING (doc_id) WHERE {_where('documents')} AND quality = 1 GROUP BY source")
def d1(spark, sf_dir):
    rows = blocked_texts(spark, sf_dir, "documents").scan(TEXT_FILTERS["documents"][0])
    good = load(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return rows.join(good, "doc_id").groupBy("source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("txt_d2", f"SELECT lang, count(*) AS n FROM documents WHERE {_where('documents', 1)} GROUP BY lang")
def d2(spark, sf_dir):
    return blocked_texts(spark, sf_dir, "documents").scan(TEXT_FILTERS["documents"][1]).groupBy("lang").agg(F.count("*").alias("n"))


@query("txt_d3", f"SELECT doc_id FROM documents WHERE {_where('documents', 2)}")
def d3(spark, sf_dir):
    return blocked_texts(spark, sf_dir, "documents").scan(TEXT_FILTERS["documents"][2]).select("doc_id")


@query("txt_d4", f"SELECT regexp_extract(url, 'https://([^/]+)/', 1) AS host, count(*) AS n FROM pages WHERE {_where('pages')} GROUP BY host")
def d4(spark, sf_dir):
    return blocked_texts(spark, sf_dir, "pages").scan(TEXT_FILTERS["pages"][0]).groupBy(F.regexp_extract("url", "https://([^/]+)/", 1).alias("host")).agg(F.count("*").alias("n"))


@query("txt_d5", f"SELECT conv_id, count(*) AS turns FROM conversations WHERE {_where('conversations')} GROUP BY conv_id")
def d5(spark, sf_dir):
    return blocked_texts(spark, sf_dir, "conversations").scan(TEXT_FILTERS["conversations"][0]).groupBy("conv_id").agg(F.count("*").alias("turns"))


@query("txt_d6", f"SELECT vec_id FROM embeddings WHERE {_where('embeddings')}")
def d6(spark, sf_dir):
    return blocked_texts(spark, sf_dir, "embeddings").scan(TEXT_FILTERS["embeddings"][0]).select("vec_id")
