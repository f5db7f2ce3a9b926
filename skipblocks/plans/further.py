"""Upkeep policies, derived tables, look-ups of many phrases, and the experiments on text tables, correlated dates,
skewed sweeps, one month and response times."""

from __future__ import annotations

from datetime import datetime

from pyspark.sql import functions as F

from skipblocks import analyzer, catalog, experiments, layouts, maintenance, metrics, objective, workload
from skipblocks import predicates as P
from skipblocks.features import Feature, FeatureSet
from skipblocks.plans.answers import leans_up
from skipblocks.plans.blocking import SIX
from skipblocks.plans.registry import query
from skipblocks.plans.studies import _min_rows, _wide
from skipblocks.plans.upkeep import _GONE, _NEW, _OLD, _Q, _SUM, _WHOLE, RANGES, _answer, _base, _parts
from skipblocks.reduction import year_key
from skipblocks.storage import written
from skipblocks.tables import WIDE_SQL, load, wide

# Upkeep policies


@query("mt_compact_at_50", _WHOLE)
def compact_at_50(spark, sf_dir):
    """Rows arrive in small tail blocks; the fiftieth sets compaction off."""
    old, new = _parts(spark, sf_dir)
    table = maintenance.insert(_base(spark, sf_dir, old), new, max(1, new.count() // 60))
    return _answer(maintenance.compact_if(table, 50))


@query("mt_rebuild_on_decay", _WHOLE)
def rebuild_on_decay(spark, sf_dir):
    """Blocks are made again once their value for a row has fallen below nine tenths of what it was."""
    old, new = _parts(spark, sf_dir)
    table = maintenance.insert(_base(spark, sf_dir, old), new)
    return _answer(maintenance.rebuild_if(table, 0.9))


@query("mt_delete_then_insert", f"WITH wide AS ({WIDE_SQL}) SELECT {_SUM} FROM wide WHERE {_Q.sql('duck')} AND NOT ({_GONE.sql('duck')} AND {_OLD.sql('duck')})")
def delete_then_insert(spark, sf_dir):
    old, new = _parts(spark, sf_dir)
    return _answer(maintenance.insert(maintenance.delete(_base(spark, sf_dir, old), _GONE), new))


@query("fb_fold_leftover", _WHOLE)
def fold_leftover(spark, sf_dir):
    """Vectors left over when clustering ends join the block that they cost least, in place of a block of their own."""
    return _answer(layouts.feature_blocks(wide(spark, sf_dir), SIX, 1000, "o_orderdate", year_key("o_orderdate"), RANGES, fold_leftover=True))


# Tables derived from others, and what a catalog may hold besides

_CUBED = ("l_returnflag", "l_linestatus", "r_name")


@query("fb_blocked_cube", f"WITH wide AS ({WIDE_SQL}), c AS (SELECT l_returnflag, l_linestatus, r_name, count(*) AS n FROM wide GROUP BY CUBE (l_returnflag, l_linestatus, r_name)) SELECT * FROM c WHERE l_returnflag = 'R' AND n > 100")
def blocked_cube(spark, sf_dir):
    """A cube is a table like any other: its rows go to blocks by the filters of those who ask it."""
    cells = wide(spark, sf_dir).cube(*_CUBED).agg(F.count("*").alias("n"))
    fs = FeatureSet((Feature(P.conjunction(P.eq("l_returnflag", "R")), 3), Feature(P.conjunction(P.cmp("n", ">", 100)), 2), Feature(P.conjunction(P.eq("r_name", "ASIA")), 1)))
    return layouts.feature_blocks(cells, fs, 5).scan(P.conjunction(P.eq("l_returnflag", "R"), P.cmp("n", ">", 100)))


@query("fb_small_aggregates", f"WITH wide AS ({WIDE_SQL}) SELECT year(o_orderdate)::VARCHAR AS part_key, count(*) AS n_rows, sum(l_quantity)::DOUBLE AS quantity FROM wide GROUP BY ALL")
def small_aggregates(spark, sf_dir):
    """Sums kept for each block answer a report by coarse partition without a look at rows."""
    table = _base(spark, sf_dir, wide(spark, sf_dir))
    kept = catalog.aggregates(spark, table.root, table.schema, ["l_quantity"])
    return kept.groupBy(F.regexp_extract("path", "part_key=([^/]+)/", 1).alias("part_key")).agg(F.sum("n_rows").alias("n_rows"), F.sum("sum_l_quantity").cast("double").alias("quantity"))


_SPANS = [(k, workload.month_start(k), workload.add_months(workload.month_start(k), 3)) for k in range(72)]
_SPANS_SQL = ", ".join(f"({k}, TIMESTAMP '{a}', TIMESTAMP '{b}')" for k, a, b in _SPANS)


@query(
    "sk_queries_within",
    f"""WITH w AS ({WIDE_SQL}), days AS (SELECT count(*) AS n, min(o_orderdate) AS lo, max(o_orderdate) AS hi FROM w GROUP BY strftime(o_orderdate, '%Y-%m-%d')),
    s AS (SELECT k, sum(n) AS rows_scanned FROM (VALUES {_SPANS_SQL}) AS q(k, a, b) JOIN days ON lo < b AND hi >= a GROUP BY k)
    SELECT count(*) FILTER (rows_scanned * 27 <= (SELECT count(*) FROM w)) AS n_queries FROM s""",
)
def queries_within(spark, sf_dir):
    """How many of 72 queries over three months each end within a budget of a 27th of the rows."""
    rows = wide(spark, sf_dir)
    days = experiments.range_catalog(rows, layouts.daily_key("o_orderdate"), ("o_orderdate",))
    log = [workload.Query(k, "span", P.conjunction(P.between("o_orderdate", a, b, True)), a) for k, a, b in _SPANS]
    report = metrics.scan_report(spark, "daily_range", days, log, dict.fromkeys(range(len(log)), 0))
    return objective.queries_within(metrics.report_frame(spark, report), days.n_rows // 27)


# Contamination look-up

#: Phrases of an item are what stands between marks, if it has five words or more.
_MARKS, _WORDS = r"[.,;:!?\n]+", 5
#: Phrases that one scan's filter holds; more of them take more scans.
AT_ONCE = 500


def phrases(spark, sf_dir) -> list[str]:
    parts = load(spark, sf_dir, "benchmark").select(F.explode(F.split("text", _MARKS)).alias("p")).select(F.trim("p").alias("p")).distinct()
    long = parts.where(F.length(F.regexp_replace("p", "[^ ]", "")) >= _WORDS - 1)
    return sorted(r.p for r in long.collect())  # a benchmark's own phrases, known to be few beside a corpus


def _holds(some: list[str]) -> P.Conjunction:
    return P.conjunction(P.any_of(*[P.like("text", f"%{p}%") for p in some]))


@query(
    "txt_d3_benchmark",
    f"""WITH b AS (SELECT DISTINCT trim(p) AS phrase FROM (SELECT unnest(regexp_split_to_array(text, '{_MARKS}')) AS p FROM benchmark) WHERE length(regexp_replace(trim(p), '[^ ]', '', 'g')) >= {_WORDS - 1})
    SELECT DISTINCT doc_id FROM documents, b WHERE contains(text, phrase)""",
)
def contaminated(spark, sf_dir):
    """Documents that hold a phrase of any benchmark item. Blocks by groups of phrases; one scan a group."""
    every = phrases(spark, sf_dir)
    groups = [_holds(every[k : k + AT_ONCE]) for k in range(0, len(every), AT_ONCE)]
    docs = load(spark, sf_dir, "documents")
    if not groups:
        return docs.select("doc_id").limit(0)
    table = layouts.feature_blocks(docs, FeatureSet(tuple(Feature(c, 1) for c in groups)), 50)
    found = table.scan(groups[0]).select("doc_id")
    for c in groups[1:]:
        found = found.union(table.scan(c).select("doc_id"))
    return found.distinct()


# Experiments


@query("x3_min_rows_skewed")
def x3_skewed(spark, sf_dir):
    df = _wide(spark, sf_dir)
    n = df.count() / 80
    grid = sorted({max(2, int(n * s)) for s in (0.00065, 0.0065, 0.026, 0.1)})
    return experiments.sweep_min_rows(spark, df, workload.generate(100, 1, 3.0), workload.generate(10, 2, 3.0), grid)


@query("x4_max_features_skewed")
def x4_skewed(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return experiments.sweep_features(spark, df, workload.generate(100, 1, 3.0), workload.generate(10, 2, 3.0), (1, 2, 5, 10, 15, 20, 30, 40), _min_rows(df))


@query("x5_month_breakdown")
def x5_month(spark, sf_dir):
    """One coarse partition of the published size class, a month, stage by stage."""
    df = wide(spark, sf_dir).where("o_orderdate >= timestamp_ntz'1996-01-01 00:00:00' and o_orderdate < timestamp_ntz'1996-02-01 00:00:00'")
    return spark.createDataFrame(list(experiments.time_breakdown(spark, df, workload.generate(100, 1), 10).items()), "stage string, ms long")


@query("x9_text_features")
def x9(spark, sf_dir):
    """String and function filters, mined from logs over four tables: what blocks skip that value ranges can't."""
    spark.udf.register("leans_up", leans_up)
    out = None
    for name, ranges in (("documents", ("n_chars", "lang", "source")), ("pages", ("url",)), ("conversations", ("role",)), ("embeddings", ("label",))):
        df = load(spark, sf_dir, name)
        log = workload.text_log(name, 120, 3, phrases(spark, sf_dir))
        train, test = log[:100], log[100:]
        report = experiments.compare_text_schemes(spark, df, train, test, max(10, df.count() // 50), ranges)
        rows = metrics.summary(report).select(F.lit(name).alias("table"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


def correlated(spark, sf_dir):
    """The wide view with a ship date 1 to 121 days after the order date, by a hash of the line's key."""
    days = F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(121)) + 1
    shifted = F.col("o_orderdate").cast("timestamp_ntz") + F.make_dt_interval(days.cast("int"))
    rows = wide(spark, sf_dir)
    return rows.withColumn("l_shipdate", shifted.cast(rows.schema["l_shipdate"].dataType))


@query("x12_correlated_dates")
def x12(spark, sf_dir):
    """The schemes by template where ship dates follow order dates, as months can then serve both."""
    df = written(correlated(spark, sf_dir), "correlated")
    report = experiments.compare_schemes(spark, df, workload.generate(100, 1), workload.generate(10, 2), _min_rows(df))
    return report.groupBy("scheme", "template").agg((100 * F.sum("rows_scanned") / F.sum("rows_total")).alias("scan_pct"), F.sum("rows_needed").alias("rows_needed"))


@query("x11_response_times")
def x11(spark, sf_dir):
    """Milliseconds of a log's queries by scheme, from files and from memory, and their share of the full scan's."""
    df = wide(spark, sf_dir)
    return experiments.response_times(spark, df, workload.generate(100, 1), workload.generate(1, 2), _min_rows(df, 7))


@query("wl_cost_weights")
def cost_weights(spark, sf_dir):
    """Features that weigh what their queries cost, rows needed, in place of how many these are."""
    log = workload.generate(20, 5)
    needed = metrics.needed_rows(_wide(spark, sf_dir), log)
    w = analyzer.Workload(log, ("o_orderdate", "l_shipdate"))
    kept = analyzer.drop_redundant(w, analyzer.mine(w, 4), 4)
    return analyzer.features_frame(spark, analyzer.select_features(w, kept, 10, query_cost=[needed[q.query_id] for q in log]))
