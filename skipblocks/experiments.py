"""The experiments: schemes compared, parameters swept, time broken down, analyses ablated.

What a scheme scans depends on its catalog alone, so sweeps build catalogs without moving rows.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks import analyzer, blockmap, clustering, layouts, metrics
from skipblocks.catalog import BlockCatalog, BlockRef
from skipblocks.features import WORD, FeatureSet, featurize
from skipblocks.reduction import count_vectors, day_key, month_key, year_key
from skipblocks.storage import written
from skipblocks.workload import Query

#: Columns that the wide templates filter by value.
WIDE_RANGES = ("o_orderdate", "l_shipdate", "l_discount", "l_quantity", "l_returnflag", "l_linestatus", "c_mktsegment", "r_name", "p_type", "p_brand", "p_size", "o_orderpriority")
EVENT_RANGES = ("ts", "event_type", "user_id", "value")


def _catalog(rows: DataFrame, keys: list[str], fs: FeatureSet, ranges_on: Sequence[str]) -> BlockCatalog:
    aggs = [F.count("*").alias("_n")] + ([F.bit_or("fv").alias("_u")] if len(fs) else [])
    for k, c in enumerate(ranges_on):
        aggs += [F.min(c).alias(f"lo{k}"), F.max(c).alias(f"hi{k}"), F.count_if(F.col(c).isNull()).alias(f"nu{k}")]
    found = rows.groupBy(*keys).agg(*aggs).collect()  # a row for each block
    blocks = [BlockRef(f"{r[keys[0]]}/{k}", str(r[keys[0]]), k, r["_n"], 0, r["_u"] if len(fs) else 0, {c: (r[f"lo{i}"], r[f"hi{i}"], r[f"nu{i}"]) for i, c in enumerate(ranges_on)}) for k, r in enumerate(found)]
    return BlockCatalog({fs.version: fs}, blocks)


def range_catalog(df: DataFrame, key: Column, ranges_on: Sequence[str]) -> BlockCatalog:
    """Catalog of a range layout, whose files need not be written."""
    return _catalog(df.withColumn("_key", key), ["_key"], FeatureSet(()), ranges_on)


def feature_catalog(df: DataFrame, fs: FeatureSet, min_rows: int, part_key: Column, ranges_on: Sequence[str], make=None, engine: str = "nearest") -> BlockCatalog:
    """Catalog of a feature layout, whose files need not be written."""
    if len(fs) > WORD:
        raise ValueError("sweeps take up to 63 features")
    rows = featurize(df, fs)
    return _clustered(rows, count_vectors(rows, part_key), fs, min_rows, part_key, ranges_on, make, engine)


def _clustered(rows: DataFrame, counts: DataFrame, fs: FeatureSet, min_rows: int, part_key: Column, ranges_on: Sequence[str], make=None, engine: str = "nearest", salt: Column | None = None) -> BlockCatalog:
    made = (make(counts) if make else clustering.bottom_up(counts, fs.weights, min_rows, engine)).cache()
    routed = blockmap.route(rows, blockmap.build(made, min_rows), part_key, salt=salt)
    out = _catalog(routed, ["part_key", "block_no", "split"], fs, ranges_on)
    made.unpersist()
    return out


def wide_features(train: Sequence[Query], max_features: int = 15, min_queries: int = 8) -> FeatureSet:
    """Features of the wide log; filters on the dates are left to the coarse partitions and the range tier."""
    return analyzer.analyze(train, max_features, min_queries, ("o_orderdate", "l_shipdate"))


def compare_schemes(spark: SparkSession, df: DataFrame, train: Sequence[Query], test: Sequence[Query], min_rows: int, max_features: int = 15, full: bool = True) -> DataFrame:
    """A report of full scan, daily range, composite range and feature blocks over the wide view."""
    needed = metrics.needed_rows(df, test)
    fs = wide_features(train, max_features)
    daily = range_catalog(df, layouts.daily_key("o_orderdate"), WIDE_RANGES)
    composite = range_catalog(df, layouts.composite_key(), WIDE_RANGES)
    blocks = feature_catalog(df, fs, min_rows, month_key("o_orderdate"), WIDE_RANGES)
    rows = metrics.scan_report(spark, "daily_range", daily, test, needed) + metrics.scan_report(spark, "composite_range", composite, test, needed)
    rows += metrics.scan_report(spark, "feature_blocks", blocks, test, needed, "o_orderdate")
    rows += metrics.scan_report(spark, "blocks_range_tier_only", blocks, test, needed, "o_orderdate", ("partition", "range"))
    if full:
        rows += metrics.scan_report(spark, "full_scan", blocks, test, needed, None, ())
    return metrics.report_frame(spark, rows)


def compare_event_schemes(spark: SparkSession, events: DataFrame, train: Sequence[Query], test: Sequence[Query], min_rows: int, max_features: int = 40) -> DataFrame:
    """The same over the event log: day and event type as ranges, and feature blocks under days."""
    needed = metrics.needed_rows(events, test)
    fs = event_features(train, max_features)
    day_type = range_catalog(events, F.concat_ws("|", day_key("ts"), "event_type"), EVENT_RANGES)
    blocks = feature_catalog(events, fs, min_rows, day_key("ts"), EVENT_RANGES)
    rows = metrics.scan_report(spark, "day_column_range", day_type, test, needed) + metrics.scan_report(spark, "feature_blocks", blocks, test, needed, "ts")
    rows += metrics.scan_report(spark, "full_scan", blocks, test, needed, None, ())
    return metrics.report_frame(spark, rows)


def compare_text_schemes(spark: SparkSession, df: DataFrame, train: Sequence[Query], test: Sequence[Query], min_rows: int, ranges_on: Sequence[str], max_features: int = 15) -> DataFrame:
    """Files sorted by a column with its value ranges, feature blocks, and a full scan, over a table without coarse partitions."""
    needed, fs = metrics.needed_rows(df, test), analyzer.analyze(train, max_features, 3)
    blocks = feature_catalog(df, fs, min_rows, F.lit("all"), ranges_on)
    parts = max(1, len(blocks.blocks))
    ordered = range_catalog(df.repartitionByRange(parts, ranges_on[0]), F.spark_partition_id().cast("string"), ranges_on)
    rows = metrics.scan_report(spark, "sorted_range", ordered, test, needed) + metrics.scan_report(spark, "feature_blocks", blocks, test, needed)
    rows += metrics.scan_report(spark, "blocks_range_tier_only", blocks, test, needed, None, ("range",)) + metrics.scan_report(spark, "full_scan", blocks, test, needed, None, ())
    return metrics.report_frame(spark, rows)


def response_times(spark: SparkSession, df: DataFrame, train: Sequence[Query], test: Sequence[Query], min_rows: int, max_features: int = 15) -> DataFrame:
    """(scheme, mode, ms, pct_of_full): a log's queries run to their end over layouts written alike. disk: from files.
    memory: from a cached copy of the same files, whose batches are of a block's size and are skipped by block."""
    ranges = ("o_orderdate", "l_shipdate", "l_quantity", "l_returnflag", "r_name", "c_mktsegment")
    tables = {
        "daily_range": layouts.range_layout(df, layouts.daily_key("o_orderdate"), ranges),
        "feature_blocks": layouts.feature_blocks(df, wide_features(train, max_features), min_rows, "o_orderdate", year_key("o_orderdate"), ranges),
    }
    whole = written(df, "whole")
    tiers = {"daily_range": ("range",), "feature_blocks": ("partition", "feature", "range")}
    found = [("full_scan", "disk", metrics.time_queries([whole.where(q.filter.to_column()) for q in test]))]
    found += [(n, "disk", metrics.time_queries([t.scan(q.filter, tiers[n]) for q in test])) for n, t in tables.items()]
    with layouts.batches_of(spark, min_rows):
        kept = whole.cache()
        kept.count()
        found.append(("full_scan", "memory", metrics.time_queries([kept.where(q.filter.to_column()) for q in test])))
        kept.unpersist()
        for n, t in tables.items():
            kept = t.keyed().cache()
            kept.count()
            found.append((n, "memory", metrics.time_queries([t.scan_cached(kept, q.filter, tiers[n]) for q in test])))
            kept.unpersist()
    full = {mode: ms for n, mode, ms in found if n == "full_scan"}
    return spark.createDataFrame([(n, mode, ms, 100.0 * ms / max(1, full[mode])) for n, mode, ms in found], "scheme string, mode string, ms long, pct_of_full double")


def event_features(train: Sequence[Query], max_features: int = 40, min_queries: int = 5) -> FeatureSet:
    return analyzer.analyze(train, max_features, min_queries, ("ts",))


def sweep_min_rows(spark: SparkSession, df: DataFrame, train, test, grid: Sequence[int], max_features: int = 15) -> DataFrame:
    """(min_rows, blocks, scan_pct, scan_ratio)."""
    needed, fs, out = metrics.needed_rows(df, test), wide_features(train, max_features), []
    for m in grid:
        c = feature_catalog(df, fs, m, month_key("o_orderdate"), WIDE_RANGES)
        r = metrics.scan_report(spark, "", c, test, needed, "o_orderdate")
        out.append((m, len(c.blocks), 100 * sum(x[4] for x in r) / max(1, sum(x[3] for x in r)), sum(x[4] for x in r) / max(1, sum(x[5] for x in r))))
    return spark.createDataFrame(out, "min_rows int, blocks int, scan_pct double, scan_ratio double")


def sweep_features(spark: SparkSession, df: DataFrame, train, test, grid: Sequence[int], min_rows: int, events: bool = False) -> DataFrame:
    """(max_features, features, vectors, blocks, scan_pct, scan_ratio)."""
    every = event_features(train, max(grid)) if events else wide_features(train, max(grid))
    needed, out = metrics.needed_rows(df, test), []
    key, ranges, coarse = (day_key("ts"), EVENT_RANGES, "ts") if events else (month_key("o_orderdate"), WIDE_RANGES, "o_orderdate")
    if len(every) > WORD:
        raise ValueError("sweeps take up to 63 features")
    # A shorter vector is a prefix of the bits, so rows are read once for the longest, with what blocks need of them.
    kept = featurize(df, every).select(F.coalesce(key.cast("string"), F.lit("none")).alias("part_key"), "fv", F.xxhash64(*df.columns).alias("salt"), *ranges)
    rows = written(kept, "vectors")
    longest = written(count_vectors(rows, "part_key"), "counts")
    growth = {m: n for m, n, _ in metrics.growth_of(longest, [min(m, len(every)) for m in grid])}
    for m in grid:
        fs = metrics.prefix(every, m)
        short = F.col("fv").bitwiseAND(F.lit(fs.full)).alias("fv")
        counts = longest.groupBy("part_key", short).agg(F.sum("n").alias("n"))
        c = _clustered(rows.select("part_key", short, "salt", *ranges), counts, fs, min_rows, F.col("part_key"), ranges, salt=F.col("salt"))
        r = metrics.scan_report(spark, "", c, test, needed, coarse)
        out.append((m, len(fs), growth[min(m, len(every))], len(c.blocks), 100 * sum(x[4] for x in r) / max(1, sum(x[3] for x in r)), sum(x[4] for x in r) / max(1, sum(x[5] for x in r))))
    return spark.createDataFrame(out, "max_features int, features int, vectors long, blocks int, scan_pct double, scan_ratio double")


def time_breakdown(spark: SparkSession, df: DataFrame, train, min_rows: int, max_features: int = 15) -> dict[str, int]:
    """Milliseconds of analysis, featurising with reduction, clustering, shuffle and catalog for the rows given."""
    watch = metrics.Stopwatch()
    with watch.stage("analyze"):
        fs = wide_features(train, max_features)
    rows = featurize(df, fs)
    with watch.stage("featurize_reduce"):
        counts = count_vectors(rows).cache()
        counts.count()
    with watch.stage("partition"):
        made = clustering.bottom_up(counts, fs.weights, min_rows).cache()
        made.count()
    root = layouts.fresh(spark, "timed")
    with watch.stage("shuffle"):
        layouts.write_blocks(blockmap.route(rows, blockmap.build(made, min_rows), F.lit("all")), root, df.columns, made.select("block_no").distinct().count())
    with watch.stage("catalog"):
        layouts.open_blocks(spark, root, df.schema, fs, min_rows, None, None, ["o_orderdate"])
    for x in (counts, made):
        x.unpersist()
    return watch.ms


def ablations(spark: SparkSession, df: DataFrame, train, test, min_rows: int, max_features: int = 15, min_queries: int = 8) -> DataFrame:
    """Feature blocks as they are, with other feature choices, and with other ways to group vectors."""
    dates = ("o_orderdate", "l_shipdate")
    w = analyzer.Workload(train, dates)
    sets = analyzer.mine(w, min_queries)
    raw = analyzer.mine(w, min_queries, raw=True)
    fs = analyzer.select_features(w, analyzer.drop_redundant(w, sets, min_queries), max_features)
    choices = {"feature_blocks": fs, "closed_sets": analyzer.as_features(w, sets, analyzer.closed(sets), max_features), "maximal_sets": analyzer.as_features(w, sets, analyzer.maximal(sets), max_features), "no_augmentation": analyzer.select_features(w, analyzer.drop_redundant(w, raw, min_queries), max_features)}
    needed, rows, key = metrics.needed_rows(df, test), [], month_key("o_orderdate")
    for name, own in choices.items():
        rows += metrics.scan_report(spark, name, feature_catalog(df, own, min_rows, key, WIDE_RANGES), test, needed, "o_orderdate")
    for name, make in (("random_blocks", lambda c: clustering.random_blocks(c, min_rows)), ("kmeans_blocks", lambda c: clustering.kmeans_blocks(c, len(fs), min_rows))):
        rows += metrics.scan_report(spark, name, feature_catalog(df, fs, min_rows, key, WIDE_RANGES, make), test, needed, "o_orderdate")
    return metrics.report_frame(spark, rows)
