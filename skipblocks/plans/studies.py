"""The experiments as queries, at the size of the folder they are given. Their rows are reports."""

from __future__ import annotations

from skipblocks import experiments, metrics, tuning, workload
from skipblocks.plans.registry import query
from skipblocks.storage import written
from skipblocks.tables import load, wide


def _min_rows(df, parts: int = 80, share: float = 0.0065) -> int:
    """The published share of a coarse partition."""
    return max(20, int(df.count() / parts * share))


def _wide(spark, sf_dir):
    """The wide view written once, as sweeps read it many times; scans of it read the columns that they need."""
    return written(wide(spark, sf_dir), "wide")


@query("x1_schemes_uniform")
def x1(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return metrics.summary(experiments.compare_schemes(spark, df, workload.generate(100, 1), workload.generate(10, 2), _min_rows(df)))


@query("x2_schemes_skewed")
def x2(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return metrics.summary(experiments.compare_schemes(spark, df, workload.generate(100, 1, 3.0), workload.generate(10, 2, 3.0), _min_rows(df)))


@query("x3_min_rows")
def x3(spark, sf_dir):
    df = _wide(spark, sf_dir)
    n = df.count() / 80
    grid = sorted({max(2, int(n * s)) for s in (0.00065, 0.0065, 0.026, 0.1)})
    return experiments.sweep_min_rows(spark, df, workload.generate(100, 1), workload.generate(10, 2), grid)


@query("x4_max_features")
def x4(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return experiments.sweep_features(spark, df, workload.generate(100, 1), workload.generate(10, 2), (1, 2, 5, 10, 15, 20, 30, 40), _min_rows(df))


@query("x5_time_breakdown")
def x5(spark, sf_dir):
    df = wide(spark, sf_dir).where("o_orderdate < timestamp_ntz'1996-01-01 00:00:00'")
    ms = experiments.time_breakdown(spark, df, workload.generate(100, 1), 100)
    return spark.createDataFrame(list(ms.items()), "stage string, ms long")


def _events(spark, sf_dir):
    log = workload.event_log(735)
    df = load(spark, sf_dir, "events").where("ts >= timestamp_ntz'2024-01-24 00:00:00'")
    return df, *workload.split(log, 674), max(5, int(df.count() / 7 * 0.02))


@query("x6_event_schemes")
def x6(spark, sf_dir):
    df, train, test, least = _events(spark, sf_dir)
    return metrics.summary(experiments.compare_event_schemes(spark, df, train, test, least))


@query("x7_event_features")
def x7(spark, sf_dir):
    df, train, test, least = _events(spark, sf_dir)
    return experiments.sweep_features(spark, df, train, test, (2, 5, 10, 20, 40, 60), least, events=True)


@query("x8_log_curves")
def x8(spark, sf_dir):
    from pyspark.sql import functions as F

    from skipblocks import loganalysis

    log = workload.frame(spark, workload.event_log(8664, fresh_share=0.1))
    a = loganalysis.commonality(log).select(F.lit("commonality").alias("curve"), F.col("filter_share").alias("x"), F.col("query_share").alias("y"))
    return a.union(loganalysis.stability(log).select(F.lit("stability"), "prefix_share", "query_share"))


@query("x10_ablations")
def x10(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return metrics.summary(experiments.ablations(spark, df, workload.generate(100, 1), workload.generate(10, 2), _min_rows(df)))


@query("tuning_cross_validation")
def cross_validation(spark, sf_dir):
    df = _wide(spark, sf_dir)
    return tuning.cross_validate(spark, df, workload.generate(20, 5), (2, 5, 10, 15), 2, _min_rows(df))
