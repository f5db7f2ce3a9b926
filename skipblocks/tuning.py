"""Choosing the number of features by cross-validation over the log."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from skipblocks import experiments, metrics
from skipblocks.reduction import month_key
from skipblocks.workload import Query


def cross_validate(spark: SparkSession, df: DataFrame, log: Sequence[Query], grid: Sequence[int], folds: int = 3, min_rows: int = 100) -> DataFrame:
    """(max_features, scan_ratio): the log is cut by time; each part is scanned with features of the others."""
    ordered = sorted(log, key=lambda q: (q.arrival, q.query_id))
    parts = [ordered[k * len(ordered) // folds : (k + 1) * len(ordered) // folds] for k in range(folds)]
    scanned, wanted = dict.fromkeys(grid, 0), 0
    for k, test in enumerate(parts):
        train = [q for j, p in enumerate(parts) if j != k for q in p]
        needed = metrics.needed_rows(df, test)
        wanted += sum(needed.values())
        every = experiments.wide_features(train, max(grid), max(2, len(train) // 100))
        for m in grid:
            c = experiments.feature_catalog(df, metrics.prefix(every, m), min_rows, month_key("o_orderdate"), experiments.WIDE_RANGES)
            scanned[m] += sum(x[4] for x in metrics.scan_report(spark, "", c, test, needed, "o_orderdate"))
    return spark.createDataFrame([(m, scanned[m] / max(wanted, 1)) for m in grid], "max_features int, scan_ratio double")


def choose(report: DataFrame, tolerance: float = 0.02) -> int:
    """The smallest number within that share of the best."""
    rows = sorted((r.max_features, r.scan_ratio) for r in report.collect())
    best = min(x for _, x in rows)
    return next(m for m, x in rows if x <= best * (1 + tolerance))
