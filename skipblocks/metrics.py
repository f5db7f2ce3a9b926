"""Cost measures: rows scanned and needed, response times, balance, coverage."""

from __future__ import annotations

import math
import time
from collections.abc import Sequence
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks.catalog import BlockCatalog
from skipblocks.features import FeatureSet, Feature, featurize
from skipblocks.implication import set_implies
from skipblocks.skipping import TIERS, plan_scan
from skipblocks.workload import Query


def needed_rows(df: DataFrame, queries: Sequence[Query], at_once: int = 40) -> dict[int, int]:
    """Rows that satisfy each query's filter; many queries in one pass."""
    out: dict[int, int] = {}
    for k in range(0, len(queries), at_once):
        some = queries[k : k + at_once]
        row = df.agg(*[F.count_if(q.filter.to_column()).alias(f"q{i}") for i, q in enumerate(some)]).first()
        out |= {q.query_id: row[f"q{i}"] for i, q in enumerate(some)}
    return out


def scan_report(spark: SparkSession, scheme: str, catalog: BlockCatalog, queries: Sequence[Query], needed: dict[int, int], coarse: str | None = None, tiers=TIERS) -> list[tuple]:
    """A row for each query, from the catalog alone."""
    out = []
    for q in queries:
        p = plan_scan(catalog, q.filter, coarse, tiers)
        out.append((q.query_id, q.template, scheme, p.total_rows, p.rows, needed[q.query_id], p.total_blocks, len(p.blocks)))
    return out


REPORT = "query_id long, template string, scheme string, rows_total long, rows_scanned long, rows_needed long, blocks_total int, blocks_scanned int"


def report_frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, REPORT)


def summary(report: DataFrame) -> DataFrame:
    """By scheme: rows scanned, percent of a full scan, rows scanned for each row needed."""
    return report.groupBy("scheme").agg(
        F.sum("rows_scanned").alias("rows_scanned"),
        F.sum("rows_needed").alias("rows_needed"),
        (100 * F.sum("rows_scanned") / F.sum("rows_total")).alias("scan_pct"),
        (F.sum("rows_scanned") / F.greatest(F.sum("rows_needed"), F.lit(1))).alias("scan_ratio"),
        F.max("blocks_total").alias("blocks"),
    )


def vector_growth(df: DataFrame, fs: FeatureSet, grid: Sequence[int]) -> list[tuple[int, int, float]]:
    """(features, distinct vectors, log2 of them); rows are read once, as a shorter vector is a prefix of the bits."""
    return growth_of(featurize(df, fs), grid)


def growth_of(vectors: DataFrame, grid: Sequence[int]) -> list[tuple[int, int, float]]:
    """The same from a table of vectors (fv); each distinct one is cut to every length."""
    row = vectors.select("fv").distinct().agg(*[F.countDistinct(F.col("fv").bitwiseAND(F.lit((1 << m) - 1))).alias(f"m{m}") for m in grid]).first()
    return [(m, row[f"m{m}"], math.log2(max(row[f"m{m}"], 1))) for m in grid]


class Stopwatch:
    """Milliseconds of named stages."""

    def __init__(self):
        self.ms: dict[str, int] = {}

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.ms[name] = self.ms.get(name, 0) + round(1000 * (time.perf_counter() - began))


def time_queries(scans: Sequence[DataFrame], mode: str = "disk") -> int:
    """Milliseconds to run scans to their end. memory: the tables they read are cached by the caller."""
    began = time.perf_counter()
    for df in scans:
        df.write.format("noop").mode("overwrite").save()
    return round(1000 * (time.perf_counter() - began))


def balance(catalog: BlockCatalog) -> tuple[int, int, float, int]:
    """Blocks; rows of the smallest, of the mean and of the largest one."""
    rows = [b.n_rows for b in catalog.blocks]
    return (len(rows), min(rows), sum(rows) / len(rows), max(rows)) if rows else (0, 0, 0.0, 0)


def true_skip(catalog: BlockCatalog, queries: Sequence[Query]) -> int:
    """Rows skipped by the feature tier over the queries, each counted once for a query, however many features prune."""
    return sum(sum(b.n_rows for b in catalog.blocks) - plan_scan(catalog, q.filter, None, ("feature",)).rows for q in queries)


def coverage(fs: FeatureSet, queries: Sequence[Query]) -> float:
    """Share of queries that imply a feature at least."""
    hit = sum(any(set_implies(q.filter, f.filter) for f in fs.features) for q in queries)
    return hit / len(queries) if queries else 0.0


def prefix(fs: FeatureSet, m: int) -> FeatureSet:
    return FeatureSet(tuple(Feature(f.filter, f.weight, f.gain) for f in fs.features[:m]), fs.version)
