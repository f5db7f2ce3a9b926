"""What a layout is worth: rows times weight of the features that prune their block."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bit_weight(vector: int, weights: Sequence[int]) -> int:
    return sum(w for k, w in enumerate(weights) if vector >> k & 1)


def block_value(union: int, rows: int, weights: Sequence[int]) -> int:
    return rows * (sum(weights) - bit_weight(union, weights))


def layout_value(blocks: Iterable[tuple[int, int]], weights: Sequence[int]) -> int:
    """blocks: (union vector, rows)."""
    return sum(block_value(u, n, weights) for u, n in blocks)


def merge_delta(a: tuple[int, int], b: tuple[int, int], weights: Sequence[int]) -> int:
    """Change of the layout's value if two blocks (union, rows) become one; never positive."""
    return -(a[1] * bit_weight(b[0] & ~a[0], weights) + b[1] * bit_weight(a[0] & ~b[0], weights))


def value_column(union: Column, rows: Column, weights: Sequence[int]) -> Column:
    """block_value as a column expression, for up to 63 features."""
    out = F.lit(0).cast("long")
    for k, w in enumerate(weights):
        out = out + F.when(F.getbit(union, F.lit(k)) == 0, F.lit(int(w))).otherwise(F.lit(0))
    return rows * out


def block_values(blocks: DataFrame, weights: Sequence[int]) -> DataFrame:
    """blocks with union_vec (long) and n_rows, and their value."""
    return blocks.withColumn("value", value_column(F.col("union_vec"), F.col("n_rows"), weights))


def queries_within(rows_per_query: DataFrame, budget_rows: int) -> DataFrame:
    """How many queries scan at most so many rows. rows_per_query: (query_id, rows_scanned)."""
    return rows_per_query.agg(F.count_if(F.col("rows_scanned") <= budget_rows).alias("n_queries"))
