"""From rows to distinct vectors with counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skipblocks.features import to_words


def month_key(column: str) -> Column:
    return F.date_format(F.col(column), "yyyy-MM")


def year_key(column: str) -> Column:
    return F.date_format(F.col(column), "yyyy")


def day_key(column: str) -> Column:
    return F.date_format(F.col(column), "yyyy-MM-dd")


def count_vectors(featurized: DataFrame, part_key: Column | str | None = None, name: str = "fv") -> DataFrame:
    """(part_key, fv, n). Counts are summed where rows are before the one, small, shuffle."""
    key = F.lit("all") if part_key is None else F.col(part_key) if isinstance(part_key, str) else part_key
    return featurized.select(F.coalesce(key.cast("string"), F.lit("none")).alias("part_key"), F.col(name).alias("fv")).groupBy("part_key", "fv").agg(F.count("*").alias("n"))


def distinct_vectors(featurized: DataFrame, name: str = "fv", exact: bool = True) -> int:
    """How many distinct vectors; ``exact=False`` estimates it without a shuffle of vectors, as a check beforehand."""
    return featurized.agg((F.countDistinct if exact else F.approx_count_distinct)(name)).first()[0]


def joined_vectors(counts: DataFrame, name: str) -> Column:
    """An aggregate: the OR of vectors, which are longs or arrays of them."""
    if dict(counts.dtypes)[name] == "bigint":
        return F.bit_or(name)
    words = counts.select(F.max(F.size(name))).first()[0] or 1
    return F.array(*[F.bit_or(F.col(name)[k]) for k in range(words)])


def masked(vector: Column, mask: int, words: bool) -> Column:
    if not words:
        return vector.bitwiseAND(F.lit(mask))
    return F.transform(vector, lambda w, k: w.bitwiseAND(F.array(*[F.lit(m) for m in to_words(mask, max(1, mask.bit_length()))] + [F.lit(0).cast("long")] * 8)[k]))


def mask_to_limit(counts: DataFrame, weights: tuple[int, ...], most: int) -> DataFrame:
    """Where a partition has more vectors than ``most``, those that differ only in the lightest features are put in one
    start group: (part_key, fv, n, start). A group's vector for clustering is the OR of its vectors. Features are left
    out by halves of what is still open, so few passes are made."""
    words = dict(counts.dtypes)["fv"] != "bigint"
    order = sorted(range(len(weights)), key=lambda k: weights[k])
    full = (1 << len(weights)) - 1

    def grouped(left_out: int) -> DataFrame:
        mask = full
        for k in order[:left_out]:
            mask &= ~(1 << k)
        return counts.withColumn("start", masked(F.col("fv"), mask, words))

    def fits(left_out: int) -> bool:
        worst = grouped(left_out).groupBy("part_key").agg(F.countDistinct("start").alias("n")).agg(F.max("n")).first()[0]
        return (worst or 0) <= most

    low, high = 0, len(order)  # leaving all out gives one group
    while low < high:
        middle = (low + high) // 2
        low, high = (low, middle) if fits(middle) else (middle + 1, high)
    return grouped(low)
