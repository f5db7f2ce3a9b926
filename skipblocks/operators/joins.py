"""Joins that Spark has no operator for, put together from those it has."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """left rows with right intervals [low, high] that hold their value. Intervals are dealt to buckets of ``width``, so
    the join is an equality; no pair is made twice, as a value has one bucket."""
    cut = right.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return left.withColumn("_bucket", F.floor(F.col(value) / width)).join(cut, "_bucket").where(F.col(value).between(F.col(low), F.col(high))).drop("_bucket")


def as_of_join(left: DataFrame, right: DataFrame, on: Sequence[str], time: str, carry: Sequence[str]) -> DataFrame:
    """left rows with the latest right row of their key at or before their time: one sort by key and time instead of a
    join of all pairs. Columns ``carry`` come from the right; they are null where there is none before."""
    names = left.columns
    a = left.select(*names, *[F.lit(None).cast(right.schema[c].dataType).alias(f"_r_{c}") for c in carry], F.lit(1).alias("_side"))
    b = right.select(*[F.col(n) if n in (*on, time) else F.lit(None).cast(left.schema[n].dataType).alias(n) for n in names], *[F.col(c).alias(f"_r_{c}") for c in carry], F.lit(0).alias("_side"))
    w = Window.partitionBy(*on).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumns({f"_r_{c}": F.last(f"_r_{c}", ignorenulls=True).over(w) for c in carry})
    return both.where("_side = 1").select(*names, *[F.col(f"_r_{c}").alias(f"last_{c}") for c in carry])


def within_join(left: DataFrame, right: DataFrame, on: str, time: str, seconds: int) -> DataFrame:
    """Pairs of rows of a key whose right time is from the left one to so many seconds later; time is bucketed, so a
    key with many rows is still dealt to many tasks."""
    bucket = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    a = left.withColumn("_b", F.explode(F.array(bucket(time), bucket(time) + 1)))
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_rb", bucket(f"r_{time}"))
    gap = F.expr(f"r_{time} - {time}")
    return a.join(b, (F.col(on) == F.col(f"r_{on}")) & (F.col("_b") == F.col("_rb"))).where((gap >= F.expr("interval 0 seconds")) & (gap <= F.expr(f"interval {seconds} seconds"))).drop("_b", "_rb")


def salted_join(large: DataFrame, small: DataFrame, on: str, salts: int) -> DataFrame:
    """An equality join in which a hot key of the large side is dealt to ``salts`` tasks; the small side is repeated."""
    a = large.withColumn("_salt", F.pmod(F.xxhash64(*large.columns), F.lit(salts)).cast("int"))
    return a.join(small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [on, "_salt"]).drop("_salt")


def top_k(df: DataFrame, keys: Sequence[str], order: Sequence, k: int) -> DataFrame:
    """The first k rows of each key; the rank filter is pushed into the sort, so tasks pass on k rows a key at most."""
    return df.withColumn("_rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("_rank") <= k).drop("_rank")


def sessions(df: DataFrame, key: str, time: str, gap_seconds: int) -> DataFrame:
    """Rows with the number of their session: a new one begins after a gap."""
    w = Window.partitionBy(key).orderBy(time)
    new = (F.expr(f"{time} - lag({time}) OVER (PARTITION BY {key} ORDER BY {time})") > F.expr(f"interval {gap_seconds} seconds")).cast("int")
    return df.withColumn("_new", F.coalesce(new, F.lit(1))).withColumn("session", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")


def hash_sample(df: DataFrame, keys: Sequence[str], percent: int) -> DataFrame:
    """The same rows at each run, whatever the partitioning."""
    return df.where(F.pmod(F.xxhash64(*keys), F.lit(100)) < percent)
