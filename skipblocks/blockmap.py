"""The map from a vector to its block, and sending rows by it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skipblocks.objective import bit_weight

TAIL = -1
#: Rows of a map that are still broadcast, about 24 bytes each; a larger map is joined by a shuffle.
BROADCAST_ROWS = 1_000_000


def build(assignment: DataFrame, min_rows: int | None = None) -> DataFrame:
    """(part_key, fv, block_no, splits). A block with twice the rows or more, which only a heavy vector makes, is
    split over files of even size; their union vector is the same, so no value is lost."""
    splits = F.lit(1)
    if min_rows:
        splits = F.when(F.col("block_rows") >= 2 * min_rows, F.floor(F.col("block_rows") / min_rows)).otherwise(1)
    return assignment.select("part_key", "fv", "block_no", splits.cast("int").alias("splits"))


def route(featurized: DataFrame, block_map: DataFrame, part_key: Column, unseen: str = "tail", broadcast_rows: int = BROADCAST_ROWS, name: str = "fv", salt: Column | None = None) -> DataFrame:
    """Rows with part_key, block_no and split. A vector that the map lacks goes to the tail, or with ``nearest`` to the
    block of its partition whose vector has the fewest bits apart. The map is broadcast only if it is small. salt: a
    hash of the row that splits a block; without it, of all columns."""
    keyed = featurized.withColumn("part_key", F.coalesce(part_key.cast("string"), F.lit("none")))
    size = block_map.limit(broadcast_rows + 1).count()
    small = F.broadcast(block_map) if size <= broadcast_rows else block_map
    out = keyed.join(small.withColumnRenamed("fv", name), ["part_key", name], "left")
    if unseen == "nearest":
        missing = keyed.join(small.withColumnRenamed("fv", name), ["part_key", name], "left_anti").select("part_key", name).distinct()
        apart = F.bit_count(F.col(name).bitwiseXOR(F.col("fv")))
        near = missing.join(block_map, "part_key").groupBy("part_key", name).agg(F.min_by("block_no", F.struct(apart, F.col("block_no"))).alias("near"))
        out = out.join(F.broadcast(near) if size <= broadcast_rows else near, ["part_key", name], "left").withColumn("block_no", F.coalesce("block_no", "near")).drop("near")
    if salt is None:
        salt = F.xxhash64(*[c for c in featurized.columns if c != name])
    return out.withColumn("split", F.when(F.col("splits") > 1, F.pmod(salt, F.coalesce("splits", F.lit(1)))).otherwise(0).cast("int")).withColumn("block_no", F.coalesce("block_no", F.lit(TAIL))).drop("splits")


def selectivity(counts: DataFrame, weights: Sequence[int]) -> DataFrame:
    """(bit, n_rows): rows that satisfy each feature, from (fv, n)."""
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("bit"), F.getbit("fv", F.lit(k)).cast("long").alias("on")) for k in range(len(weights))]))
    return counts.select("n", each.alias("b")).groupBy(F.col("b.bit").alias("bit")).agg(F.sum(F.col("n") * F.col("b.on")).alias("n_rows"))


def weight_of(vector: int, weights: Sequence[int]) -> int:
    return bit_weight(vector, weights)
