"""Upkeep of a blocked table: new partitions, inserts, compaction, deletes, updates, decay.

Files are written beside the old ones and the catalog is exchanged last, so a reader that holds a catalog keeps a
whole table.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skipblocks import layouts
from skipblocks.catalog import PACKED, TAIL, BlockCatalog, BlockRef, describe, from_footers
from skipblocks.features import FeatureSet
from skipblocks.layouts import BlockedTable
from skipblocks.predicates import Conjunction
from skipblocks.storage import fresh


def _with(table: BlockedTable, blocks: list[BlockRef], features: dict[int, FeatureSet] | None = None) -> BlockedTable:
    return replace(table, catalog=BlockCatalog(features or table.catalog.features, blocks))


def insert(table: BlockedTable, rows: DataFrame, tail_rows: int | None = None) -> BlockedTable:
    """New rows in blocks of their own, with exact union vectors; they answer queries at once."""
    fs, size = table.catalog.current, tail_rows or table.min_rows or 100_000
    root = fresh(table.spark, "tail")
    key = table.part_key if table.part_key is not None else F.lit("all")
    ready = rows.select(*table.schema.names).withColumn("part_key", F.coalesce(key.cast("string"), F.lit("none")))
    # Rows of a partition are spread over as many tasks as blocks they fill, so a large one is no single task's.
    sizes = ready.groupBy("part_key").agg(F.ceil(F.count("*") / size).cast("int").alias("_shares"))  # a row for each partition
    spread = ready.join(sizes, "part_key").withColumn("_share", F.pmod(F.xxhash64(*table.schema.names), F.col("_shares"))).drop("_shares")
    spread.repartition("part_key", "_share").drop("_share").write.option("maxRecordsPerFile", size).partitionBy("part_key").parquet(root)
    return _with(table, table.catalog.blocks + describe(table.spark, root, None, table.schema, fs, table.ranges_on, TAIL))


def tail_blocks(table: BlockedTable) -> list[BlockRef]:
    return [b for b in table.catalog.blocks if b.state == TAIL]


def compact_if(table: BlockedTable, most_tail: int = 50) -> BlockedTable:
    """Once so many tail blocks have gathered, their rows are blocked like any others."""
    tail = tail_blocks(table)
    if len(tail) < most_tail:
        return table
    rows = table.spark.read.schema(table.schema).parquet(*[b.path for b in tail])
    made = layouts.feature_blocks(rows, table.catalog.current, table.min_rows, table.coarse, table.part_key, table.ranges_on)
    return _with(table, [b for b in table.catalog.blocks if b.state != TAIL] + made.catalog.blocks)


def add_partition(table: BlockedTable, rows: DataFrame, defer: bool = False) -> BlockedTable:
    """A new coarse partition, blocked alone; deferred, it waits as tail blocks."""
    if defer:
        return insert(table, rows)
    made = layouts.feature_blocks(rows.select(*table.schema.names), table.catalog.current, table.min_rows, table.coarse, table.part_key, table.ranges_on)
    return _with(table, table.catalog.blocks + made.catalog.blocks)


def rebuild(table: BlockedTable, fs: FeatureSet | None = None) -> BlockedTable:
    """All coarse partitions blocked again, in parallel, with new features if some are given."""
    fs = fs or table.catalog.current
    return layouts.feature_blocks(table.all_rows(), replace(fs, version=max(table.catalog.features) + 1), table.min_rows, table.coarse, table.part_key, table.ranges_on)


def _rewrite(table: BlockedTable, touched: list[BlockRef], change, looked_at: bool = True) -> list[tuple[BlockRef, BlockRef]]:
    """Rows of the touched blocks, changed and written as files of their own: (new entry, the old one it stands for).
    looked_at: vectors and ranges are worked out again, else only the footers are read and these are left open."""
    root = fresh(table.spark, "rewrite")
    rows = table.spark.read.schema(table.schema).parquet(*[b.path for b in touched]).withColumn("_from", F.substring_index("_metadata.file_path", "/", -3))
    numbers = table.spark.createDataFrame([("/".join(b.path.split("/")[-3:]), k) for k, b in enumerate(touched)], "_from string, _number int")  # a row for each touched block
    out = change(rows).join(numbers, "_from").withColumn("part_key", F.lit("x")).withColumn("block_no", F.concat(F.col("_number").cast("string"), F.lit("-0")))
    out.repartition(len(touched), "block_no").select("part_key", "block_no", *table.schema.names).write.partitionBy("part_key", "block_no").parquet(root)
    found = []
    for version in {b.version for b in touched}:
        fs = table.catalog.features[version]
        made = describe(table.spark, root, None, table.schema, fs, table.ranges_on) if looked_at else from_footers(table.spark, root, table.schema, fs, [], PACKED, {})
        for b in made:
            origin = touched[b.block_no]
            if origin.version == version:
                found.append((replace(b, part_key=origin.part_key, block_no=origin.block_no, state=origin.state), origin))
    return found


def _touched(table: BlockedTable, query: Conjunction) -> list[BlockRef]:
    return list(table.plan(query).blocks)


def delete(table: BlockedTable, query: Conjunction) -> BlockedTable:
    """The rows go; a block's vector and ranges stay as they are, which remains sound."""
    touched = _touched(table, query)
    if not touched:
        return table
    kept = [replace(n, union=o.union, ranges=o.ranges) for n, o in _rewrite(table, touched, lambda rows: rows.where(~query.to_column()), False)]
    gone = {b.path for b in touched}
    return _with(table, [b for b in table.catalog.blocks if b.path not in gone] + kept)


def update(table: BlockedTable, query: Conjunction, change: Mapping[str, Column], mode: str = "check") -> BlockedTable:
    """Columns of the matching rows get new values. ``check`` works out the touched blocks' vectors and ranges again,
    ``invalidate`` gives them up: no row is looked at now, and the block is read by every query later."""
    touched = _touched(table, query)
    if not touched:
        return table
    hit = query.to_column()
    changed = lambda rows: rows.withColumn("_hit", hit).withColumns({c: F.when(F.col("_hit"), v).otherwise(F.col(c)) for c, v in change.items()}).drop("_hit")
    new = [n for n, _ in _rewrite(table, touched, changed, mode == "check")]
    gone = {b.path for b in touched}
    out = BlockCatalog(table.catalog.features, [b for b in table.catalog.blocks if b.path not in gone] + new)
    return replace(table, catalog=out.invalidated({b.path for b in new}) if mode == "invalidate" else out)


def decay(table: BlockedTable) -> float:
    """The layout's value for a row now, against that when it was built; low means that re-blocking pays."""
    rows = sum(b.n_rows for b in table.catalog.blocks)
    packed = sum(b.n_rows for b in table.catalog.blocks if b.state != TAIL) or rows
    now = table.value() / max(rows, 1)
    return now / (table.built_value / max(packed, 1)) if table.built_value else 1.0


def rebuild_if(table: BlockedTable, least: float = 0.9, fs: FeatureSet | None = None) -> BlockedTable:
    """Blocks are made again once the layout has decayed below a share of its value."""
    return rebuild(table, fs) if decay(table) < least else table
