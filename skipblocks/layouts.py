"""Blocked tables: the feature layout, and the range layouts and the full scan it is compared with."""

from __future__ import annotations

import json
from collections.abc import Sequence
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from skipblocks import blockmap, clustering
from skipblocks.catalog import PACKED, BlockCatalog, describe, from_footers
from skipblocks.features import FeatureSet, featurize, to_int
from skipblocks.parsing import parse_filter, scan_filters
from skipblocks.predicates import Conjunction
from skipblocks.reduction import count_vectors
from skipblocks.skipping import TIERS, ScanPlan, plan_scan
from skipblocks.storage import fresh

#: Rows that a writing task gets, about; blocks smaller than that share a task.
TASK_ROWS = 100_000


@dataclass
class BlockedTable:
    spark: SparkSession
    root: str
    schema: StructType
    catalog: BlockCatalog
    coarse: str | None  # column of the coarse partition
    part_key: Column | None
    ranges_on: list[str]
    min_rows: int
    built_value: float = field(default=0.0)

    def plan(self, query: Conjunction, tiers: Sequence[str] = TIERS) -> ScanPlan:
        return plan_scan(self.catalog, query, self.coarse, tiers)

    def read(self, plan: ScanPlan) -> DataFrame:
        if not plan.blocks:
            return self.spark.createDataFrame([], self.schema)
        reader = self.spark.read.schema(self.schema)
        if len(plan.blocks) == plan.total_blocks:
            return reader.parquet(*sorted({b.path for b in plan.blocks}))
        return reader.parquet(*[b.path for b in plan.blocks])

    def scan(self, query: Conjunction | str, tiers: Sequence[str] = TIERS) -> DataFrame:
        """The rows of a filter, from the blocks that may hold some. The filter itself stays above the scan."""
        if isinstance(query, str):
            query = parse_filter(self.spark, query)
        return self.read(self.plan(query, tiers)).where(query.to_column())

    def all_rows(self) -> DataFrame:
        return self.read(self.plan(Conjunction(())))

    def keyed(self) -> DataFrame:
        """All rows in the order of their files, each with the place of its file, ``_block``: what is cached to be scanned
        from memory. Batches of a cache know the least and greatest value of each column."""
        return self.all_rows().withColumn("_block", _place(F.col("_metadata.file_path"))).sortWithinPartitions("_block")

    def scan_cached(self, kept: DataFrame, query: Conjunction, tiers: Sequence[str] = TIERS, most_runs: int = 16) -> DataFrame:
        """The rows of a filter from a cached ``keyed``: blocks to read become ranges of places, which skip batches.
        most_runs: every row read is tested by all ranges, so the narrowest gaps between ranges are read along beyond that."""
        wanted = {b.path for b in self.plan(query, tiers).blocks}
        ordered = sorted((("/".join(b.path.split("/")[-3:]), b.path in wanted, b.n_rows) for b in self.catalog.blocks), key=lambda x: x[0].encode())
        runs: list[tuple[str, str]] = []
        gaps: list[int] = []  # rows before each run but the first
        gap, last = 0, False
        for place, take, n in ordered:
            if not take:
                gap += n
            elif last:
                runs[-1] = (runs[-1][0], place)
            else:
                gaps += [gap] if runs else []
                runs.append((place, place))
            gap, last = 0 if take else gap, take
        widest = set(sorted(range(len(gaps)), key=lambda k: -gaps[k])[: most_runs - 1])
        merged = runs[:1]
        for k, run in enumerate(runs[1:]):
            merged = [*merged, run] if k in widest else [*merged[:-1], (merged[-1][0], run[1])]
        span = F.lit(False)
        for low, high in merged:
            span = span | F.col("_block").between(low, high)
        return kept.where(span).where(query.to_column()).drop("_block")

    def sql(self, text: str, name: str = "blocked", tiers: Sequence[str] = TIERS) -> DataFrame:
        """A query over the table, called ``name`` in it. It is planned over an empty stand-in first: every scan has its own
        filter then, and the blocks that any of the scans may need take the stand-in's place. All filters stay in the
        query, so what a scan reads for another one's sake is dropped again."""
        root = fresh(self.spark, "standin")
        self.spark.createDataFrame([], self.schema).write.parquet(root)
        self.spark.read.schema(self.schema).parquet(root).createOrReplaceTempView(name)
        scans = scan_filters(self.spark.sql(text), root.rsplit("/", 1)[1])
        plans = [self.plan(c, tiers) for c in scans]
        needed = {b.path for p in plans for b in p.blocks}
        blocks = tuple(b for b in self.catalog.blocks if b.path in needed)
        total = len(self.catalog.blocks)
        self.read(ScanPlan(blocks, {"scans": total - len(blocks)}, self.catalog.n_rows, total)).createOrReplaceTempView(name)
        return self.spark.sql(text)

    def save(self, path: str, done: int | None = None) -> None:
        """Writes all that ``open`` needs. done: the last batch of a stream that the table holds."""
        own = {"root": self.root, "schema": self.schema.json(), "coarse": self.coarse, "ranges_on": self.ranges_on, "min_rows": self.min_rows, "built_value": self.built_value, "done": done}
        self.catalog.save(self.spark, path, own)

    @staticmethod
    def open(spark: SparkSession, path: str, part_key: Column | None = None) -> BlockedTable:
        """The table that was saved last under a path. part_key: the coarse partition's expression, needed for upkeep only."""
        catalog = BlockCatalog.load(spark, path)
        own = catalog.more
        return BlockedTable(spark, own["root"], StructType.fromJson(json.loads(own["schema"])), catalog, own["coarse"], part_key, own["ranges_on"], own["min_rows"], own["built_value"])

    def value(self) -> int:
        from skipblocks.objective import layout_value

        return layout_value([(b.union, b.n_rows) for b in self.catalog.blocks], self.catalog.current.weights)


def _place(path: Column) -> Column:
    """The end of a file's path that tells blocks of a table apart."""
    return F.substring_index(path, "/", -3)


@contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Caches filled within hold batches of so many rows; the session's setting is given back."""
    name = "spark.sql.inMemoryColumnarStorage.batchSize"
    before = spark.conf.get(name)
    spark.conf.set(name, str(max(1, rows)))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def write_blocks(routed: DataFrame, root: str, columns: list[str], blocks: int, mode: str = "overwrite", bloom_on: Sequence[str] = (), values: int = 0) -> None:
    """Every block a folder of its own, written by the task that got it. routed: part_key, block_no, split, columns.
    bloom_on: columns whose Bloom filters, for so many values, go into the files; scans by equality look into them.
    Parquet leaves them out where a dictionary holds every value, which serves the same tests."""
    placed = routed.repartition(max(1, blocks), "part_key", "block_no", "split")
    writer = placed.select("part_key", F.concat_ws("-", "block_no", "split").alias("block_no"), *columns).write.mode(mode)
    for c in bloom_on:
        writer = writer.option(f"parquet.bloom.filter.enabled#{c}", "true").option(f"parquet.bloom.filter.expected.ndv#{c}", str(max(1, values)))
    writer.partitionBy("part_key", "block_no").parquet(root)


def feature_blocks(df: DataFrame, fs: FeatureSet, min_rows: int, coarse: str | None = None, part_key: Column | None = None, ranges_on: Sequence[str] = (), root: str | None = None, engine: str = "nearest", assignment=None, fold_leftover: bool = False, bloom_on: Sequence[str] = ()) -> BlockedTable:
    """Featurise, reduce, cluster, route, write, describe. assignment: a function of (counts, weights, min_rows) in the
    clustering's place. bloom_on: columns with Bloom filters in the block files, a tier of the scan itself."""
    spark = df.sparkSession
    root = root or fresh(spark, "blocks")
    key = part_key if part_key is not None else F.lit("all")
    rows = featurize(df, fs)
    counts = count_vectors(rows, key)
    made = assignment(counts, fs.weights, min_rows) if assignment else clustering.bottom_up(counts, fs.weights, min_rows, engine, fold_leftover)
    made = made.cache()  # a row for each distinct vector
    found = made.select("part_key", "block_no", "union_vec", "block_rows").distinct().collect()  # a row for each block
    unions = {(r.part_key, r.block_no): to_int(list(r.union_vec) if isinstance(r.union_vec, list) else r.union_vec) for r in found}
    routed = blockmap.route(rows, blockmap.build(made, min_rows), key)
    n_rows = sum(r.block_rows for r in found)
    write_blocks(routed, root, df.columns, min(len(found) + n_rows // max(1, 2 * min_rows), -(-n_rows // max(min_rows, TASK_ROWS))), bloom_on=bloom_on, values=2 * min_rows)
    made.unpersist()
    return open_blocks(spark, root, df.schema, fs, min_rows, coarse, part_key, list(ranges_on), unions)


def open_blocks(spark: SparkSession, root: str, schema: StructType, fs: FeatureSet, min_rows: int, coarse: str | None, part_key: Column | None, ranges_on: list[str], unions: dict | None = None) -> BlockedTable:
    """unions: each block's vector as the clustering left it; then the files' footers tell the rest and no row is read."""
    columns = list(dict.fromkeys([*ranges_on, *([coarse] if coarse else [])]))
    blocks = describe(spark, root, None, schema, fs, columns, PACKED) if unions is None else from_footers(spark, root, schema, fs, columns, PACKED, unions)
    table = BlockedTable(spark, root, schema, BlockCatalog({fs.version: fs}, blocks), coarse, part_key, columns, min_rows)
    table.built_value = table.value()
    return table


def range_layout(df: DataFrame, key: Column, ranges_on: Sequence[str], coarse: str | None = None, root: str | None = None, files: int = 200) -> BlockedTable:
    """A block for each value of a key expression, with value ranges alone."""
    spark = df.sparkSession
    root = root or fresh(spark, "ranges")
    keyed = df.withColumn("part_key", F.coalesce(key.cast("string"), F.lit("none"))).withColumn("block_no", F.lit(0)).withColumn("split", F.lit(0))
    write_blocks(keyed, root, df.columns, files)
    return open_blocks(spark, root, df.schema, FeatureSet(()), 0, coarse, key, list(ranges_on))


def daily_key(column: str) -> Column:
    return F.date_format(column, "yyyy-MM-dd")


def composite_key(date: str = "o_orderdate", region: str = "r_name", segment: str = "c_mktsegment", quantity: str = "l_quantity", buckets: int = 5, top: int = 50) -> Column:
    """Month, region, segment and an even bucket of the quantity."""
    bucket = F.least(F.lit(buckets), F.floor((F.col(quantity) - 1) * buckets / top) + 1).cast("int")
    return F.concat_ws("|", F.date_format(date, "yyyy-MM"), region, segment, bucket)


def full_scan(df: DataFrame, query: Conjunction) -> DataFrame:
    """Every row is read; nothing is skipped."""
    return df.where(query.to_column())
