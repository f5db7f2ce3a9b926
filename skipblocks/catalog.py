"""The block catalog: features once, and for each block file its union vector, row count and value ranges."""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass, field, replace
from datetime import date, datetime
from functools import cached_property
from urllib.parse import unquote

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks.features import WORD, Feature, FeatureSet, featurize, to_int, to_words
from skipblocks.predicates import from_plain, to_plain
from skipblocks.storage import filesystem

PACKED, TAIL, INVALID = "packed", "tail", "invalid"


@dataclass(frozen=True)
class BlockRef:
    path: str
    part_key: str
    block_no: int
    n_rows: int
    n_bytes: int
    union: int
    ranges: dict = field(hash=False, default_factory=dict)  # column -> (low, high, nulls)
    state: str = PACKED
    version: int = 1


def _plain(v):
    return {"t": v.isoformat()} if isinstance(v, datetime | date) else v


def _typed(v):
    return datetime.fromisoformat(v["t"]) if isinstance(v, dict) else v


@dataclass
class BlockCatalog:
    """Upkeep makes a new catalog, so what plans ask for again is worked out once."""

    features: dict[int, FeatureSet]  # by version
    blocks: list[BlockRef]
    coarse_ranges: dict = field(default_factory=dict, repr=False, compare=False)  # column -> each partition's range
    more: dict = field(default_factory=dict, repr=False, compare=False)  # what was saved beside it

    @cached_property
    def by_partition(self) -> dict[str, list[BlockRef]]:
        out: dict[str, list[BlockRef]] = {}
        for b in self.blocks:
            out.setdefault(b.part_key, []).append(b)
        return out

    @cached_property
    def n_rows(self) -> int:
        return sum(b.n_rows for b in self.blocks)

    @property
    def current(self) -> FeatureSet:
        return self.features[max(self.features)]

    def bytes(self) -> int:
        return sum(-(-len(self.features[b.version]) // 8) for b in self.blocks)

    def frame(self, spark: SparkSession) -> DataFrame:
        """The catalog as a table; a vector is its words."""
        rows = [(b.version, b.part_key, b.block_no, b.path, b.n_rows, b.n_bytes, to_words(b.union, len(self.features[b.version])), json.dumps({c: [_plain(v) for v in r] for c, r in b.ranges.items()}), b.state) for b in self.blocks]
        return spark.createDataFrame(rows, "version int, part_key string, block_no int, path string, n_rows long, n_bytes long, union_vec array<long>, ranges string, state string")

    def save(self, spark: SparkSession, path: str, more: dict | None = None) -> None:
        """A new folder under the path for the blocks, then one line that names it and holds the features by version: a
        reader sees the old catalog or the new one, and needs nothing else."""
        own = f"{path}/blocks-{uuid.uuid4().hex}"
        self.frame(spark).write.parquet(own)
        features = {v: [{"filter": to_plain(f.filter), "weight": f.weight, "gain": f.gain} for f in fs.features] for v, fs in self.features.items()}
        head = json.dumps({"blocks": own, "features": features, "more": more or {}})
        number = max(heads(path), default=0) + 1
        store, root = filesystem(path)
        with store.open_output_stream(f"{root}/.head-{number}") as out:
            out.write(head.encode())
        store.move(f"{root}/.head-{number}", f"{root}/head-{number}.json")

    @staticmethod
    def load(spark: SparkSession, path: str, features: dict[int, FeatureSet] | None = None) -> BlockCatalog:
        """The catalog saved last. features: in place of those saved with it."""
        store, root = filesystem(path)
        with store.open_input_file(f"{root}/head-{max(heads(path))}.json") as file:
            head = json.loads(file.read())
        saved = {int(v): FeatureSet(tuple(Feature(from_plain(f["filter"]), f["weight"], f["gain"]) for f in fs), int(v)) for v, fs in head["features"].items()}
        rows = spark.read.parquet(head["blocks"]).collect()  # a row for each block: fewer than a million at 100 TB
        blocks = [BlockRef(r.path, r.part_key, r.block_no, r.n_rows, r.n_bytes, to_int(list(r.union_vec)), {c: tuple(map(_typed, v)) for c, v in json.loads(r.ranges).items()}, r.state, r.version) for r in rows]
        return BlockCatalog(features or saved, blocks, more=head["more"])

    def invalidated(self, paths: set[str]) -> BlockCatalog:
        """Blocks whose vector is no longer known: all ones, no ranges, so nothing skips them."""
        return BlockCatalog(self.features, [replace(b, union=self.features[b.version].full, ranges={}, state=INVALID) if b.path in paths else b for b in self.blocks])


def heads(path: str) -> list[int]:
    """Numbers of the catalogs saved under a path."""
    store, root = filesystem(path)
    names = [f.base_name for f in store.get_file_info(pafs.FileSelector(root, allow_not_found=True))]
    return [int(n[5:-5]) for n in names if n.startswith("head-") and n.endswith(".json")]


def _footer(path: str, columns: list[str]) -> tuple[int, int, dict]:
    """Rows, bytes and value ranges of a Parquet file, from its footer. A column without statistics gets no range."""
    store, own = filesystem(path)
    with store.open_input_file(own) as file:
        meta, size = pq.ParquetFile(file).metadata, file.size()
    place = {meta.schema.column(k).path: k for k in range(meta.num_columns)}
    ranges: dict = {}
    for c in columns:
        lows, highs, nulls, known = [], [], 0, c in place
        for g in range(meta.num_row_groups) if known else ():
            stats, n = meta.row_group(g).column(place[c]).statistics, meta.row_group(g).num_rows
            if stats is None or not stats.has_null_count or not (stats.has_min_max or stats.null_count == n):
                known = False
                break
            nulls += stats.null_count
            if stats.has_min_max:
                lows.append(stats.min)
                highs.append(stats.max)
        if known:
            ranges[c] = (min(lows, default=None), max(highs, default=None), nulls)
    return meta.num_rows, size, ranges


def from_footers(spark: SparkSession, root: str, schema, fs: FeatureSet, ranges_on: list[str], state: str, unions: dict[tuple[str, int], int]) -> list[BlockRef]:
    """Block entries for the files under a root whose vectors are known by partition and block: footers are read, in
    parallel, and no row."""
    files = [unquote(f) for f in spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(root).inputFiles()]

    def run(batches):
        for b in batches:
            paths = b.column(0).to_pylist()
            found = [_footer(p, ranges_on) for p in paths]
            ranges = [json.dumps({c: [_plain(v) for v in r] for c, r in f[2].items()}) for f in found]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64()), pa.array(ranges)], names=["path", "n", "size", "ranges"])

    if not files:
        return []
    listed = spark.createDataFrame([(f,) for f in files], "path string").repartition(max(1, min(len(files), max(spark.sparkContext.defaultParallelism, len(files) // 500))))
    out = []
    for r in listed.mapInArrow(run, "path string, n long, size long, ranges string").collect():  # a row for each block
        parts = dict(p.split("=", 1) for p in r.path.split("/") if "=" in p)
        part, block = unquote(parts.get("part_key", "all")), int(parts.get("block_no", "-1-0").rsplit("-", 1)[0])
        own = {c: tuple(map(_typed, v)) for c, v in json.loads(r.ranges).items()}
        out.append(BlockRef(r.path, part, block, r.n, r["size"], unions.get((part, block), fs.full), own, state, fs.version))
    return sorted(out, key=lambda b: b.path)


def describe(spark: SparkSession, root: str, paths: list[str] | None, schema, fs: FeatureSet, ranges_on: list[str], state: str = PACKED) -> list[BlockRef]:
    """Block entries for files under a root, in one aggregated scan of the columns that features and ranges need."""
    reader = spark.read.schema(schema).option("basePath", root)
    rows = (reader.parquet(*paths) if paths else spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(root)).withColumn("_path", F.col("_metadata.file_path")).withColumn("_size", F.col("_metadata.file_size"))
    vectors = featurize(rows, fs, "_fv")
    words = range(max(1, -(-len(fs) // WORD)))
    word = (lambda k: F.col("_fv")) if len(fs) <= WORD else (lambda k: F.col("_fv")[k])
    aggs = [F.count("*").alias("n"), F.max("_size").alias("size"), *[F.bit_or(word(k)).alias(f"u{k}") for k in words]]
    for k, c in enumerate(ranges_on):
        aggs += [F.min(c).alias(f"lo{k}"), F.max(c).alias(f"hi{k}"), F.count_if(F.col(c).isNull()).alias(f"nu{k}")]
    out = []
    for r in vectors.groupBy("_path").agg(*aggs).collect():  # a row for each block
        parts = dict(p.split("=", 1) for p in r["_path"].split("/") if "=" in p)
        own = {c: (r[f"lo{k}"], r[f"hi{k}"], r[f"nu{k}"]) for k, c in enumerate(ranges_on)}
        out.append(BlockRef(r["_path"], parts.get("part_key", "all"), int(parts.get("block_no", "-1-0").rsplit("-", 1)[0]), r["n"], r["size"], to_int([r[f"u{k}"] for k in words]), own, state, fs.version))
    return sorted(out, key=lambda b: b.path)


def size_estimate(table_bytes: int, block_bytes: int, bits: int) -> tuple[int, int]:
    """Blocks, and bytes of their vectors."""
    blocks = -(-table_bytes // block_bytes)
    return blocks, blocks * bits // 8


def aggregates(spark: SparkSession, root: str, schema, columns: list[str]) -> DataFrame:
    """Small materialised aggregates: count, and sums by column, for each block file."""
    rows = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(root)
    return rows.groupBy(F.col("_metadata.file_path").alias("path")).agg(F.count("*").alias("n_rows"), *[F.sum(c).alias(f"sum_{c}") for c in columns])
