"""A Python data source over a blocked table: one input partition for each surviving block.

    spark.dataSource.register(BlockSource)
    spark.read.format("skipblocks").option("catalog", json).schema(...).load()

The catalog is handed over as JSON of (path, ranges), so filters that Spark pushes are checked against value ranges
before any file is opened; the feature tier is applied by whoever makes the list of blocks.
"""

from __future__ import annotations

import json

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual


class BlockPartition(InputPartition):
    def __init__(self, path: str):
        self.path = path


def _out_of(f: Filter, low, high) -> bool:
    """Whether no value from low to high satisfies a pushed filter."""
    if isinstance(f, EqualTo):
        return f.value < low or f.value > high
    if isinstance(f, In):
        return all(v < low or v > high for v in f.value)
    if isinstance(f, GreaterThan):
        return high <= f.value
    if isinstance(f, GreaterThanOrEqual):
        return high < f.value
    if isinstance(f, LessThan):
        return low >= f.value
    return isinstance(f, LessThanOrEqual) and low > f.value


class BlockReader(DataSourceReader):
    def __init__(self, schema, blocks: list[dict]):
        self.schema, self.blocks = schema, blocks

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo | In | GreaterThan | GreaterThanOrEqual | LessThan | LessThanOrEqual) and len(f.attribute) == 1:
                kept = []
                for b in self.blocks:
                    own = b["ranges"].get(f.attribute[0])
                    try:
                        skip = own is not None and _out_of(f, *own)
                    except TypeError:
                        skip = False
                    if not skip:
                        kept.append(b)
                self.blocks = kept
            yield f  # Spark checks every row again

    def partitions(self):
        return [BlockPartition(b["path"]) for b in self.blocks] or [BlockPartition("")]

    def read(self, partition):
        if not partition.path:
            return
        import pyarrow.parquet as pq
        from pyarrow import fs

        where, path = fs.FileSystem.from_uri(partition.path) if "://" in partition.path or partition.path.startswith("file:") else (fs.LocalFileSystem(), partition.path)
        with where.open_input_file(path) as f:
            yield from pq.ParquetFile(f).iter_batches(columns=self.schema.names)


class BlockSource(DataSource):
    @classmethod
    def name(cls):
        return "skipblocks"

    def schema(self):
        raise ValueError("give a schema")

    def reader(self, schema):
        return BlockReader(schema, json.loads(self.options["catalog"]))


def options_of(blocks) -> dict[str, str]:
    """Reader options for a list of catalog entries; ranges that JSON can hold are passed on."""
    plain = lambda r: all(isinstance(v, int | float | str) for v in r[:2])
    return {"catalog": json.dumps([{"path": b.path, "ranges": {c: list(r[:2]) for c, r in b.ranges.items() if plain(r)}} for b in blocks])}
