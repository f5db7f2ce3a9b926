"""Sorted-string-table shards of token ids.

Shard file: data blocks, block index, Bloom filter, footer.
  block   zstd frame of entries; an entry is (shared key bytes, other key bytes, value bytes) as varints, then the rest
          of the key, then the value. The first key of a block is whole. A value is a document's ids, 2 or 4 bytes each.
  index   per block: its first key, offset, compressed size; zstd frame as well
  Bloom   bit array over the keys, 10 bits a key, 7 probes from one 128-bit hash
  footer  fixed size: places of index and filter, entries, ids, id width, checksum, magic
Keys are one byte for null (0) or a value (1), then the id's 8 bytes, big-endian with the sign bit turned, so byte order
is id order. A reader looks up a key in the filter, then by binary search in the index, and unpacks one block.
"""

from __future__ import annotations

import struct
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks.llm import wordpieces
from skipblocks.llm.common import batch, documents, filesystem, scratch_path, slices

BLOCK = 1 << 16
BITS_PER_KEY, PROBES = 10, 7
FOOTER = struct.Struct("<QQQQQQBI8s")
MAGIC = b"SSTIDS01"


def key_of(doc_id: int | None) -> bytes:
    return b"\0" if doc_id is None else b"\1" + (doc_id + (1 << 63)).to_bytes(8, "big")


def id_of(key: bytes) -> int | None:
    return None if key[0] == 0 else int.from_bytes(key[1:], "big") - (1 << 63)


def put_varint(out: bytearray, n: int) -> None:
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)


def varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def probes(key: bytes, bits: int) -> list[int]:
    h = xxhash.xxh3_128_intdigest(key)
    a, b = h >> 64, h & ((1 << 64) - 1) | 1
    return [(a + k * b) % bits for k in range(PROBES)]


class Writer:
    """Writes entries, given in key order, to a stream; holds one block, the index and the keys' hashes."""

    def __init__(self, stream, width: int):
        self.stream, self.width, self.at = stream, width, 0
        self.block, self.last, self.first = bytearray(), b"", b""
        self.index: list[tuple[bytes, int, int]] = []
        self.keys = bytearray()  # 16 bytes of hash a key
        self.entries = self.ids = self.crc = 0
        self.squeeze = zstandard.ZstdCompressor(level=1)

    def _write(self, data: bytes) -> tuple[int, int]:
        self.stream.write(data)
        place = (self.at, len(data))
        self.at += len(data)
        self.crc = zlib.crc32(data, self.crc)
        return place

    def add(self, key: bytes, ids: bytes) -> None:
        """ids: 4 bytes each."""
        n = len(ids) // 4
        value = np.frombuffer(ids, "<u4").astype("<u2").tobytes() if self.width == 2 else ids
        shared = 0
        if self.block:
            while shared < min(len(key), len(self.last)) and key[shared] == self.last[shared]:
                shared += 1
        else:
            self.first = key
        for x in (shared, len(key) - shared, len(value)):
            put_varint(self.block, x)
        self.block += key[shared:] + value
        self.last = key
        self.entries, self.ids = self.entries + 1, self.ids + n
        self.keys += xxhash.xxh3_128_digest(key)
        if len(self.block) >= BLOCK:
            self._close_block()

    def _close_block(self) -> None:
        if self.block:
            self.index.append((self.first, *self._write(self.squeeze.compress(bytes(self.block)))))
            self.block = bytearray()

    def finish(self) -> None:
        self._close_block()
        out = bytearray()
        put_varint(out, len(self.index))
        for key, at, n in self.index:
            for x in (len(key), at, n):
                put_varint(out, x)
            out += key
        index = self._write(self.squeeze.compress(bytes(out)))
        bits = max(64, BITS_PER_KEY * self.entries)
        bloom = bytearray(-(-bits // 8))
        for k in range(0, len(self.keys), 16):
            h = int.from_bytes(self.keys[k : k + 16], "big")
            a, b = h >> 64, h & ((1 << 64) - 1) | 1
            for j in range(PROBES):
                bit = (a + j * b) % bits
                bloom[bit >> 3] |= 1 << (bit & 7)
        bloom_at = self._write(bytes(bloom))
        self.stream.write(FOOTER.pack(*index, *bloom_at, self.entries, self.ids, self.width, self.crc, MAGIC))


class Reader:
    """Reads a shard through an input file that can seek; holds index, filter and one block."""

    def __init__(self, stream, size: int):
        self.stream = stream
        if size < FOOTER.size:
            raise ValueError("not a shard: shorter than a footer")
        stream.seek(size - FOOTER.size)
        ia, il, ba, bl, self.entries, self.ids, self.width, self.crc, magic = FOOTER.unpack(stream.read(FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a shard: wrong magic")
        self.bits = max(64, BITS_PER_KEY * self.entries)
        self.bloom = self._at(ba, bl)
        raw = zstandard.ZstdDecompressor().decompress(self._at(ia, il))
        self.index: list[tuple[bytes, int, int]] = []
        n, at = varint(raw, 0)
        for _ in range(n):
            klen, at = varint(raw, at)
            off, at = varint(raw, at)
            size, at = varint(raw, at)
            self.index.append((raw[at : at + klen], off, size))
            at += klen

    def _at(self, offset: int, n: int) -> bytes:
        self.stream.seek(offset)
        return self.stream.read(n)

    def _entries(self, k: int) -> Iterator[tuple[bytes, bytes]]:
        raw = zstandard.ZstdDecompressor().decompress(self._at(*self.index[k][1:]))
        at, key = 0, b""
        while at < len(raw):
            shared, at = varint(raw, at)
            rest, at = varint(raw, at)
            size, at = varint(raw, at)
            key = key[:shared] + raw[at : at + rest]
            at += rest
            yield key, raw[at : at + size]
            at += size

    def _widen(self, value: bytes) -> bytes:
        return np.frombuffer(value, "<u2").astype("<u4").tobytes() if self.width == 2 else value

    def __iter__(self) -> Iterator[tuple[bytes, bytes]]:
        """All entries in key order; ids 4 bytes each."""
        for k in range(len(self.index)):
            for key, value in self._entries(k):
                yield key, self._widen(value)

    def may_hold(self, key: bytes) -> bool:
        return all(self.bloom[b >> 3] >> (b & 7) & 1 for b in probes(key, self.bits))

    def get(self, key: bytes) -> list[bytes]:
        """The values of a key: several if rows repeat it."""
        found: list[bytes] = []
        if not self.may_hold(key):
            return found
        firsts = [x[0] for x in self.index]
        for k in range(max(0, bisect_left(firsts, key) - 1), bisect_right(firsts, key)):
            found += [self._widen(v) for own, v in self._entries(k) if own == key]
        return found


def write_shards(docs: DataFrame, path: str, tokenizer: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", shards: int | None = None) -> list[dict]:
    """Encodes texts and writes them with an end id, in ascending id order, to shards under path (a URI that driver and
    executors share). Gives the manifest: a dict for each shard, in key order, with file, entries, ids, before (ids in
    earlier shards).

    A null text is the end id alone; a null id sorts first; rows that repeat an id stand side by side; an empty table
    gives no shards; other columns are not read. A task writes a file of its own attempt under a name that the manifest
    takes only if it succeeds, so a lost or repeated task leaves nothing in the result.
    """
    spark = docs.sparkSession
    end = int(end_id).to_bytes(4, "little")
    schema = pa.schema([("shard", pa.int64()), ("file", pa.string()), ("entries", pa.int64()), ("ids", pa.int64())])

    def run(batches):
        encoder = wordpieces.encoder(tokenizer)
        width = 2 if max(encoder.library.get_vocab_size(), end_id + 1) <= 1 << 16 else 4
        where = TaskContext.get()
        fs, root = filesystem(path)
        own = f"{root}/shard-{where.partitionId():06d}-{where.taskAttemptId()}.sst"
        stream = writer = None
        for b in slices(batches):
            for doc_id, own_ids in zip(b.column(0).to_pylist(), encoder.encode(b.column(1).cast(pa.string()).to_pylist()), strict=True):
                if writer is None:
                    stream = fs.open_output_stream(own)
                    writer = Writer(stream, width)
                writer.add(key_of(doc_id), own_ids + end)
        if writer is not None:
            writer.finish()
            stream.close()
            yield batch(schema, shard=[where.partitionId()], file=[own], entries=[writer.entries], ids=[writer.ids])

    fs, root = filesystem(path)
    fs.create_dir(root, recursive=True)
    rows = documents(docs, id_col, text_col)
    n = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    # Rows of one id, or of none, may fill several shards: their texts' hashes order them.
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text").asc()]
    placed = rows.repartitionByRange(n, *order).sortWithinPartitions(*order)
    manifest, before = [], 0
    for r in sorted(placed.mapInArrow(run, "shard long, file string, entries long, ids long").collect()):  # a row for each shard
        manifest.append({"file": r.file, "entries": r.entries, "ids": r.ids, "before": before})
        before += r.ids
    return manifest


READ = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])


def read_shards(spark: SparkSession, path: str, manifest: list[dict], with_ids: bool = False) -> DataFrame:
    """Per document, from the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32, and with
    with_ids ids (binary, 4 bytes each). Rows without an id come first; an id's repeated rows stand side by side; an empty
    manifest gives no rows."""
    schema = pa.schema([*READ, ("ids", pa.binary())]) if with_ids else READ
    ddl = "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids binary" if with_ids else "")

    def run(batches):
        fs, _ = filesystem(path)
        for b in batches:
            for file, at in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                with fs.open_input_file(file) as stream:
                    rows: list[tuple] = []
                    held = 0
                    for key, ids in Reader(stream, stream.size()):
                        rows.append((id_of(key), at, len(ids) // 4, zlib.crc32(ids), *((ids,) if with_ids else ())))
                        at += len(ids) // 4
                        held += len(ids) * with_ids + 64
                        if held > 1 << 22:
                            yield batch(schema, **dict(zip(schema.names, zip(*rows, strict=True), strict=True)))
                            rows, held = [], 0
                    if rows:
                        yield batch(schema, **dict(zip(schema.names, zip(*rows, strict=True), strict=True)))

    if not manifest:
        return spark.createDataFrame([], ddl)
    files = spark.createDataFrame([(m["file"], m["before"]) for m in manifest], "file string, at long")
    return files.repartition(len(manifest)).mapInArrow(run, ddl)


def lookup(path: str, manifest: list[dict], doc_id: int | None) -> list[bytes]:
    """A document's ids by key, from the shards whose range may hold it, found by binary search over their footers: one
    list for each row that has the id, none if no row has it."""
    fs, _ = filesystem(path)
    key, low, high = key_of(doc_id), 0, len(manifest)

    def first_key(k: int) -> bytes:
        with fs.open_input_file(manifest[k]["file"]) as stream:
            return Reader(stream, stream.size()).index[0][0]

    while low < high:
        mid = (low + high) // 2
        low, high = (mid + 1, high) if first_key(mid) <= key else (low, mid)
    out: list[list[bytes]] = []
    for k in range(low - 1, -1, -1):  # a repeated id may fill several shards
        with fs.open_input_file(manifest[k]["file"]) as stream:
            shard = Reader(stream, stream.size())
            out.append(shard.get(key))
            if shard.index[0][0] < key:
                break
    return list(chain.from_iterable(reversed(out)))


def write_and_read(docs: DataFrame, tokenizer: str, end_id: int = 0) -> DataFrame:
    path = scratch_path(docs.sparkSession, "sst")
    return read_shards(docs.sparkSession, path, write_shards(docs, path, tokenizer, end_id))
