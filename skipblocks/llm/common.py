"""Reading tables, shared scratch tables and files, and small helpers used by all operators here."""

from __future__ import annotations

import atexit
import ctypes
import gc
import re
import shutil
import tempfile
import uuid
import weakref

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}
#: Where tables of ``materialize`` lie.
_PLACES: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()
_LIBC = ctypes.CDLL(None)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only in a local session that names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="shared-")
        atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
    return f"file://{_OWN[app]}"


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Cut lineage with a table in the shared folder, so a lost executor costs no recomputation of what led here."""
    path = scratch_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    _PLACES[out] = path
    return out


def discard(spark: SparkSession, *tables: DataFrame) -> None:
    """Deletes tables of ``materialize`` that nothing will read again, and lets Spark drop the shuffle files of jobs that
    have ended, which it keeps until the driver happens to collect its garbage."""
    for t in tables:
        path = _PLACES.pop(t, None)
        if path is not None:
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    gc.collect()
    spark._jvm.System.gc()


#: Bits of a membership table, and so 64 times the rows it has at most: it is small enough to broadcast at any size.
MEMBER_BITS = 1 << 24


def membership(hashes: DataFrame) -> DataFrame:
    """(word, bits) of a bitmap that every value of the one column, a hash, sets a bit of; at most MEMBER_BITS / 64 rows."""
    place = F.pmod(F.col(hashes.columns[0]), F.lit(MEMBER_BITS))
    words = hashes.select(F.shiftright(place, 6).cast("int").alias("word"), F.expr(f"shiftleft(1L, CAST(pmod(`{hashes.columns[0]}`, 64) AS INT))").alias("bits"))
    return materialize(words.groupBy("word").agg(F.bit_or("bits").alias("bits")), "members")


def with_maybe(rows: DataFrame, column: str, members: DataFrame, name: str) -> DataFrame:
    """rows with a boolean: false only if the hash in a column, or null, is surely no member. With many members all may
    be: it saves work and decides nothing."""
    word, bits = name + "_word", name + "_bits"
    place = F.pmod(F.col(column), F.lit(MEMBER_BITS))
    known = F.broadcast(members.select(F.col("word").alias(word), F.col("bits").alias(bits)))
    joined = rows.join(known, F.shiftright(place, 6).cast("int") == F.col(word), "left")
    hit = F.expr(f"coalesce(shiftrightunsigned({bits}, CAST(pmod({column}, 64) AS INT)) & 1L = 1L, false)")
    return joined.withColumn(name, hit).drop(word, bits)


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    """A file system and path for a URI of any store that pyarrow knows; plain paths are local."""
    if "://" not in uri:
        if uri.startswith("file:"):
            uri = uri[5:]
        return pafs.LocalFileSystem(), uri
    return pafs.FileSystem.from_uri(uri)


def documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **more) -> DataFrame:
    """(doc_id long, text binary) and nothing else, so that other columns can't clash; a null text is empty."""
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(text_col).cast("string").cast("binary"), F.lit(b"")).alias("text"),
        *[c.alias(n) for n, c in more.items()],
    )


def trim() -> None:
    """Gives memory that Python and Arrow no longer use back to the system: workers live on for the next task."""
    pa.default_memory_pool().release_unused()
    if (give := getattr(_LIBC, "malloc_trim", None)) is not None:
        give(0)


def slices(batches, rows: int = 500):
    """The batches' rows, a few at a time, so that only these become Python objects."""
    for b in batches:
        for k in range(0, b.num_rows, rows):
            yield b.slice(k, rows)
        del b
    trim()


def batch(schema: pa.Schema, **columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) for f in schema], schema=schema)
